"""Catalogue of queries over the given tables, each with SQL where SQL can express it."""
