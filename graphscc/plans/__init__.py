"""Iterative plans over edge tables."""
