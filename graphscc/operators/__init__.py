"""Distributed operators on edge tables."""
