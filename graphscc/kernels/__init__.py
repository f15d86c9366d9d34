"""Algorithms that run inside one task, on arrays."""
