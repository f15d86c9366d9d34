"""Adjacency arrays from edge lists, and component labels as arrays."""

from __future__ import annotations

import numpy as np


class Adjacency:
    """Row-compressed adjacency over dense vertex numbers, with the original keys beside it."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, extra: np.ndarray | None = None):
        ends = [src, dst] if extra is None else [src, dst, extra]
        self.keys, dense = np.unique(np.concatenate(ends), return_inverse=True)
        m = len(src)
        tails, heads = dense[:m], dense[m : 2 * m]
        order = np.argsort(tails, kind="stable")
        self.n, self.m = len(self.keys), m
        self.targets: list[int] = heads[order].tolist()
        counts = np.bincount(tails, minlength=self.n) if m else np.zeros(self.n, dtype=int)
        self.offsets: list[int] = np.concatenate(([0], np.cumsum(counts))).astype(int).tolist()

    def post(self, v: int) -> list[int]:
        return self.targets[self.offsets[v] : self.offsets[v + 1]]


def least_member(labels: list[int]) -> np.ndarray:
    """For each vertex the least vertex with the same label."""
    marks = np.asarray(labels)
    if not len(marks):
        return marks.astype(np.int64)
    _, first, inverse = np.unique(marks, return_index=True, return_inverse=True)
    return first[inverse]  # indices are met in ascending order
