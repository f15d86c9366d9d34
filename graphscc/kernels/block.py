"""What one worker can settle about its block of a graph: merged cycles and complete components."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from graphscc.kernels.arrays import Adjacency
from graphscc.kernels.set_based import set_based

NARROW = 64  # a wave of fewer vertices is peeled one by one


@dataclass
class Settled:
    """Rows (node, root, dead): node stands for root from now on; a dead one is in a complete component."""

    node: np.ndarray
    root: np.ndarray
    dead: np.ndarray


def core(tails: np.ndarray, heads: np.ndarray, n: int, waves: int = 8) -> tuple[np.ndarray, np.ndarray]:
    """Edges that are left after vertices without in- or out-edges went a few times: cycles are among them."""
    for _ in range(waves):
        live = (np.bincount(heads, minlength=n) > 0) & (np.bincount(tails, minlength=n) > 0)
        kept = live[tails] & live[heads]
        if kept.all():
            break
        tails, heads = tails[kept], heads[kept]
    return tails, heads


def peeled(tails: np.ndarray, heads: np.ndarray, own: np.ndarray) -> np.ndarray:
    """Which vertices of `own` lead nowhere but to each other's finished ones, in any number of steps.

    All out-edges of vertices of `own` are among the edges, loops are not; repeats count each.
    """
    n = len(own)
    left = np.bincount(tails, minlength=n)
    by_head = np.argsort(heads, kind="stable")
    into = tails[by_head]
    first = np.searchsorted(heads[by_head], np.arange(n + 1))
    dead = np.zeros(n, dtype=bool)
    wave = np.flatnonzero(own & (left == 0))
    while len(wave) >= NARROW:
        dead[wave] = True
        sizes = first[wave + 1] - first[wave]
        at = np.repeat(first[wave] - np.concatenate(([0], np.cumsum(sizes)[:-1])), sizes) + np.arange(sizes.sum())
        met, times = np.unique(into[at], return_counts=True)
        left[met] -= times
        wave = met[own[met] & (left[met] == 0)]
    queue = wave.tolist()
    while queue:
        v = queue.pop()
        dead[v] = True
        for u in into[first[v] : first[v + 1]].tolist():
            left[u] -= 1
            if left[u] == 0 and own[u]:
                queue.append(u)
    return dead


def settle(src: np.ndarray, dst: np.ndarray, at: np.ndarray | None = None, tail: np.ndarray | None = None) -> Settled:
    """Settle a block: edges, repeats allowed, that hold all edges of the vertices it owns.

    `at` is the place of one end of each edge, the tail's where `tail` says so. The block owns the
    vertices whose place lies strictly between its least and its largest, or, without places, all.
    Cycles inside are merged by set-based search; then whatever leads to finished vertices only,
    or is led to by finished vertices only, is finished too.
    """
    keys, dense = np.unique(np.concatenate([src, dst]), return_inverse=True)
    n, m = len(keys), len(src)
    pairs = np.unique(dense[:m] * np.int64(n) + dense[m:])
    tails, heads = pairs // n, pairs % n
    whole = at is None
    own = np.full(n, whole)
    if not whole:
        here = np.where(tail, dense[:m], dense[m:])
        own[here] = (at > at.min()) & (at < at.max())
    inner = own[tails] & own[heads]
    t, h = core(tails[inner], heads[inner], n)
    label = np.arange(n)
    if len(t):
        graph = Adjacency(t, h)
        label[graph.keys] = graph.keys[np.asarray(set_based(graph).labels)]
    if whole:
        dead = np.ones(n, dtype=bool)
    else:
        tails, heads = label[tails], label[heads]
        between = tails != heads
        tails, heads = tails[between], heads[between]
        free = own & (label == np.arange(n))
        dead = (peeled(tails, heads, free) | peeled(heads, tails, free))[label]
    told = (label != np.arange(n)) | dead
    return Settled(keys[told], keys[label[told]], dead[told])
