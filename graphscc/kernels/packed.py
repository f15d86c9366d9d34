"""Edge lists in blocks of bytes, and the graph that one task makes of them.

A block holds the tails of some edges once each, how many edges each has, and the heads: about
eight bytes an edge, where a row of two keys takes several times as much in a shuffle.
"""

from __future__ import annotations

import ctypes
from array import array
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa

BLOCKS = "tails binary, sizes binary, heads binary"
BLOCK_EDGES = 256  # so that an Arrow batch of 10,000 blocks stays small
UNION_KEYS = 4_000_000


def pack(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (src, dst) of long keys, sorted by src, as blocks."""
    schema = pa.schema([(name, pa.binary()) for name in ("tails", "sizes", "heads")])
    for batch in batches:
        src, dst = (np.asarray(c) for c in batch.columns)
        if not len(src):
            continue
        cuts = np.arange(0, len(src), BLOCK_EDGES)
        first = np.union1d(cuts, np.flatnonzero(src[1:] != src[:-1]) + 1)
        tails, sizes = src[first], np.diff(first, append=len(src)).astype(np.int32)
        bounds = np.searchsorted(first, cuts).tolist()
        rows = list(zip(bounds, [*bounds[1:], len(first)], cuts.tolist()))
        columns = [[tails[a:b].tobytes() for a, b, _ in rows], [sizes[a:b].tobytes() for a, b, _ in rows], [dst[c : c + BLOCK_EDGES].tobytes() for _, _, c in rows]]
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary()) for c in columns], schema=schema)


def different(parts: list[np.ndarray]) -> np.ndarray:
    """Different values in order; sorted in place, which takes a fraction of the time of hashing them."""
    values = np.concatenate(parts)
    values.sort()
    return values[np.append(True, values[1:] != values[:-1])] if len(values) else values


class PackedAdjacency:
    """Row-compressed adjacency over the ranks of the keys; heads are in their order, however the blocks arrive."""

    def __init__(self, batches: Iterable[pa.RecordBatch]):
        kinds = {"tails": np.int64, "sizes": np.int32, "heads": np.int64}
        tails, sizes, heads = [], [], []
        keys, new, waiting = np.empty(0, dtype=np.int64), [], 0
        for batch in batches:
            for out, (name, kind) in zip((tails, sizes, heads), kinds.items()):
                out.append(np.frombuffer(b"".join(batch.column(name).to_pylist()), dtype=kind))
            new.append(different([tails[-1], heads[-1]]))
            waiting += len(new[-1])
            if waiting > UNION_KEYS:
                keys, new, waiting = different([keys, *new]), [], 0
        keys = different([keys, *new])
        del new
        self.n, self.m = len(keys), sum(map(len, heads))
        tails = [np.searchsorted(keys, t).astype(np.int32) for t in tails]  # ordered but for the seams of partitions
        at, pieces = np.zeros(self.n + 1, dtype=np.int64), np.zeros(self.n, dtype=np.int32)
        for t, size in zip(tails, sizes):
            np.add.at(at, t + 1, size)
            np.add.at(pieces, t, 1)
        np.cumsum(at, out=at)
        self.offsets, self.targets = array("q", [0]) * (self.n + 1), array("i", [0]) * self.m
        np.frombuffer(self.offsets, dtype=np.int64)[:] = at
        targets = np.frombuffer(self.targets, dtype=np.int32)
        for i, (t, size) in enumerate(zip(tails, sizes)):
            order = np.argsort(t, kind="stable")  # pieces of one tail follow each other
            ahead = np.cumsum(size[order]) - size[order]
            group = np.searchsorted(t[order], t[order])
            start = np.empty(len(t), dtype=np.int64)
            start[order] = at[t[order]] + ahead - ahead[group]
            place = np.repeat(start - (np.cumsum(size) - size), size) + np.arange(len(heads[i]))
            order = np.argsort(heads[i])  # keys looked up in their order are near each other
            targets[place[order]] = np.searchsorted(keys, heads[i][order])
            np.add.at(at, t, size)
            heads[i] = None
        for v in np.flatnonzero(pieces > 1).tolist():
            targets[self.offsets[v] : self.offsets[v + 1]].sort()
        del keys, tails, sizes, heads, at, pieces, targets
        if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc has it
            trim(0)  # the search needs the memory that the keys had

    def post(self, v: int) -> array:
        return self.targets[self.offsets[v] : self.offsets[v + 1]]
