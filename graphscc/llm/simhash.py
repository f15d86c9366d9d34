"""SimHash near duplicates: fingerprints, a binary-trie self-join and linked components.

Fingerprints within `budget` differing bits are linked. Any such pair agrees on at least `spare`
of budget + spare bit blocks, so every choice of `spare` blocks gives one deal of all different
fingerprints into buckets, and no pair is lost. Inside a bucket a binary trie is joined with
itself. Buckets over `limit` fingerprints are worked on in pairs of parts. Only fingerprints
travel, never texts, and a bucket returns a spanning star per linked set, never all its pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.llm.common import lean, pinned, table
from graphscc.operators.undirected import star_components

SEED = 42
BITS = 64
BUCKET = 50_000  # fingerprints that one bucket may hold before it is cut into parts
TARGET = 512  # mean bucket size that the number of matching blocks aims at
FRONTIER = 1 << 18  # node pairs that are expanded at once
HOT = 1000  # a fingerprint with more than 1 / HOT of all rows is joined by broadcast
ALL = (1 << BITS) - 1


def fingerprint(text: bytes | None, width: int) -> int:
    """Unsigned SimHash of whole `text`: majority of each bit over its word shingles.

    Words are split at ASCII white space after lower-casing A-Z; a text of fewer than `width`
    words is one shingle; no words give zero. A bit needs more than half the shingles.
    """
    words = (text or b"").lower().split()
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) <= width:
        return digest(b" ".join(words), SEED)
    joined = b" ".join(words)
    sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    ends = np.cumsum(sizes + 1) - 1
    starts = (ends - sizes)[: len(words) - width + 1].tolist()
    stops = ends[width - 1 :].tolist()
    votes = np.zeros(BITS, dtype=np.int64)
    for at in range(0, len(starts), 1 << 15):
        spans = zip(starts[at : at + (1 << 15)], stops[at : at + (1 << 15)])
        hashes = np.array([digest(joined[s:e], SEED) for s, e in spans], dtype="<u8")
        votes += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(votes * 2 > len(starts), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, width: int = 4, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, fp): the fingerprint of each document as a signed long with the same 64 bits."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [fingerprint(t.as_py(), width) for t in batch.column(1)]
            fps = np.array(found, dtype=np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps)], [key, "fp"])

    slim = docs.select(F.col(key), F.col(text).cast("binary").alias("_text"))
    return slim.mapInArrow(lean(run), f"`{key}` {kind}, fp long")


def splits(free: int, parts: int) -> list[int]:
    """Masks that cut the set bits of `free` into `parts` runs of nearly equal size."""
    bits = [b for b in range(BITS - 1, -1, -1) if free >> b & 1]
    cuts = np.array_split(np.array(bits, dtype=object), parts)
    return [sum(1 << int(b) for b in cut) for cut in cuts]


def deals(budget: int, spare: int, used: int = 0) -> list[int]:
    """Bit masks on one of which any two fingerprints within `budget` agree."""
    blocks = splits(ALL & ~used, budget + spare)
    return [used | sum(chosen) for chosen in combinations(blocks, spare)]


def spare_blocks(fps: int, budget: int) -> int:
    """Matching blocks for `fps` fingerprints so that even buckets stay near TARGET."""
    for spare in (1, 2, 3):
        if fps / 2 ** (BITS * spare // (budget + spare)) <= TARGET:
            return spare
    return 3


def merge(labels: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Least-label union of index pairs; labels stay fully compressed."""
    while True:
        a, b = labels[left], labels[right]
        apart = a != b
        if not apart.any():
            return labels
        left, right, a, b = left[apart], right[apart], a[apart], b[apart]
        parent = np.arange(len(labels))
        np.minimum.at(parent, np.maximum(a, b), np.minimum(a, b))
        while True:
            jumped = parent[parent]
            if (jumped == parent).all():
                break
            parent = jumped
        labels = parent[labels]


def trie_links(fps: np.ndarray, starts: np.ndarray, stops: np.ndarray, budget: int) -> np.ndarray:
    """Component label of each fingerprint after linking, inside each range, all within `budget`.

    `fps` is sorted inside every range [start, stop). A trie node is a range and a depth, and
    its children are cut by the next bit. Pairs of nodes go down together with the number of
    bits in which their prefixes differ; a pair over budget is dropped, and so is one whose
    two sides are already linked throughout. Small budgets come first to make that common.
    """
    labels = np.arange(len(fps))
    wide = stops - starts > 1
    starts, stops = starts[wide], stops[wide]
    if not len(starts):
        return labels
    ones = [np.concatenate(([0], np.cumsum((fps >> np.uint64(BITS - 1 - d)) & np.uint64(1), dtype=np.int64))) for d in range(BITS)]
    for allowed in sorted({min(1, budget), budget}):
        stack = [(0, starts, stops, starts, stops, np.zeros(len(starts), dtype=np.int8))]
        while stack:
            depth, alo, ahi, blo, bhi, err = stack.pop()
            if len(alo) > FRONTIER:
                for at in range(0, len(alo), FRONTIER):
                    stack.append((depth, *(x[at : at + FRONTIER] for x in (alo, ahi, blo, bhi, err))))
                continue
            single = (ahi - alo == 1) & (bhi - blo == 1)
            pairs = single & (alo != blo)
            if pairs.any():
                near = np.bitwise_count(fps[alo[pairs]] ^ fps[blo[pairs]]) <= allowed
                labels = merge(labels, alo[pairs][near], blo[pairs][near])
            turn = np.flatnonzero(np.concatenate((labels[1:] != labels[:-1], [True])))
            run_end = turn[np.searchsorted(turn, np.arange(len(labels)))] + 1
            joined = (labels[alo] == labels[blo]) & (run_end[alo] >= ahi) & (run_end[blo] >= bhi)
            live = ~single & ~joined
            if depth == BITS or not live.any():
                continue
            alo, ahi, blo, bhi, err = (x[live] for x in (alo, ahi, blo, bhi, err))
            count = ones[depth]
            amid, bmid = ahi - (count[ahi] - count[alo]), bhi - (count[bhi] - count[blo])
            same = alo == blo
            children = [
                (alo, amid, blo, bmid, err), (amid, ahi, bmid, bhi, err), (alo, amid, bmid, bhi, err + 1),
                tuple(x[~same] for x in (amid, ahi, blo, bmid, err + 1)),
            ]
            grown = [np.concatenate(x) for x in zip(*children)]
            keep = (grown[0] < grown[1]) & (grown[2] < grown[3]) & (grown[4] <= allowed)
            if keep.any():
                stack.append((depth + 1, *(x[keep] for x in grown)))
    return labels


def bucket_stars(batches: Iterator[pa.RecordBatch], budget: int, hold: int) -> Iterator[pa.RecordBatch]:
    """Stars (a, b) of linked fingerprints; rows arrive sorted by mask, bucket and fingerprint."""
    kept: list[np.ndarray] = []
    size = 0

    def solve(rows: np.ndarray) -> pa.RecordBatch:
        turn = np.flatnonzero(np.any(rows[1:, :2] != rows[:-1, :2], axis=1)) + 1
        starts, stops = np.concatenate(([0], turn)), np.concatenate((turn, [len(rows)]))
        group = np.repeat(np.arange(len(starts)), stops - starts)
        fps = np.ascontiguousarray(rows[:, 2]).view(np.uint64)
        fps = fps[np.lexsort((fps, group))]  # unsigned order inside each bucket
        labels = trie_links(fps, starts, stops, budget)
        tied = np.flatnonzero(labels != np.arange(len(labels)))
        signed = fps.view(np.int64)
        return pa.RecordBatch.from_arrays([pa.array(signed[tied]), pa.array(signed[labels[tied]])], ["a", "b"])

    for batch in batches:
        if not batch.num_rows:
            continue
        kept.append(np.stack([np.asarray(batch.column(i)) for i in range(3)], axis=1))
        size += batch.num_rows
        if size >= hold:
            rows = np.concatenate(kept)
            last = np.flatnonzero(np.any(rows[:, :2] != rows[-1, :2], axis=1))
            cut = int(last[-1]) + 1 if len(last) else 0  # the last bucket may go on
            if cut:
                yield solve(rows[:cut])
            kept, size = [rows[cut:]], len(rows) - cut
    if size:
        yield solve(np.concatenate(kept))


def dealt(rows: DataFrame, budget: int, spare: int) -> DataFrame:
    """(mask, bucket, fp): each row of (mask, fp) once for every deal below its mask."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            masks, fps = np.asarray(batch.column(0)), np.asarray(batch.column(1))
            for mask in np.unique(masks):
                own = fps[masks == mask]
                for deal in deals(budget, spare, int(mask) & ALL):
                    signed = np.array([deal], dtype=np.uint64).view(np.int64)[0]
                    columns = [np.full(len(own), signed), own & signed, own]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["mask", "bucket", "fp"])

    return rows.select("mask", "fp").mapInArrow(lean(run), "mask long, bucket long, fp long")


def linked(fps: DataFrame, budget: int, limit: int = BUCKET, spare: int | None = None) -> DataFrame:
    """Edges (a, b) that connect exactly the different fingerprints within `budget` bits, transitively.

    A bucket of more than `limit` fingerprints is cut into parts by hash, and every pair of
    parts is a bucket of its own, so no task holds more than about `limit` and no link is lost.
    """
    if spare is None:
        spare = spare_blocks(fps.count(), budget)
    rows = dealt(fps.select(F.lit(0).cast("long").alias("mask"), "fp"), budget, spare)
    sizes = rows.groupBy("mask", "bucket").agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") > limit)
    large = pinned(sizes.select("mask", "bucket", F.ceil(F.col("_n") * 2 / limit).alias("_parts")), "large")
    if large.take(1):
        known = rows.join(large, ["mask", "bucket"], "left").withColumn("_parts", F.coalesce("_parts", F.lit(1).cast("long")))
        own = F.pmod(F.xxhash64("fp"), F.col("_parts"))
        known = known.withColumn("_own", own).withColumn("_other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_parts") - 1)))
        pair = F.xxhash64("bucket", F.least("_own", "_other"), F.greatest("_own", "_other"))  # a collision only joins two buckets
        rows = known.select("mask", F.when(F.col("_parts") > 1, pair).otherwise(F.col("bucket")).alias("bucket"), "fp")
    laid = rows.repartition("mask", "bucket").sortWithinPartitions("mask", "bucket", "fp")
    return laid.mapInArrow(lean(lambda batches: bucket_stars(batches, budget, 4 * limit)), "a long, b long")


def near_groups(
    docs: DataFrame, width: int = 4, budget: int = 4, key: str = "doc_id", text: str = "text", limit: int = BUCKET
) -> DataFrame:
    """(key, fingerprint, component_id) of every row of `docs`.

    Null and empty texts and texts of white space have fingerprint zero and are linked like
    any other. component_id is the least key that links reach; a null key never names a
    component unless all its rows have none. Rows that repeat share their component. An
    empty table gives an empty result, and columns beside key and text are not carried. Of
    fingerprints that more than 1 / HOT of all rows have there are fewer than HOT; what they belong
    to is broadcast, so their rows stay where they are.
    """
    prints = pinned(fingerprints(docs, width, key, text), "fingerprints")
    least = pinned(prints.groupBy("fp").agg(F.min(key).alias("_least"), F.count(F.lit(1)).alias("_copies")), "different")
    stars = star_components(linked(least.select("fp"), budget, limit), lambda df: pinned(df, "stars"))
    rooted = least.join(stars.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    heads = rooted.groupBy("root").agg(F.min("_least").alias("component_id"))
    named = pinned(rooted.join(heads, "root").select("fp", "component_id", "_copies"), "named")
    many = (named.agg(F.sum("_copies")).first()[0] or 0) / HOT
    hot = F.broadcast(named.where(F.col("_copies") > many).select("fp", "component_id"))
    others = prints.join(hot.select("fp"), "fp", "left_anti")
    both = prints.join(hot, "fp").unionByName(others.join(named.where(F.col("_copies") <= many).select("fp", "component_id"), "fp"))
    return both.select(key, F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_near(docs: DataFrame, width: int = 5, budget: int = 4, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of `docs`, all columns, that stay: of each component those with its least key.

    Rows are told apart by key and text: a repeated key loses only the rows whose own component
    has a smaller key. Rows with a null key stay.
    """
    marked = docs.withColumn("_mark", F.xxhash64(text))
    own = fingerprints(marked.select("_mark", text), width, "_mark", text).distinct()
    own = own.select("_mark", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"))
    groups = near_groups(docs.select(key, text), width, budget, key, text).select("fingerprint", "component_id").distinct()
    gone = marked.select(key, "_mark").join(own.join(groups, "fingerprint"), "_mark").where(F.col(key) > F.col("component_id"))
    return marked.join(gone.select(key, "_mark").distinct(), [key, "_mark"], "left_anti").select(*docs.columns)


def op1_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    """All documents with fingerprint and component; null and empty texts have fingerprint zero, repeated rows repeat."""
    return near_groups(table(spark, sf_dir, "documents"), width=4, budget=4)
