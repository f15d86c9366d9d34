"""Near duplicates by exact Jaccard similarity of word shingles.

Texts whose shingle sets share 0.8 or more are linked. SimHash fingerprints of the sets meet first, in
the binary-trie self-join within BUDGET bits, and each set is judged against one of its group, on the
whole sets like every candidate. Similarities down to 0.8 differ in more bits than a trie can carry
(measured in the README), so further candidates are pairs that agree on one of BANDS groups of ROWS least hashes, which a pair at 0.8 misses with a chance of 5e-8; each candidate
is then judged on the whole sets, so nothing below the bound is linked. Pairs already in one
component are never built: groups of many copies are joined in rounds, by a star in each bucket,
until the pairs that are left are few, and those are judged one by one. A pair's sets are fetched
only if their sketches, one parity bit for each of PARITIES classes of hashes, allow ALIKE: classes
of different parity are a lower bound of the shingles that only one of the sets has.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphscc.llm.common import lean, pinned
from graphscc.llm.simhash import BITS, linked
from graphscc.operators.undirected import star_components
from graphscc.session import counted

SEED = 42
BUDGET = 4  # bits within which fingerprints meet in the trie
BANDS = 32
ROWS = 4  # least hashes that a band holds
PORTION = 1 << 20  # shingles that one output batch holds, about
BLOCK = 4096  # shingles that are permuted at once
ALIKE = (4, 5)  # least similarity, as a fraction
FEW = 1  # pairs for each row of a shared bucket that are looked at at once
PARITIES = 1024  # bits of a sketch; long sets pass it more often, which costs time and loses nothing
STALLED = 0.7  # a round that leaves more of the pairs than this was the last

_RNG = np.random.default_rng(SEED)
FACTORS = _RNG.integers(0, 2**64, BANDS * ROWS, dtype=np.uint64) | np.uint64(1)
MASKS = _RNG.integers(0, 2**64, BANDS * ROWS, dtype=np.uint64)


def shingles(text: bytes | None, width: int) -> np.ndarray:
    """Sorted different hashes of the word shingles; a text of at most `width` words is one shingle."""
    words = (text or b"").lower().split()
    if not words:
        return np.zeros(0, dtype=np.uint64)
    joined = b" ".join(words)
    if len(words) <= width:
        return np.array([xxhash.xxh64_intdigest(joined, SEED)], dtype=np.uint64)
    sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    ends = np.cumsum(sizes + 1) - 1
    spans = zip((ends - sizes)[: len(words) - width + 1].tolist(), ends[width - 1 :].tolist())
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(joined[s:e], SEED) for s, e in spans), dtype=np.uint64, count=len(words) - width + 1))


def band_keys(found: np.ndarray) -> list[int]:
    """One signed bucket number for each band; none for an empty set."""
    if not len(found):
        return []
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(found), BLOCK):
        mixed = (found[at : at + BLOCK, None] ^ MASKS) * FACTORS
        least = np.minimum(least, (mixed ^ (mixed >> np.uint64(32))).min(axis=0))
    whole = least.tobytes()
    size = 8 * ROWS
    keys = [xxhash.xxh64_intdigest(whole[b * size : (b + 1) * size], b) for b in range(BANDS)]
    return np.array(keys, dtype=np.uint64).view(np.int64).tolist()


def majority(found: np.ndarray) -> int:
    """SimHash of a set of hashes: the bits that more than half of them have; zero for an empty set."""
    votes = np.zeros(BITS, dtype=np.int64)
    for at in range(0, len(found), BLOCK):
        votes += np.unpackbits(found[at : at + BLOCK].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(votes * 2 > len(found), bitorder="little").view("<i8")[0])


def sketch(found: np.ndarray) -> np.ndarray:
    """Parity of the number of hashes in each of PARITIES classes, 64 classes a signed long."""
    odd = np.bincount((found % np.uint64(PARITIES)).astype(np.int64), minlength=PARITIES) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view("<i8")


def may_be_alike(size: Column, bits: Column, other_size: Column, other_bits: Column) -> Column:
    """False only for sets that can't reach ALIKE by their sizes and sketches."""
    part, whole = ALIKE
    apart = sum((F.bit_count(bits[i].bitwiseXOR(other_bits[i])) for i in range(PARITIES // 64)), F.lit(0))
    apart = F.greatest(apart, F.abs(size - other_size))
    return apart * (whole + part) <= (size + other_size) * (whole - part)


def shingle_sets(docs: DataFrame, width: int, key: str, text: str) -> DataFrame:
    """(key, mark, set_id, size, fp, sketch, bands, shingles) of each row; mark tells the rows of a key apart by text."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = 0
            while at < batch.num_rows:
                ids, bands, forms, prints, sets, size, begin = [], [], [], [], [], 0, at
                while at < batch.num_rows and size < PORTION:
                    found = shingles(batch.column(2)[at].as_py(), width)
                    ids.append(xxhash.xxh3_64_intdigest(found.tobytes()))
                    bands.append(band_keys(found))
                    forms.append(sketch(found))
                    prints.append(majority(found))
                    sets.append(found.view(np.int64))
                    size += len(found)
                    at += 1
                ends = np.concatenate(([0], np.cumsum([len(s) for s in sets]))).astype(np.int32)
                columns = [
                    *(batch.column(i).slice(begin, at - begin) for i in (0, 1)), pa.array(np.array(ids, dtype=np.uint64).view(np.int64)),
                    pa.array([len(s) for s in sets], pa.int64()), pa.array(prints, pa.int64()), pa.array(forms, pa.list_(pa.int64())),
                    pa.array(bands, pa.list_(pa.int64())), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(sets))),
                ]
                yield pa.RecordBatch.from_arrays(columns, [key, "mark", "set_id", "size", "fp", "sketch", "bands", "shingles"])

    slim = docs.select(F.col(key), F.xxhash64(text).alias("_mark"), F.col(text).cast("binary").alias("_text"))
    return slim.mapInArrow(lean(run), f"`{key}` {kind}, mark long, set_id long, size long, fp long, sketch array<long>, bands array<long>, shingles array<long>")


def alike(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Those of the different pairs (a, b) whose whole sets reach ALIKE."""
    part, whole = ALIKE
    ends = pairs.select(F.explode(F.array("a", "b")).alias("set_id")).distinct()
    near = sets.select("set_id", "shingles").join(ends, "set_id", "left_semi").dropDuplicates(["set_id"])
    near = pinned(near, "candidates")
    left = near.select(F.col("set_id").alias("a"), F.col("shingles").alias("x"))
    right = near.select(F.col("set_id").alias("b"), F.col("shingles").alias("y"))
    both, total = F.size(F.array_intersect("x", "y")), F.size("x") + F.size("y")
    return pairs.join(left, "a").join(right, "b").where(both * (part + whole) >= total * part).select("a", "b")


def against_heads(formed: DataFrame, order: Column) -> DataFrame:
    """Pairs (a, b) of every set (bucket, set_id, root, size, sketch) and the one of its bucket that is least in `order`, if they may be alike."""
    heads = formed.groupBy("bucket").agg(F.min(F.struct(order.alias("h"), "set_id", "root", "size", "sketch")).alias("head"))
    fits = may_be_alike(F.col("size"), F.col("sketch"), F.col("head.size"), F.col("head.sketch"))
    met = formed.join(heads, "bucket").where((F.col("root") != F.col("head.root")) & fits)
    return met.select(F.least("set_id", "head.set_id").alias("a"), F.greatest("set_id", "head.set_id").alias("b"))


def trie_pairs(forms: DataFrame) -> DataFrame:
    """Pairs (a, b) of a set and the head of its group; groups are linked by fingerprints within BUDGET bits."""
    prints = forms.select("fp").distinct()
    groups = star_components(linked(prints, BUDGET), lambda df: pinned(df, "stars"))
    tied = forms.join(groups.withColumnRenamed("node", "fp").withColumnRenamed("root", "bucket"), "fp", "left")
    tied = tied.withColumn("bucket", F.coalesce("bucket", "fp")).withColumn("root", F.col("set_id"))
    return against_heads(tied, F.col("set_id"))


def set_components(sets: DataFrame) -> DataFrame:
    """(set_id, root) of the sets that are linked with another: components of all pairs within ALIKE."""
    dealt = sets.select("set_id", F.explode("bands").alias("bucket"))
    mixed = dealt.groupBy("bucket").agg(F.min("set_id").alias("lo"), F.max("set_id").alias("hi")).where("lo <> hi")
    shared, held = counted(dealt.join(mixed.select("bucket"), "bucket", "left_semi").distinct(), "shared")
    forms = pinned(sets.select("set_id", "size", "fp", "sketch").dropDuplicates(["set_id"]), "forms")
    first = alike(pinned(trie_pairs(forms).distinct(), "met"), sets)
    stars = pinned(star_components(first, lambda df: pinned(df, "stars")), "rooted")
    named = shared.withColumn("root", F.col("set_id"))  # every bucket holds two sets at least
    before, turn = None, 0
    while True:
        named = named.drop("root").join(stars.withColumnRenamed("node", "set_id"), "set_id", "left")
        named = pinned(named.withColumn("root", F.coalesce("root", "set_id")), "named")  # buckets that were closed stay closed
        parts = named.groupBy("bucket", "root").agg(F.count(F.lit(1)).cast("double").alias("n"))
        parts = parts.groupBy("bucket").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("own"))
        parts = pinned(parts.where("n * n > own"), "open")
        left = parts.agg(F.sum((F.col("n") * F.col("n") - F.col("own")) / 2)).first()[0] or 0
        last = left <= FEW * held or (before is not None and left > STALLED * before)
        named = named.join(parts.select("bucket"), "bucket", "left_semi")
        formed = named.join(forms.drop("fp"), "set_id")
        if last:
            other = formed.select("bucket", *[F.col(c).alias("_" + c) for c in ("set_id", "root", "size", "sketch")])
            fits = may_be_alike(F.col("size"), F.col("sketch"), F.col("_size"), F.col("_sketch"))
            met = formed.join(other, "bucket").where(F.expr("set_id < _set_id and root <> _root") & fits)
            met = met.select(F.col("set_id").alias("a"), F.col("_set_id").alias("b"))
        else:
            met = against_heads(formed, F.xxhash64(F.lit(turn), F.col("set_id")))
        edges = alike(pinned(met.distinct(), "met"), sets)
        edges = edges.unionByName(stars.select(F.col("node").alias("a"), F.col("root").alias("b")))
        stars = star_components(edges, lambda df: pinned(df, "stars"))
        if last:
            return stars.withColumnRenamed("node", "set_id")
        stars = pinned(stars, "rooted")
        before, turn = left, turn + 1


def near_sets(docs: DataFrame, width: int = 5, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, mark, component_id) of every row of `docs`: the least key that links reach.

    Texts with equal sets are linked, and so are those without words.
    """
    sets = pinned(shingle_sets(docs, width, key, text), "sets")
    least = sets.groupBy("set_id").agg(F.min(key).alias("_least"))
    rooted = pinned(least.join(set_components(sets), "set_id", "left").withColumn("root", F.coalesce("root", "set_id")), "rooted")
    heads = rooted.groupBy("root").agg(F.min("_least").alias("component_id"))
    return sets.select(key, "mark", "set_id").join(rooted.join(heads, "root").select("set_id", "component_id"), "set_id").drop("set_id")


def keep_alike(docs: DataFrame, width: int = 5, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of `docs`, all columns, that stay: of each component those with its least key.

    Rows are told apart by key and text, so a repeated key loses only the rows that have a
    smaller partner. Rows with a null key stay.
    """
    gone = near_sets(docs.select(key, text), width, key, text).where(F.col(key) > F.col("component_id"))
    gone = gone.select(key, F.col("mark").alias("_mark")).distinct()
    return docs.withColumn("_mark", F.xxhash64(text)).join(gone, [key, "_mark"], "left_anti").select(*docs.columns)
