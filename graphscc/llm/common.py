"""Helpers that several training-data operators share: tables, ranks, samples."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphscc.session import pinned, shared_dir

__all__ = ["bounded_sample", "globally_ranked", "held_out", "kept", "lean", "pinned", "shared_dir", "table"]

ROW_BITS = 33  # monotonically_increasing_id keeps the row inside a partition in its low 33 bits


_kept: dict[tuple[str, str], object] = {}


def kept(kind: str, name: str, make: Callable[[], object]) -> object:
    """What a worker makes once and keeps between tasks of one kind; tasks of other kinds drop it, see `lean`."""
    if (kind, name) not in _kept:
        _kept[kind, name] = make()
    return _kept[kind, name]


def let_go(kind: str | None) -> None:
    """Drop what tasks of other kinds than `kind` have kept."""
    for other in [k for k in _kept if k[0] != kind]:
        del _kept[other]


def hand_back() -> None:
    """Give memory that is no longer used to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc has it
    if trim is not None:
        trim(0)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], kind: str | None = None) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """`run` as a task that leaves its worker small: Spark uses workers again for whatever comes next, beside a JVM that keeps growing."""

    def held(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        let_go(kind)
        yield from run(batches)
        hand_back()

    return held


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Table `name` of a data folder, read by Spark alone, so any Hadoop path works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def globally_ranked(df: DataFrame, order: list[str], rank: str) -> DataFrame:
    """Add `rank`: the gapless position from 0 in the total order of the columns `order`.

    A range exchange sorts all rows; only one count per partition is gathered, so no task sees
    more than its range. Ties are broken by all other columns; rows that agree in everything
    are interchangeable.
    """
    ties = order + [c for c in df.columns if c not in order]
    spread = (
        df.repartitionByRange(*order)
        .sortWithinPartitions(*ties)
        .withColumn("_at", F.monotonically_increasing_id())
    )
    held = pinned(spread, "ranked")
    part = F.shiftright("_at", ROW_BITS)
    sizes = held.groupBy(part.alias("_part")).agg(F.count(F.lit(1)).alias("_n")).collect()  # one row a partition
    start, offsets = 0, []
    for row in sorted(sizes, key=lambda r: r["_part"]):
        offsets.append((row["_part"], start))
        start += row["_n"]
    starts = df.sparkSession.createDataFrame(offsets, "_part long, _start long")
    return (
        held.withColumn("_part", part)
        .join(F.broadcast(starts), "_part")
        .withColumn(rank, F.col("_start") + (F.col("_at") - F.shiftleft(F.col("_part"), ROW_BITS)))
        .drop("_part", "_start", "_at")
    )


def held_out(doc_id: Column) -> Column:
    """True for rows whose labels no model may see."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5 == F.lit(0)


def bounded_sample(df: DataFrame, key: str, rows: int, salt: int = 7) -> DataFrame:
    """At most `rows` rows of `df`: those with the smallest hashes of `key`, one row for each key.

    A first cut by the share that is needed keeps all but a few times `rows` hashes from
    travelling; the sample itself is a filter on the scan. Rows without a key are left out. Of
    rows that repeat a key the one whose other columns have the least hash is taken.
    """
    mark = F.xxhash64(F.lit(salt), F.col(key))
    keyed = df.where(F.col(key).isNotNull())
    there = keyed.count()
    marks = keyed.select(mark.alias("m"))
    if there > 8 * rows:
        marks = marks.where(F.col("m") <= F.lit(int(-(2**63) + 2**64 * (4 * rows / there))))
    least = marks.distinct().orderBy("m").limit(rows)
    top = least.agg(F.max("m")).first()[0]
    taken = keyed.where(mark <= F.lit(top if top is not None else -(2**63)))
    others = [c for c in df.columns if c != key]
    if not others:
        return taken.distinct()
    one = taken.groupBy(key).agg(F.min_by(F.struct(*others), F.xxhash64(*others)).alias("_one"))
    return one.select(*[F.col(key) if c == key else F.col("_one").getField(c).alias(c) for c in df.columns])
