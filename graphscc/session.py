"""Shared folder and pinned tables: how iterative plans cut their lineage."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: the session's checkpoint folder.

    Only in local mode, where driver and executors are one process, a temporary one is made if no
    spark.checkpoint.dir is set; on a cluster that is an error, since tables would be scattered.
    """
    context = spark.sparkContext
    if not context.getCheckpointDir():
        named = context.getConf().get("spark.checkpoint.dir")
        if not named and not (context.master == "local" or context.master.startswith("local[")):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="graphscc-"))
    return context.getCheckpointDir()


def pinned(df: DataFrame, tag: str = "table") -> DataFrame:
    """Write `df` to the shared folder and read it again.

    This cuts the lineage: a lost executor costs a re-read, not a recomputation, and what
    several later jobs need is computed once. The reread columns are pruned like any Parquet.
    """
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    held = df.sparkSession.read.schema(df.schema).parquet(path)
    held._pinned = [path]
    return held


def counted(df: DataFrame, tag: str = "table") -> tuple[DataFrame, int]:
    """A pinned table and its number of rows, which is observed while it is written."""
    seen = Observation()
    held = pinned(df.observe(seen, F.count(F.lit(1)).alias("rows")), tag)
    return held, int(seen.get.get("rows", 0))


@contextmanager
def shuffles_dropped(spark: SparkSession) -> Iterator[None]:
    """Inside, a query's shuffle files go when it ends, not when the driver happens to collect its garbage.

    For tables that are pinned one after the other; what else reads a shuffle again makes it again.
    """
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if before is None else spark.conf.set(key, before)


class Grown:
    """A table that grows by whole parts: what is there is not written again with every part.

    Once there are many parts, all but the largest are joined into one, so a table of n rows that
    grew in k steps is written O(k / PARTS) times at most and never held by the driver.
    """

    PARTS = 12

    def __init__(self, first: DataFrame, tag: str = "grown"):
        self.tag, self.parts = tag, []
        self.last, self.written = first, 0
        self.add(first)

    def add(self, part: DataFrame) -> int:
        """Append rows; `last` then holds them alone. Returns their number."""
        self.last, n = counted(part, self.tag)
        self.written += n
        if n or not self.parts:
            self.parts.append((n, self.last))
        if len(self.parts) > self.PARTS:
            self.parts.sort(key=lambda p: -p[0])
            joined, size = counted(self.union(self.parts[1:]), self.tag)
            self.written += size
            self.parts = [self.parts[0], (size, joined)]
        return n

    @staticmethod
    def union(parts: list[tuple[int, DataFrame]]) -> DataFrame:
        return parts[0][1].sparkSession.read.schema(parts[0][1].schema).parquet(*[f for _, p in parts for f in p._pinned])

    def all(self) -> DataFrame:
        return self.union(self.parts)


_shipped: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Let Python workers import this package even where their path does not hold it.

    Spark serves a zip of the modules to all executors, once per application. Nothing is done
    where the environment's PYTHONPATH already leads to the package.
    """
    root = Path(__file__).resolve().parent.parent
    context = spark.sparkContext
    known = {os.path.realpath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p}
    if str(root) in known or context.applicationId in _shipped:
        return
    target = Path(tempfile.mkdtemp(prefix="graphscc-")) / "graphscc.zip"
    with zipfile.ZipFile(target, "w") as archive:
        for module in sorted((root / "graphscc").rglob("*.py")):
            archive.write(module, module.relative_to(root))
    context.addPyFile(str(target))
    _shipped.add(context.applicationId)
