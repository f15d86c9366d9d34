"""Successor functions of implicit graphs: vertices (id) to edges (src, dst), on demand."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence
from dataclasses import dataclass
from typing import Protocol

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class Successors(Protocol):
    def of(self, frontier: DataFrame) -> DataFrame:
        """Edges (src, dst) that leave the vertices of `frontier` (id)."""


@dataclass(frozen=True)
class TableSuccessors:
    """Edges of a table; laid out by src they need no shuffle of the large side."""

    edges: DataFrame

    def of(self, frontier: DataFrame) -> DataFrame:
        return frontier.select(F.col("id").alias("src")).join(self.edges.select("src", "dst"), "src").where("dst is not null")


@dataclass(frozen=True)
class ExprSuccessors:
    """One column expression over `id` per successor; a null expression gives no edge. No shuffle at all."""

    exprs: Sequence[Column]

    def of(self, frontier: DataFrame) -> DataFrame:
        every = F.explode(F.array_compact(F.array(*self.exprs)))
        return frontier.select(F.col("id").alias("src"), every.alias("dst"))


@dataclass(frozen=True)
class RangeSuccessors:
    """Successors by a theta condition within a window of a number column.

    Rows of `facts` are vertices (id, key, at). From a vertex an edge leads to every other row
    of the same key whose `at` lies more than 0 and at most `width` later. Rows are dealt by
    key and bucket of `width`, so a row meets two buckets only.
    """

    facts: DataFrame
    width: float

    def of(self, frontier: DataFrame) -> DataFrame:
        bucket = F.floor(F.col("at") / self.width)
        start = self.facts.join(frontier.select("id"), "id", "left_semi").select(F.col("id").alias("src"), "key", F.col("at").alias("from"))
        start = start.withColumn("bucket", F.explode(F.array(F.floor(F.col("from") / self.width), F.floor(F.col("from") / self.width) + 1)))
        later = self.facts.select(F.col("id").alias("dst"), "key", "at", bucket.alias("bucket"))
        near = (F.col("at") > F.col("from")) & (F.col("at") - F.col("from") <= self.width)
        return start.join(later, ["key", "bucket"]).where(near).select("src", "dst")


@dataclass(frozen=True)
class PredicateSuccessors:
    """Successors given by any condition over columns s_* of the source and d_* of the target row.

    `equal` names columns that must agree, so that the join has keys. Without any, every vertex
    of the frontier is held against every row, which is refused beyond `most` such pairs.
    """

    facts: DataFrame
    condition: Column
    equal: Sequence[str] = ()
    most: int = 100_000_000

    def of(self, frontier: DataFrame) -> DataFrame:
        s = self.facts.join(frontier.select("id"), "id", "left_semi").select(*[F.col(c).alias(f"s_{c}") for c in self.facts.columns])
        d = self.facts.select(*[F.col(c).alias(f"d_{c}") for c in self.facts.columns])
        if not self.equal and (pairs := s.count() * d.count()) > self.most:
            raise ValueError(f"{pairs} pairs of rows without a common column; name one in `equal`, or raise `most` above {self.most}")
        on = self.condition
        for c in self.equal:
            on = on & (F.col(f"s_{c}") == F.col(f"d_{c}"))
        return s.join(d, on).select(F.col("s_id").alias("src"), F.col("d_id").alias("dst"))


@dataclass(frozen=True)
class FunctionSuccessors:
    """A Python function of one vertex, run on Arrow batches."""

    function: Callable[[object], Iterable]

    def of(self, frontier: DataFrame) -> DataFrame:
        kind = frontier.schema["id"].dataType.simpleString()
        function = self.function

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                pairs = [(v, w) for v in batch.column(0).to_pylist() for w in function(v)]
                columns = [pa.array([p[i] for p in pairs], batch.column(0).type) for i in (0, 1)]
                yield pa.RecordBatch.from_arrays(columns, ["src", "dst"])

        return frontier.select("id").mapInArrow(run, f"src {kind}, dst {kind}")
