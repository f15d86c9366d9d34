"""Vertex keys as longs and back."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.model import Graph
from graphscc.session import pinned

WHOLE = {"tinyint", "smallint", "int", "bigint"}


@dataclass(frozen=True)
class Coded:
    """A simple graph over longs: edges(src, dst), ids(id, code) with the original keys."""

    edges: DataFrame
    ids: DataFrame


def encode(graph: Graph, hashed: bool = True) -> Coded:
    """Whole numbers are their own codes; other keys get XXH64, or a row number if two collide.

    64-bit hashes of 10^12 keys do collide, so the codes are audited; the numbered codes cost
    two joins of the edges and are unique by construction.
    """
    ids = graph.ids()
    if graph.edges.schema["src"].dataType.simpleString() in WHOLE:
        edges = graph.simple().select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
        return Coded(pinned(edges, "edges"), pinned(ids.withColumn("code", F.col("id").cast("long")), "ids"))
    named = pinned(ids.withColumn("code", F.xxhash64("id")), "ids")
    if hashed and not collisions(named):
        edges = graph.simple().select(F.xxhash64("src").alias("src"), F.xxhash64("dst").alias("dst"))
        return Coded(pinned(edges, "edges"), named)
    named = pinned(named.select("id", F.monotonically_increasing_id().alias("code")), "ids")
    tails = named.select(F.col("id").alias("src"), F.col("code").alias("s"))
    heads = named.select(F.col("id").alias("dst"), F.col("code").alias("d"))
    edges = graph.simple().join(tails, "src").join(heads, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"))
    return Coded(pinned(edges, "edges"), named)


def collisions(ids: DataFrame) -> int:
    """Codes that more than one key has."""
    return ids.groupBy("code").count().where("count > 1").count()


def decode(coded: Coded, labels: DataFrame) -> DataFrame:
    """(vertex, component): each key with the least key of those that share its label.

    `labels` (node, root) names only nodes that hang below another one.
    """
    known = labels.select(F.col("node").alias("code"), "root")
    marked = coded.ids.join(known, "code", "left").withColumn("root", F.coalesce("root", "code"))
    least = marked.groupBy("root").agg(F.min("id").alias("component"))
    return marked.join(least, "root").select(F.col("id").alias("vertex"), "component")
