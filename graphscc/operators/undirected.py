"""Connected components of an undirected edge table by alternating star contraction."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


def marked(edges: DataFrame, pin: Callable[[DataFrame], DataFrame]) -> tuple[DataFrame, tuple[int, int]]:
    """The pinned table, and its row count and order-free hash sum, which are observed while it is written."""
    seen, mark = Observation(), F.xxhash64("a", "b").cast("decimal(38,0)")
    held = pin(edges.observe(seen, F.count(F.lit(1)).alias("n"), F.sum(mark).alias("s")))
    return held, (int(seen.get.get("n", 0)), int(seen.get.get("s") or 0))


def star_components(
    edges: DataFrame, pin: Callable[[DataFrame], DataFrame], max_rounds: int = 100
) -> DataFrame:
    """(node, root) for every node with a neighbour; root is the least node of its component.

    Each round first hangs larger neighbours onto the least neighbour of a node, then does the
    same downwards; both steps keep connectivity and the table ends as one star per component.
    `pin` writes the table and so cuts the lineage after a round. Nulls and loops are ignored. The driver sees two
    numbers a round.
    """
    a, b = edges.columns[:2]
    now = edges.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b"))
    now, seen = marked(now.where("a is not null and b is not null and a <> b").distinct(), pin)
    for _ in range(max_rounds):
        if seen[0] == 0:
            break
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
        up = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = up.groupBy("a").agg(F.min("b").alias("m"))
        down = up.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        stars = low.select("a", F.col("m").alias("b")).unionByName(down)
        now, found = marked(stars.distinct(), pin)
        if found == seen:
            break
        seen = found
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    leaves = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return leaves.unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
