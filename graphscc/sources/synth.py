"""Synthetic graphs: parallel compositions with closed forms, and random families.

A composition runs components side by side: a state is a number in mixed radix, and a step
moves one component while the others rest. Its successors are column expressions, so it serves
as an implicit graph as well as an edge table.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphscc.model import ImplicitGraph
from graphscc.operators.successors import ExprSuccessors

Part = tuple[str, int]  # kind and size: line or cycle of so many vertices, tree of so many levels below the root


def part_size(part: Part) -> int:
    kind, size = part
    if kind not in ("line", "cycle", "tree") or size < (0 if kind == "tree" else 1):
        raise ValueError(f"unknown component {part!r}")
    return 2 ** (size + 1) - 1 if kind == "tree" else size


def states(parts: Sequence[Part]) -> int:
    n = 1
    for part in parts:
        n *= part_size(part)
    return n


def moves(parts: Sequence[Part]) -> list[Column]:
    """One expression over `id` for each possible step; null where it does not apply."""
    out: list[Column] = []
    stride = 1
    for kind, size in parts:
        n = part_size((kind, size))
        digit = F.floor(F.col("id") / F.lit(stride)).cast("long") % n
        if kind == "line":
            out.append(F.when(digit < n - 1, F.col("id") + stride))
        elif kind == "cycle":
            out.append(F.col("id") + (F.when(digit < n - 1, F.lit(1)).otherwise(F.lit(1 - n)) * F.lit(stride)).cast("long"))
        else:
            for child in (1, 2):
                to = digit * 2 + child
                out.append(F.when(to < n, F.col("id") + (to - digit) * stride))
        stride *= n
    return out


def product(spark: SparkSession, parts: Sequence[Part]) -> DataFrame:
    """Edge table of a parallel composition; made where it is used, without a shuffle."""
    return ExprSuccessors(moves(parts)).of(spark.range(states(parts)).toDF("id"))


def implicit_product(spark: SparkSession, parts: Sequence[Part]) -> ImplicitGraph:
    """The same graph from state 0 with a successor function only."""
    return ImplicitGraph(spark.createDataFrame([(0,)], "id long"), ExprSuccessors(moves(parts)))


def cycle2_tree(spark: SparkSession, x: int, y: int) -> DataFrame:
    return product(spark, [("cycle", x), ("cycle", x), ("tree", y)])


def line2_cycle2(spark: SparkSession, x: int, y: int) -> DataFrame:
    """Cycles count first, so the states of one component have neighbouring numbers."""
    return product(spark, [("cycle", y), ("cycle", y), ("line", x), ("line", x)])


def cycle2_tree_profile(x: int, y: int) -> dict[str, int]:
    """Closed forms for x of two or more."""
    t = 2 ** (y + 1)
    return {"vertices": x * x * (t - 1), "edges": x * x * (3 * t - 4), "sccs": t - 1, "largest": x * x, "depth": 2 * (x - 1) + y}


def line2_cycle2_profile(x: int, y: int) -> dict[str, int]:
    """Closed forms for y of two or more."""
    return {
        "vertices": x * x * y * y, "edges": 2 * x * x * y * y + 2 * x * (x - 1) * y * y,
        "sccs": x * x, "largest": y * y, "depth": 2 * (x - 1) + 2 * (y - 1),
    }


def uniform(spark: SparkSession, n: int, m: int, seed: int = 1) -> DataFrame:
    """m edges between uniformly chosen ends, repeats and loops possible."""
    end = lambda k: F.pmod(F.xxhash64(F.lit(seed), F.lit(k), F.col("i")), F.lit(n))
    return spark.range(m).toDF("i").select(end(0).alias("src"), end(1).alias("dst"))


def rmat(spark: SparkSession, scale: int, m: int, seed: int = 1, quarters: Sequence[float] = (0.57, 0.19, 0.19, 0.05)) -> DataFrame:
    """m edges of a recursive power-law graph over 2^scale vertices: a quarter of the matrix per bit."""
    a, b, c = quarters[0], quarters[0] + quarters[1], sum(quarters[:3])
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for bit in range(scale):
        u = F.pmod(F.xxhash64(F.lit(seed), F.lit(bit), F.col("i")), F.lit(1 << 30)) / float(1 << 30)
        src = src + F.when(u >= b, 1 << bit).otherwise(0)
        dst = dst + F.when(((u >= a) & (u < b)) | (u >= c), 1 << bit).otherwise(0)
    return spark.range(m).toDF("i").select(src.alias("src"), dst.alias("dst"))


def cliques(spark: SparkSession, count: int, size: int) -> DataFrame:
    """`count` complete digraphs in a row; one edge leads from each to the next."""
    pairs = spark.range(count * size * size).toDF("i")
    inner = F.floor(F.col("i") / size).cast("long")
    block = F.floor(inner / size).cast("long")
    edges = pairs.select(inner.alias("src"), (block * size + F.col("i") % size).alias("dst")).where("src <> dst")
    bridges = spark.range(max(0, count - 1)).select((F.col("id") * size).alias("src"), ((F.col("id") + 1) * size).alias("dst"))
    return edges.unionByName(bridges)


FAMILIES = {"tree": lambda s, n: product(s, [("tree", n)]), "cycle": lambda s, n: product(s, [("cycle", n)]), "line": lambda s, n: product(s, [("line", n)])}
