"""Baselines: forward-backward search, its improved form over regions, colouring, closure.

All return merge logs (node, root) and round records, like the main method.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.config import SccConfig
from graphscc.operators.undirected import star_components
from graphscc.plans import phases
from graphscc.session import Grown, counted, pinned

Found = tuple[list[DataFrame], list[dict]]


def reach(edges: DataFrame, start: DataFrame, by: list[str], backward: bool = False) -> tuple[DataFrame, int]:
    """Vertices (id, by...) that `start` reaches along edges that carry the same `by` columns."""
    a, b = ("dst", "src") if backward else ("src", "dst")
    seen, waves = Grown(start.select("id", *by), "reach"), 0
    step = edges.select(F.col(a).alias("id"), F.col(b).alias("to"), *by)
    while True:
        found = step.join(seen.last, ["id", *by]).select(F.col("to").alias("id"), *by).distinct()
        waves += 1
        if not seen.add(found.join(seen.all().select("id"), "id", "left_anti")):
            return seen.all(), waves


def pivots(edges: DataFrame, how: str, seed: int) -> DataFrame:
    """(region, root): one pivot for each region: random, with the largest degree, or with the largest id."""
    both = edges.select(F.explode(F.array("src", "dst")).alias("id"), "region").groupBy("region", "id").agg(F.count(F.lit(1)).alias("d"))
    keys = {"random": F.xxhash64(F.lit(seed), F.col("id")), "max_degree": F.struct("d", "id"), "max_id": F.col("id")}
    return both.groupBy("region").agg(F.max_by("id", keys[how]).alias("root"))


def pairs_trimmed(edges: DataFrame) -> tuple[DataFrame, DataFrame, int]:
    """(stars, left, edges left): pairs of vertices whose only out-edges, or only in-edges, are each other."""
    out = edges.groupBy(F.col("src").alias("a")).agg(F.min("dst").alias("b"), F.count(F.lit(1)).alias("n")).where("n = 1")
    into = edges.groupBy(F.col("dst").alias("a")).agg(F.min("src").alias("b"), F.count(F.lit(1)).alias("n")).where("n = 1")
    stars = None
    for one in (out, into):
        back = one.select(F.col("a").alias("b"), F.col("b").alias("a"))
        found = one.select("a", "b").join(back, ["a", "b"]).where("a > b").select(F.col("a").alias("node"), F.col("b").alias("root"))
        stars = found if stars is None else stars.unionByName(found)
    stars = pinned(stars.distinct(), "pairs")
    gone = stars.select(F.explode(F.array("node", "root")).alias("id"))
    left = edges.join(gone, F.col("src") == F.col("id"), "left_anti").join(gone, F.col("dst") == F.col("id"), "left_anti")
    return stars, *counted(left, "live")


def weak_regions(edges: DataFrame) -> DataFrame:
    """The same edges with one region for each weakly connected part of each region."""
    found = pinned(star_components(edges.select("src", "dst"), lambda df: pinned(df, "weak")), "weak")
    named = edges.drop("region").join(found.select(F.col("node").alias("src"), F.col("root").alias("region")), "src")
    return named.select("src", "dst", "region")


def forward_backward(edges: DataFrame, cfg: SccConfig, pivot: str = "random", regions: bool = False, trim: int = 1, pairs: bool = False) -> Found:
    """Component of a pivot as forward reach and backward reach in common; remove it; repeat.

    Without regions one pivot is treated at a time. With regions, the rest falls into what is
    ahead of a pivot, behind it, and neither; no component spans two of them, so each region
    has its own pivot in the next round. After the first round, which is meant for a giant
    component, every weakly connected part becomes a region. `trim` removes vertices without in-
    or out-edges first, `pairs` components of two that hang on one side only.
    """
    logs: list[DataFrame] = []
    rounds: list[dict] = []
    live = pinned(edges.withColumn("region", F.lit(0).cast("long")), "live")
    count = live.count()
    for turn in range(100_000):
        if trim:
            live, count = phases.retire(live, trim, True, count)
        if pairs and count:
            stars, live, now = pairs_trimmed(live)
            logs.append(stars)
            if now < count:
                live, count = phases.retire(live, max(1, trim), True, now)
        rounds.append({"round": turn, "edges": count})
        if not count:
            return logs, rounds
        if regions and turn == 1:
            live = pinned(weak_regions(live), "live")
        chosen = pinned(pivots(live, pivot, cfg.seed + turn), "pivots")
        start = chosen.select(F.col("root").alias("id"), "region")
        ahead, w1 = reach(live, start, ["region"])
        behind, w2 = reach(live, start, ["region"], backward=True)
        rounds[-1]["waves"] = w1 + w2
        both = pinned(ahead.join(behind.select("id"), "id", "left_semi").join(chosen, "region"), "both")
        logs.append(pinned(both.where("id <> root").select(F.col("id").alias("node"), "root"), "stars"))
        rest = live
        for end in ("src", "dst"):
            rest = rest.join(both.select(F.col("id").alias(end)), end, "left_anti")
        if regions:
            side = ahead.select("id", F.lit(1).alias("side")).unionByName(behind.select("id", F.lit(2).alias("side")))
            side = pinned(side.join(both.select("id"), "id", "left_anti"), "side")
            for end, name in (("src", "a"), ("dst", "b")):
                rest = rest.join(side.select(F.col("id").alias(end), F.col("side").alias(name)), end, "left").fillna(0, [name])
            mixed = F.xxhash64("region", "a")  # collisions only merge regions, which stays correct
            rest = rest.where("a = b").select("src", "dst", mixed.alias("region"))
        live, count = counted(rest.select("src", "dst", "region"), "live")
    raise RuntimeError("forward-backward search does not end")


def fb_regions(edges: DataFrame, cfg: SccConfig, pivot: str = "random", trim: int = 1) -> Found:
    return forward_backward(edges, cfg, pivot, regions=True, trim=trim, pairs=True)


def colouring(edges: DataFrame, cfg: SccConfig) -> Found:
    """Largest id that reaches a vertex forwards, then backward reach inside the colour; repeat."""
    plain = replace(cfg, priority="random", pivot_mode="colour", retire_pivots=True)
    logs: list[DataFrame] = []
    rounds: list[dict] = []
    live = edges.count()
    for turn in range(cfg.max_rounds * 10):
        edges, live = phases.retire(edges, 1, True, live)
        rounds.append({"round": turn, "edges": live})
        if not live:
            return logs, rounds
        stars, left, rounds[-1]["waves"] = phases.pivot_closure(edges, None, plain, turn)
        edges, live = counted(left, "live")
        logs.append(stars)
    raise RuntimeError("colouring does not end")


def closure(edges: DataFrame, cfg: SccConfig, most: int = 3000) -> Found:
    """Mutual pairs of the transitive closure, by semi-naive joins; for small graphs only."""
    n = phases.ends(edges).count()
    if n > most:
        raise ValueError(f"the closure of {n} vertices may have {n * n} pairs; the bound is {most} vertices")
    pairs, rounds = pinned(edges.select("src", "dst").withColumn("new", F.lit(True)), "pairs"), []
    while pairs.where("new").take(1):
        hop = edges.select(F.col("src").alias("dst"), F.col("dst").alias("to"))
        found = pairs.where("new").join(hop, "dst").select("src", F.col("to").alias("dst")).distinct()
        found = found.join(pairs.select("src", "dst"), ["src", "dst"], "left_anti")
        pairs = pinned(pairs.withColumn("new", F.lit(False)).unionByName(found.withColumn("new", F.lit(True))), "pairs")
        rounds.append({"round": len(rounds)})
    back = pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    mutual = pairs.select("src", "dst").join(back, ["src", "dst"])
    least = mutual.groupBy("src").agg(F.min("dst").alias("root"))
    return [least.where("src > root").select(F.col("src").alias("node"), "root")], rounds
