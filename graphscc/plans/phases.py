"""Phases of the distributed decomposition; each is a plan over live edges (src, dst).

Merges are stars (node, root): node leaves the graph and stands for root from then on. Every
star joins vertices of one real cycle or of one whole component, and every removed edge has an
end whose component is complete, or ends in different components.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from graphscc.config import SccConfig
from graphscc.kernels.block import settle
from graphscc.session import Grown, counted, pinned

STAR = "node long, root long"
CHANGE = "node long, root long, dead boolean"


def ends(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def retire(edges: DataFrame, steps: int, sources: bool, live: int | None = None) -> tuple[DataFrame, int]:
    """Drop edges into supernodes without live out-edges, and, if all edges are known, out of
    supernodes without live in-edges, at most `steps` times. Those supernodes are complete.
    """
    live = edges.count() if live is None else live
    for _ in range(steps):
        left = edges.join(edges.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi")
        if sources:
            left = left.join(edges.select(F.col("dst").alias("src")).distinct(), "src", "left_semi")
        left, now = counted(left.select(*edges.columns), "live")
        if now == live:
            break
        edges, live = left, now
        if not live:
            break
    return edges, live


def stars_of(src: np.ndarray, dst: np.ndarray) -> pa.RecordBatch:
    """Components of one block's edges as stars, by the set-based kernel."""
    found = settle(src, dst)
    tied = found.node != found.root
    columns = [pa.array(found.node[tied].astype(np.int64)), pa.array(found.root[tied].astype(np.int64))]
    return pa.RecordBatch.from_arrays(columns, ["node", "root"])


def finish(edges: DataFrame) -> DataFrame:
    """All stars of a graph that fits one task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [(np.asarray(b.column(0)), np.asarray(b.column(1))) for b in batches]
        if parts:
            yield stars_of(np.concatenate([s for s, _ in parts]), np.concatenate([d for _, d in parts]))

    return edges.select("src", "dst").repartition(1).mapInArrow(run, STAR)


def local_workers(edges: DataFrame, blocks: int, seed: int | None) -> DataFrame:
    """Changes (node, root, dead) that tasks find, each on one of `blocks` parts of the graph.

    Every edge is sent to the places of both its ends, so a block has all edges of the vertices
    it owns, and no vertex is owned twice. Without `seed` vertices are ranged by id, so ids that
    lie close share a block; with it they are dealt at random. Within a vertex, edges are ranged by
    the other end: a hub's edges may fill many blocks, and then none owns it in this round.
    """
    place = F.col if seed is None else (lambda end: F.xxhash64(F.lit(seed), F.col(end)))
    ends = [F.struct(place(e).alias("at"), F.lit(e == "src").alias("tail"), place(o).alias("far")) for e, o in (("src", "dst"), ("dst", "src"))]
    laid = edges.select("src", "dst").repartition(1)
    if blocks > 1:
        sent = edges.select("src", "dst", F.explode(F.array(*ends)).alias("place")).select("src", "dst", "place.*")
        laid = sent.repartitionByRange(blocks, "at", "far").drop("far")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [[c.to_numpy(zero_copy_only=False) for c in batch.columns] for batch in batches if batch.num_rows]
        if held:
            found = settle(*(np.concatenate(c) for c in zip(*held)))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (found.node, found.root, found.dead)], ["node", "root", "dead"])

    return laid.mapInArrow(run, CHANGE)


def settled(edges: DataFrame, changes: DataFrame) -> DataFrame:
    """Edges after `changes`: dead ends dropped, both ends relabelled, loops and repeats dropped."""
    tail = changes.select(F.col("node").alias("src"), F.col("root").alias("s"), F.col("dead").alias("gone_s"))
    head = changes.select(F.col("node").alias("dst"), F.col("root").alias("d"), F.col("dead").alias("gone_d"))
    moved = edges.join(tail, "src", "left").join(head, "dst", "left")
    moved = moved.where(~F.coalesce("gone_s", F.lit(False)) & ~F.coalesce("gone_d", F.lit(False)))
    moved = moved.select(F.coalesce("s", "src").alias("src"), F.coalesce("d", "dst").alias("dst"))
    return moved.where("src <> dst").distinct()


def random_walks(edges: DataFrame, live: int, cfg: SccConfig, turn: int) -> tuple[DataFrame, DataFrame]:
    """(stars, gone): cycles of one random successor per supernode, and chains into the dead.

    Every supernode points to one random successor, a supernode without any to itself. Pointer
    doubling until the walks are as long as there are supernodes leaves exactly the vertices
    of cycles as images; the largest id on the way names the cycle. A supernode whose walk
    met only single successors up to a dead end is complete.
    """
    chance = F.xxhash64(F.lit(cfg.seed + turn), F.col("src"), F.col("dst"))
    out = edges.groupBy("src").agg(F.min_by("dst", chance).alias("to"), F.count(F.lit(1)).alias("n"))
    every = ends(edges)
    walk = every.join(out, every["id"] == out["src"], "left").select(
        "id", F.coalesce("to", "id").alias("to"), F.col("to").isNull().alias("sink"),
        (F.coalesce("n", F.lit(1)) == 1).alias("single"), F.col("id").alias("top"),
    )
    walk = pinned(walk, "walk")
    for pair in range(0, math.ceil(math.log2(max(2, walk.count()))), 2):
        walk = pinned(doubled(doubled(walk)), f"walk{pair}")
    image = walk.where(~F.col("sink")).select(F.col("to").alias("id")).distinct()
    cycle = walk.where(~F.col("sink")).join(image, "id", "left_semi")
    stars = cycle.where("id <> top").select(F.col("id").alias("node"), F.col("top").alias("root"))
    gone = walk.where(F.col("sink") & F.col("single")).select("id")
    return pinned(stars, "stars"), pinned(gone, "gone")


def doubled(walk: DataFrame) -> DataFrame:
    """Walks of twice the length; `sink` says whether the walk has ended in a dead end."""
    far = walk.select(
        F.col("id").alias("to"), F.col("to").alias("to2"), F.col("sink").alias("sink2"),
        F.col("single").alias("single2"), F.col("top").alias("top2"),
    )
    return walk.join(far, "to").select(
        "id", F.col("to2").alias("to"), (F.col("sink") | F.col("sink2")).alias("sink"),
        (F.col("single") & F.col("single2")).alias("single"), F.greatest("top", "top2").alias("top"),
    )


def single_successors(edges: DataFrame, live: int) -> bool:
    """Whether no supernode has two successors; the exact count is taken only where an estimate allows it."""
    guess = edges.agg(F.approx_count_distinct("src")).first()[0]
    return guess > 0.8 * live and edges.select("src").distinct().count() == live


def single_cycles(edges: DataFrame) -> DataFrame:
    """All stars of a graph in which no supernode has two successors: its cycles, named by their largest id.

    Walks double their length. Only walks from where another one has ended go on, so those before
    a cycle or a dead end go soon; once every walk's end is another's alone, what is left are
    the cycles, and the doubling ends when the largest ids met no longer grow.
    """
    walk = edges.select(F.col("src").alias("id"), F.col("dst").alias("to"), F.col("src").alias("top"), F.lit(True).alias("grew"))
    walk, n = counted(walk, "paths")
    while n:
        far = walk.select(F.col("id").alias("to"), F.col("to").alias("to2"), F.col("top").alias("top2"))
        met = walk.select(F.col("to").alias("id")).distinct()
        further = walk.join(met, "id", "left_semi").join(far, "to")
        further = further.select("id", F.col("to2").alias("to"), F.greatest("top", "top2").alias("top"), (F.col("top2") > F.col("top")).alias("grew"))
        seen, before = Observation(), n
        walk, n = counted(further.observe(seen, F.count_if("grew").alias("grew")), "paths")
        if n == before and not seen.get["grew"]:
            break
    return pinned(walk.where("id <> top").select(F.col("id").alias("node"), F.col("top").alias("root")), "stars")


def pivot_closure(edges: DataFrame, weights: DataFrame | None, cfg: SccConfig, turn: int) -> tuple[DataFrame, DataFrame, int]:
    """(stars, left, waves): the whole component of every pivot, and the edges still open.

    Each supernode learns the highest priority that reaches it, its colour. Who keeps its own
    is a pivot; what reaches the pivot inside its colour is the pivot's component. Edges between
    colours connect different components and go too. mode 'single' uses one pivot only. A wave
    writes the supernodes that it changed, never the others.
    """
    every = ends(edges)
    rank = F.xxhash64(F.lit(cfg.seed + turn), F.col("id"))
    if weights is not None and cfg.priority == "weight":
        every = every.join(weights, "id", "left").withColumn("w", F.coalesce("w", F.lit(1)))
    else:
        every = every.withColumn("w", F.lit(1).cast("long"))
    mark = F.struct(F.col("w").cast("long").alias("w"), rank.alias("h"), F.col("id").alias("id"))
    nodes = every.select("id", mark.alias("c"))
    if cfg.pivot_mode == "single":
        best = nodes.agg(F.max("c").alias("c")).first()["c"]["id"]
        nodes = nodes.where(F.col("id") == F.lit(best))
    colours, waves = Grown(nodes, "colour"), 0
    while True:
        sent = colours.last.join(edges, F.col("id") == F.col("src")).groupBy(F.col("dst").alias("id")).agg(F.max("c").alias("got"))
        known = colours.all().groupBy("id").agg(F.max("c").alias("c"))
        better = sent.join(known, "id", "left").where("c is null or got > c").select("id", F.col("got").alias("c"))
        waves += 1
        if not colours.add(better):
            break
    slim = pinned(colours.all().groupBy("id").agg(F.max("c").alias("c")).select("id", F.col("c.id").alias("colour")), "coloured")
    tails = slim.select(F.col("id").alias("src"), F.col("colour").alias("a"))
    heads = slim.select(F.col("id").alias("dst"), F.col("colour").alias("b"))
    within = edges.join(tails, "src", "left").join(heads, "dst", "left").where(F.col("a").eqNullSafe(F.col("b")))
    within = pinned(within.select("src", "dst", "a"), "within")
    own = within.where("a is not null").select("src", "dst")
    back = Grown(slim.where("id = colour").select("id", F.col("colour").alias("root")), "back")
    while True:
        found = own.join(back.last, F.col("dst") == F.col("id")).select(F.col("src").alias("id"), "root").distinct()
        waves += 1
        if not back.add(found.join(back.all().select("id"), "id", "left_anti")):
            break
    stars = pinned(back.all().where("id <> root").select(F.col("id").alias("node"), "root"), "stars")
    closed = back.all().select("id")
    left = within.join(closed, F.col("src") == F.col("id"), "left_anti").join(closed, F.col("dst") == F.col("id"), "left_anti")
    if not cfg.retire_pivots:
        left = contract(edges, stars)
    return stars, left.select("src", "dst"), waves


def contract(edges: DataFrame, stars: DataFrame) -> DataFrame:
    """Edges between roots: both ends relabelled, loops and repeats dropped."""
    tail = stars.select(F.col("node").alias("src"), F.col("root").alias("s"))
    head = stars.select(F.col("node").alias("dst"), F.col("root").alias("d"))
    moved = edges.join(tail, "src", "left").join(head, "dst", "left")
    moved = moved.select(F.coalesce("s", "src").alias("src"), F.coalesce("d", "dst").alias("dst"))
    return moved.where("src <> dst").distinct()


def relinked(stars: DataFrame, weights: DataFrame | None, link: str) -> DataFrame:
    """The same sets with the heaviest member, then the least id, as root; 'index' leaves them as they are."""
    if link == "index" or weights is None:
        return stars
    members = stars.select(F.col("root").alias("set"), F.col("node").alias("id"))
    members = members.unionByName(stars.select(F.col("root").alias("set"), F.col("root").alias("id")).distinct())
    members = members.join(weights, "id", "left")
    score = F.struct((-F.coalesce("w", F.lit(1).cast("long"))).alias("w"), F.col("id").alias("i"))
    heads = members.groupBy("set").agg(F.min(score).alias("head")).select("set", F.col("head.i").alias("head"))
    moved = members.join(heads, "set").where("id <> head")
    return moved.select(F.col("id").alias("node"), F.col("head").alias("root"))


def weighed(weights: DataFrame | None, stars: DataFrame) -> DataFrame:
    """(id, w): vertices that stand for more than themselves, after `stars`."""
    parts = stars.select("root", F.col("node").alias("id")).unionByName(stars.select("root", F.col("root").alias("id")).distinct())
    if weights is None:
        grown = parts.groupBy("root").agg(F.count(F.lit(1)).alias("w"))
        return grown.withColumnRenamed("root", "id")
    known = parts.join(weights, "id", "left").withColumn("w", F.coalesce("w", F.lit(1)))
    grown = known.groupBy("root").agg(F.sum("w").alias("w")).withColumnRenamed("root", "id")
    rest = weights.join(parts.select("id"), "id", "left_anti")
    return grown.unionByName(rest)


def composed(logs: list[DataFrame]) -> DataFrame | None:
    """One table (node, root) of all merges with final roots, oldest logs joined last."""
    total: DataFrame | None = None
    for n, log in enumerate(reversed(logs)):
        if total is None:
            total = log
            continue
        later = total.select(F.col("node").alias("root"), F.col("root").alias("far"))
        moved = log.join(later, "root", "left").select("node", F.coalesce("far", "root").alias("root"))
        total = moved.unionByName(total)
        if n % 3 == 0:
            total = pinned(total, "merges")
    return total
