"""Strongly connected components: one entry for all methods."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.config import SccConfig
from graphscc.functions.ids import decode, encode
from graphscc.kernels.arrays import Adjacency
from graphscc.kernels.low_link import low_link
from graphscc.kernels.set_based import set_based
from graphscc.kernels.shared_sim import shared_sim
from graphscc.model import Graph, SccResult
from graphscc.plans import baselines, phases
from graphscc.session import counted, pinned


def shared_partial(edges: DataFrame, cfg: SccConfig) -> tuple[list[DataFrame], list[dict]]:
    """Merge logs and round records of partial sharing in rounds.

    In a round, workers settle their blocks of the graph; what they merge or finish is shared by
    contraction before anyone goes on. Ids in their own order and ids dealt
    at random take turns. Where that settles too little, random walks merge cycles of single
    successors and pivots close whole components. Every step leaves a smaller graph behind, and
    one block is the last. If the first round leaves single successors only, walks settle the rest.
    """
    logs: list[DataFrame] = []
    rounds: list[dict] = []
    weights: DataFrame | None = None
    weighs = cfg.link == "size" or cfg.priority == "weight"
    live = edges.count()
    worker_edges = max(1, min(cfg.worker_edges, -(-live // cfg.least_blocks)))

    def log(stars: DataFrame) -> None:
        nonlocal weights
        logs.append(stars)
        if weighs:
            weights = pinned(phases.weighed(weights, stars), "weights")

    for turn in range(cfg.max_rounds):
        if live == 0:
            return logs, rounds
        if live <= cfg.finish_edges:
            rounds.append({"round": turn, "edges": live, "blocks": 1, "merged": 0, "dead": 0, "waves": 0})
            logs.append(pinned(phases.finish(edges), "stars"))
            return logs, rounds
        blocks = -(-live // worker_edges)
        record = {"round": turn, "edges": live, "blocks": blocks, "merged": 0, "dead": 0, "waves": 0}
        rounds.append(record)
        before = live
        if cfg.local_workers:
            seed = None if turn % 2 == 0 else cfg.seed + turn
            edges, live = share(edges, live, blocks, seed, record, log, weights, cfg)
        else:
            edges, live = phases.retire(edges, cfg.trim_steps, cfg.trim_sources, live)
        if turn == 0 and live > cfg.finish_edges and cfg.random_walks and cfg.chain_retire and phases.single_successors(edges, live):
            stars = phases.single_cycles(edges)
            record["merged"] += stars.count()
            logs.append(stars)
            return logs, rounds
        if live == 0 or live <= cfg.finish_edges or before - live >= cfg.delta * before:
            continue
        vertices = phases.ends(edges).count()
        if cfg.random_walks and live <= cfg.walk_degree * vertices:
            stars, gone = phases.random_walks(edges, live, cfg, turn)
            if cfg.chain_retire:
                edges = edges.join(gone, F.col("dst") == F.col("id"), "left_anti").join(gone, F.col("src") == F.col("id"), "left_anti")
            stars = pinned(phases.relinked(stars, weights, cfg.link), "stars")
            walked = stars.count()
            if walked:
                log(stars)
            record["merged"] += walked
            edges, live = counted(phases.contract(edges, stars), "live")
        if cfg.pivot_closure and live and before - live < cfg.delta * before:
            stars, left, waves = phases.pivot_closure(edges, weights, cfg, turn)
            log(stars)
            edges, live = counted(left, "live")
            record["waves"] += waves
    raise RuntimeError(f"not decomposed in {cfg.max_rounds} rounds")


def share(edges: DataFrame, live: int, blocks: int, seed: int | None, record: dict, log, weights, cfg: SccConfig, partial: bool = True) -> tuple[DataFrame, int]:
    """One pass of the local workers and the contraction that makes it known to all.

    Without `partial` only complete components are made known.
    """
    changes = phases.local_workers(edges, blocks, seed)
    changes, told = counted(changes if partial else changes.where("dead"), "changes")
    if not told:
        return edges, live
    merges = changes.where("node <> root").select("node", "root")
    if cfg.link == "size" and weights is not None:
        named = pinned(phases.relinked(merges.select("node", "root"), weights, "size"), "stars")
        ends = changes.where("dead").select(F.col("node").alias("n"))
        late = named.join(ends, F.col("node") == F.col("n"), "left").select("node", "root", F.col("n").isNotNull().alias("dead"))
        alone = changes.where("dead and node = root").join(named.select("node"), "node", "left_anti")
        changes, merges = pinned(late.unionByName(alone), "changes"), named
    edges, now = counted(phases.settled(edges, changes), "live")
    sums = changes.agg(F.count_if(F.expr("node <> root")).alias("m"), F.count_if(F.col("dead")).alias("d")).first()
    record["merged"] += sums["m"]
    record["dead"] += sums["d"]
    if sums["m"]:
        log(merges)
    return edges, now


def completed_share(edges: DataFrame, cfg: SccConfig) -> tuple[list[DataFrame], list[dict]]:
    """Only complete components are shared: workers settle blocks as long as they finish any, then one task does the rest.

    A graph of one giant component gets no help from it, which is what the baseline is for.
    """
    logs: list[DataFrame] = []
    rounds: list[dict] = []
    live = edges.count()
    worker_edges = max(1, min(cfg.worker_edges, -(-live // cfg.least_blocks)))
    for turn in range(cfg.max_rounds):
        record = {"round": turn, "edges": live, "blocks": -(-live // worker_edges), "merged": 0, "dead": 0, "waves": 0}
        rounds.append(record)
        before = live
        seed = None if turn % 2 == 0 else cfg.seed + turn
        if live:
            edges, live = share(edges, live, -(-live // worker_edges), seed, record, logs.append, None, cfg, partial=False)
        if not live:
            return logs, rounds
        if before - live < 0.01 * before:
            break
    bounded(live, cfg, "the part that no worker could complete")
    return [*logs, pinned(phases.finish(edges), "stars")], rounds


def bounded(edges: int, cfg: SccConfig, what: str) -> None:
    if edges > cfg.task_edges:
        raise ValueError(f"{what} has {edges} edges, more than the {cfg.task_edges} that one task accepts (task_edges)")


def one_task(edges: DataFrame, method: str, options: dict) -> DataFrame:
    """Stars of a whole graph by a kernel in one task."""

    def solve(batches):
        parts = [(np.asarray(b.column(0)), np.asarray(b.column(1))) for b in batches]
        if not parts:
            return
        graph = Adjacency(np.concatenate([s for s, _ in parts]), np.concatenate([d for _, d in parts]))
        if method == "low_link":
            labels = low_link(graph)
        elif method == "set_based":
            labels = set_based(graph, **options).labels
        else:
            met = shared_sim(graph.post, range(graph.n), **options).component
            labels = [met[v] for v in range(graph.n)]
        marks = np.asarray(labels)
        _, first, inverse = np.unique(marks, return_index=True, return_inverse=True)
        head = first[inverse]
        tied = np.flatnonzero(head != np.arange(graph.n))
        columns = [pa.array(graph.keys[tied].astype(np.int64)), pa.array(graph.keys[head[tied]].astype(np.int64))]
        yield pa.RecordBatch.from_arrays(columns, ["node", "root"])

    return edges.select("src", "dst").repartition(1).mapInArrow(solve, phases.STAR)


METHODS = (
    "shared_partial", "completed_share", "set_based", "low_link", "shared_sim",
    "forward_backward", "fb_regions", "colouring", "closure",
)


def scc(graph: Graph, method: str = "shared_partial", cfg: SccConfig | None = None, roots: DataFrame | None = None, **options) -> SccResult:
    """Decompose an explicit graph; `roots` (id) limits it to what they reach.

    All methods give the same components, named by their least vertex. 'auto' closes pivots in
    the first round already, which suits graphs that are mostly one component.
    """
    cfg = cfg or SccConfig()
    if roots is not None:
        from graphscc.operators.explore import explore
        from graphscc.operators.successors import TableSuccessors

        reached = explore(roots, TableSuccessors(graph.edges)).visited.select("id")
        inside = graph.edges.join(reached, graph.edges["src"] == reached["id"], "left_semi")
        graph = Graph(inside, reached)
    coded = encode(graph)
    rounds: list[dict] = []
    if method in ("shared_partial", "auto"):
        if method == "auto":
            cfg = replace(cfg, local_workers=False, random_walks=False)
        logs, rounds = shared_partial(coded.edges, cfg)
    elif method == "completed_share":
        logs, rounds = completed_share(coded.edges, cfg)
    elif method in ("low_link", "set_based", "shared_sim"):
        bounded(coded.edges.count(), cfg, "the graph")
        logs = [one_task(coded.edges, method, options)]
    elif method in ("forward_backward", "fb_regions", "colouring", "closure"):
        logs, rounds = getattr(baselines, method)(coded.edges, cfg, **options)
    else:
        raise ValueError(f"unknown method {method!r}; there are {METHODS}")
    labels = phases.composed(logs)
    if labels is None:
        labels = coded.edges.sparkSession.createDataFrame([], phases.STAR)
    return SccResult(decode(coded, labels), rounds)


def scc_grouped(edges: DataFrame, by: list[str]) -> DataFrame:
    """(by..., vertex, component): one decomposition for each group, each group in one task's memory."""
    kinds = {f.name: f.dataType.simpleString() for f in edges.schema.fields}
    names = ", ".join(f"`{b}` {kinds[b]}" for b in by)

    def solve(keys: tuple, table: pa.Table) -> pa.Table:
        table = table.select(["src", "dst"]).drop_null()
        graph = Adjacency(table.column("src").to_numpy(), table.column("dst").to_numpy())
        labels = np.asarray(low_link(graph), dtype=np.int64)
        _, first, inverse = np.unique(labels, return_index=True, return_inverse=True)
        kind = table.schema.field("src").type
        columns = {b: pa.array([k.as_py()] * graph.n, k.type) for b, k in zip(by, keys)}
        columns["vertex"] = pa.array(graph.keys, kind)
        columns["component"] = pa.array(graph.keys[first[inverse]], kind)
        return pa.table(columns)

    slim = edges.select(*by, "src", "dst")
    return slim.groupBy(*by).applyInArrow(solve, f"{names}, vertex {kinds['src']}, component {kinds['src']}")
