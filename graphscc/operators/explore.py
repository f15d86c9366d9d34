"""On-the-fly exploration in waves, components of the explored part, and early stops."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from graphscc.config import SccConfig
from graphscc.kernels.low_link import low_link_search
from graphscc.model import Graph
from graphscc.operators.successors import FunctionSuccessors, Successors, TableSuccessors
from graphscc.session import Grown, counted, pinned


@dataclass
class Exploration:
    """visited(id, depth), whether it ended early, and the explored edges if they were kept."""

    visited: DataFrame
    waves: int
    stopped: bool
    edges: DataFrame | None = None
    components: DataFrame | None = None


def explore(
    roots: DataFrame, post: Successors, until: Column | None = None, max_depth: int | None = None,
    max_vertices: int | None = None, keep_edges: bool = False, every: int = 0, stop_at: str | None = None,
    target: object = None, wanted: int = 1, cfg: SccConfig | None = None,
) -> Exploration:
    """Breadth-first waves from `roots` (id), with state of one row per vertex, written once.

    `until` is a condition on `id`: the search ends after the wave that meets it. Edges are kept
    only on request. With `every` the components of the explored part are computed at the end and,
    where `stop_at` needs them, after that many waves; `stop_at` ends the search: 'cycle' at the first component of two or more
    vertices (or a loop), 'vertex' once the component of `target` is complete, 'count' once
    `wanted` components are complete. A component is complete when nothing it reaches is
    unexplored.
    """
    keep = keep_edges or every > 0
    if until is None and max_depth is None and max_vertices is None and stop_at is None and isinstance(post, TableSuccessors):
        table = pinned(post.edges.select("src", "dst").where("src is not null and dst is not null").distinct(), "successors")
        if not table.groupBy("src").count().where("count > 1").take(1):
            visited, waves = chased(roots, table)
            edges = table.join(visited, F.col("src") == F.col("id"), "left_semi") if keep else None
            found = prefix_components(edges, visited, visited.where("false"), cfg) if every else None
            return Exploration(visited, waves, False, edges, found)
        post = TableSuccessors(table)
    seen = Grown(roots.select("id").where("id is not null").distinct().withColumn("depth", F.lit(0)), "visited")
    front, visited = seen.last.select("id"), seen.all()
    kept: Grown | None = None
    edges: DataFrame | None = None
    waves, stopped = 0, False
    components: DataFrame | None = None
    while front.take(1):
        if until is not None and front.where(until).take(1):
            stopped = True
            break
        if (max_depth is not None and waves >= max_depth) or (max_vertices is not None and visited.count() >= max_vertices):
            stopped = True
            break
        waves += 1
        step = post.of(front).select("src", "dst")
        if keep:
            if kept is None:
                kept = Grown(step.distinct(), "explored")
            else:
                kept.add(step.distinct())
            step, edges = kept.last, kept.all()
        found = step.select(F.col("dst").alias("id")).distinct().join(visited.select("id"), "id", "left_anti")
        seen.add(found.withColumn("depth", F.lit(waves)))
        front, visited = seen.last.select("id"), seen.all()
        if every and stop_at is not None and waves % every == 0:
            components = prefix_components(edges, visited, front, cfg)
            if reached(components, edges, stop_at, target, wanted):
                stopped = True
                break
    if every and not stopped and edges is not None:
        components = prefix_components(edges, visited, front, cfg)
    return Exploration(visited, waves, stopped, edges, components)


def chased(roots: DataFrame, edges: DataFrame) -> tuple[DataFrame, int]:
    """(id, depth) of what `roots` reach where no vertex has two successors, and the number of waves.

    With the 2^k-th successors of all vertices known, a pass doubles the part of each path that is
    known, so a path of n vertices takes log n passes and not n waves.
    """
    seen = pinned(roots.select("id").where("id is not null").distinct().withColumn("depth", F.lit(0)), "visited")
    known, length = seen.count(), 1
    jump = edges
    while True:
        ahead = seen.join(jump, F.col("id") == F.col("src")).select(F.col("dst").alias("id"), (F.col("depth") + length).alias("depth"))
        seen, now = counted(seen.unionByName(ahead).groupBy("id").agg(F.min("depth").alias("depth")), "visited")
        if now == known:
            return seen, (seen.agg(F.max("depth")).first()[0] or 0) + (1 if known else 0)
        known, length = now, 2 * length
        far = jump.select(F.col("src").alias("dst"), F.col("dst").alias("far"))
        jump = pinned(jump.join(far, "dst").select("src", F.col("far").alias("dst")), "jump")


def prefix_components(edges: DataFrame, visited: DataFrame, front: DataFrame, cfg: SccConfig | None) -> DataFrame:
    """(vertex, component, complete): merges are sound at any time; complete is as stated above."""
    from graphscc.plans.scc import scc

    labels = pinned(scc(Graph(edges, visited.select("id")), cfg=cfg).components, "prefix")
    tails = labels.select(F.col("vertex").alias("src"), F.col("component").alias("a"))
    heads = labels.select(F.col("vertex").alias("dst"), F.col("component").alias("b"))
    between = pinned(edges.join(tails, "src").join(heads, "dst").where("a <> b").select("a", "b").distinct(), "between")
    open_sets = labels.join(front.select(F.col("id").alias("vertex")), "vertex", "left_semi").select("component").distinct()
    open_sets = pinned(open_sets.withColumn("new", F.lit(True)), "open")
    while open_sets.where("new").take(1):
        behind = between.join(open_sets.where("new").select(F.col("component").alias("b")), "b").select(F.col("a").alias("component")).distinct()
        behind = behind.join(open_sets.select("component"), "component", "left_anti").withColumn("new", F.lit(True))
        open_sets = pinned(open_sets.withColumn("new", F.lit(False)).unionByName(behind), "open")
    return labels.join(open_sets.select("component", F.lit(True).alias("o")), "component", "left").select(
        "vertex", "component", F.col("o").isNull().alias("complete")
    )


def reached(components: DataFrame, edges: DataFrame, stop_at: str | None, target: object, wanted: int) -> bool:
    if stop_at == "cycle":
        return bool(edges.where("src = dst").take(1) or components.groupBy("component").count().where("count > 1").take(1))
    if stop_at == "vertex":
        return bool(components.where((F.col("vertex") == F.lit(target)) & F.col("complete")).take(1))
    if stop_at == "count":
        return components.where("complete").select("component").distinct().count() >= wanted
    return False


def low_link_on_the_fly(roots: DataFrame, post: FunctionSuccessors) -> DataFrame:
    """(vertex, component) of everything `roots` (id) reach, by low-link search in one task.

    The sequential baseline: successors are asked for one vertex at a time, and nothing but the
    vertices met is held. component is the least member.
    """
    kind = roots.schema["id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start = sorted({v for batch in batches for v in batch.column(0).to_pylist() if v is not None})
        found = low_link_search(post.function, start)
        vertices = pa.array([v for members in found for v in members], batch_type)
        named = pa.array([least for members in found for least in [min(members)] for _ in members], batch_type)
        yield pa.RecordBatch.from_arrays([vertices, named], ["vertex", "component"])

    batch_type = to_arrow_type(roots.schema["id"].dataType)
    return roots.select("id").repartition(1).mapInArrow(run, f"vertex {kind}, component {kind}")


def find_cycle(graph: Graph, accepting: DataFrame, cfg: SccConfig | None = None) -> DataFrame:
    """(vertex, component): accepting vertices (id) that lie on a cycle, a loop included."""
    from graphscc.plans.scc import scc

    labels = scc(graph, cfg=cfg).components
    large = labels.groupBy("component").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("component")
    loops = graph.edges.where("src = dst").select(F.col("src").alias("vertex")).distinct()
    cyclic = labels.join(large, "component", "left_semi").select("vertex", "component")
    cyclic = cyclic.unionByName(labels.join(loops, "vertex", "left_semi").select("vertex", "component")).distinct()
    return cyclic.join(accepting.select(F.col("id").alias("vertex")).distinct(), "vertex", "left_semi")
