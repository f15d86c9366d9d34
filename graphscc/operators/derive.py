"""What follows from a graph and its components: degrees, levels, condensation, classes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphscc.model import Graph
from graphscc.operators.explore import explore
from graphscc.operators.successors import TableSuccessors
from graphscc.session import pinned


def degrees(graph: Graph) -> DataFrame:
    """(id, out_degree, in_degree) over different edges, loops included; isolated vertices have 0."""
    both = graph.edges.select("src", "dst").where("src is not null and dst is not null").distinct()
    marks = both.select(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i"))
    marks = marks.unionByName(both.select(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i")))
    marks = marks.unionByName(graph.ids().select("id", F.lit(0).alias("o"), F.lit(0).alias("i")))
    return marks.groupBy("id").agg(F.sum("o").alias("out_degree"), F.sum("i").alias("in_degree"))


def degree_histogram(graph: Graph) -> DataFrame:
    return degrees(graph).groupBy("out_degree").agg(F.count(F.lit(1)).alias("vertices"))


def top_hubs(graph: Graph, k: int = 10) -> DataFrame:
    total = F.col("out_degree") + F.col("in_degree")
    return degrees(graph).select("id", total.alias("degree")).orderBy(F.desc("degree"), "id").limit(k)


def self_loops(graph: Graph) -> DataFrame:
    return graph.edges.where("src = dst").select(F.col("src").alias("id")).distinct()


def mutual_edges(graph: Graph) -> DataFrame:
    """Pairs a < b with edges both ways."""
    simple = graph.simple()
    return simple.intersect(simple.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).where("src < dst")


def induced(graph: Graph, vertices: DataFrame) -> Graph:
    """The graph on `vertices` (id) only."""
    kept = graph.edges.join(vertices.select(F.col("id").alias("src")).distinct(), "src", "left_semi")
    kept = kept.join(vertices.select(F.col("id").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst")
    return Graph(kept, vertices.select("id"))


def bfs_levels(graph: Graph, roots: DataFrame, max_depth: int | None = None) -> DataFrame:
    return explore(roots, TableSuccessors(graph.edges), max_depth=max_depth).visited


def reach_from(graph: Graph, roots: DataFrame) -> DataFrame:
    return bfs_levels(graph, roots).select("id")


def reach_to(graph: Graph, roots: DataFrame) -> DataFrame:
    return reach_from(graph.reverse(), roots)


def graph_profile(graph: Graph, components: DataFrame, root: DataFrame | None = None) -> DataFrame:
    """One row: vertices, edges, components, largest, and depth of the search from `root`."""
    sizes = components.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    one = sizes.agg(F.sum("size").alias("vertices"), F.count(F.lit(1)).alias("sccs"), F.max("size").alias("largest"))
    one = one.crossJoin(graph.simple().agg(F.count(F.lit(1)).alias("edges")))  # two tables of one row
    if root is not None:
        one = one.crossJoin(bfs_levels(graph, root).agg(F.max("depth").alias("depth")))
    return one


def scc_sizes(components: DataFrame) -> DataFrame:
    return components.groupBy("component").agg(F.count(F.lit(1)).alias("size"))


def size_histogram(components: DataFrame) -> DataFrame:
    return scc_sizes(components).groupBy("size").agg(F.count(F.lit(1)).alias("sccs"))


def top_sccs(components: DataFrame, k: int = 5) -> DataFrame:
    """The k largest components with rank and running share of all vertices.

    Ranks are given to the k rows that survive the top-k, not to all components.
    """
    total = components.agg(F.count(F.lit(1)).alias("n"))
    top = scc_sizes(components).orderBy(F.desc("size"), "component").limit(k)
    order = Window.orderBy(F.desc("size"), "component")  # k rows
    top = top.withColumn("rank", F.row_number().over(order)).withColumn("upto", F.sum("size").over(order))
    return top.crossJoin(total).select("rank", "component", "size", F.round(F.col("upto") / F.col("n"), 6).alias("share"))


def component_members(components: DataFrame, most: int = 1000) -> DataFrame:
    """(component, members) of components of two vertices or more, in rows of at most `most` members.

    A component of up to `most` vertices is one row. A larger one is a row for each run of `most`
    members in sorted order; runs are cut by rank after a range exchange, so no task holds it.
    """
    sizes = pinned(scc_sizes(components).where("size > 1"), "sizes")
    inside = components.join(sizes.where(F.col("size") <= most).select("component"), "component", "left_semi")
    inside = inside.select("component", F.lit(0).cast("long").alias("run"), "vertex")
    large = components.join(sizes.where(F.col("size") > most).select("component"), "component", "left_semi")
    laid = large.select("component", "vertex").repartitionByRange("component", "vertex").sortWithinPartitions("component", "vertex")
    laid = pinned(laid.withColumn("at", F.monotonically_increasing_id()).withColumn("part", F.shiftright("at", 33)), "laid")
    parts = laid.groupBy("component", "part").agg(F.min("at").alias("first"), F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("component").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each partition
    parts = parts.select("component", "part", "first", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    rank = F.col("before") + F.col("at") - F.col("first")
    runs = laid.join(parts, ["component", "part"]).select("component", F.floor(rank / most).alias("run"), "vertex")
    members = inside.unionByName(runs).groupBy("component", "run").agg(F.sort_array(F.collect_list("vertex")).alias("members"))
    return members.select("component", "members")


def labelled_edges(graph: Graph, components: DataFrame) -> DataFrame:
    tails = components.select(F.col("vertex").alias("src"), F.col("component").alias("a"))
    heads = components.select(F.col("vertex").alias("dst"), F.col("component").alias("b"))
    return graph.simple().join(tails, "src").join(heads, "dst")


def condensation(graph: Graph, components: DataFrame) -> DataFrame:
    """Edges between components, each once: a graph without cycles."""
    between = labelled_edges(graph, components).where("a <> b")
    return between.select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()


def edge_class(graph: Graph, components: DataFrame) -> DataFrame:
    """How many edges stay inside a component and how many lead to another."""
    kind = F.when(F.col("a") == F.col("b"), "internal").otherwise("between")
    return labelled_edges(graph, components).groupBy(kind.alias("class")).agg(F.count(F.lit(1)).alias("edges"))


def condensation_levels(graph: Graph, components: DataFrame, max_level: int = 100_000) -> DataFrame:
    """(component, level): longest path from a source component; ends because there are no cycles."""
    edges = pinned(condensation(graph, components), "dag")
    levels = components.select("component").distinct().withColumn("level", F.lit(0))
    done, level = None, 0
    live, rest = edges, pinned(levels, "level")
    while True:
        blocked = live.select(F.col("dst").alias("component")).distinct()
        free = rest.join(blocked, "component", "left_anti").select("component", F.lit(level).alias("level"))
        free = pinned(free, "free")
        done = free if done is None else done.unionByName(free)
        rest = pinned(rest.join(free.select("component"), "component", "left_anti"), "rest")
        if not rest.take(1):
            return done
        if not free.take(1) or level >= max_level:
            raise ValueError("the condensation has a cycle: these are no components")
        live = pinned(live.join(free.select(F.col("component").alias("src")), "src", "left_anti"), "dag")
        level += 1


def is_acyclic(graph: Graph, components: DataFrame) -> DataFrame:
    """One row: no component of two vertices and no loop."""
    loops = self_loops(graph).agg(F.count(F.lit(1)).alias("loops"))
    large = scc_sizes(components).where("size > 1").agg(F.count(F.lit(1)).alias("large"))
    return large.crossJoin(loops).select((F.col("large") + F.col("loops") == 0).alias("acyclic"))


def on_cycle(graph: Graph, components: DataFrame) -> DataFrame:
    """(id): vertices on some cycle, loops included."""
    large = scc_sizes(components).where("size > 1").select("component")
    inside = components.join(large, "component", "left_semi").select(F.col("vertex").alias("id"))
    return inside.unionByName(self_loops(graph)).distinct()


def bowtie(graph: Graph, components: DataFrame) -> DataFrame:
    """(class, vertices): core is the largest component; in reaches it, out is reached by it, rest neither."""
    core = scc_sizes(components).orderBy(F.desc("size"), "component").limit(1).select("component")
    members = pinned(components.join(F.broadcast(core), "component", "left_semi").select(F.col("vertex").alias("id")), "core")
    ahead = reach_from(graph, members).join(members, "id", "left_anti").withColumn("class", F.lit("out"))
    behind = reach_to(graph, members).join(members, "id", "left_anti").withColumn("class", F.lit("in"))
    named = members.withColumn("class", F.lit("core")).unionByName(ahead).unionByName(behind)
    every = graph.ids().join(named, "id", "left").withColumn("class", F.coalesce("class", F.lit("rest")))
    return every.groupBy("class").agg(F.count(F.lit(1)).alias("vertices"))
