"""All queries by name: functions of (spark, sf_dir), and the SQL that gives the same rows."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from dataclasses import replace
from itertools import chain

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from graphscc import sql as surface
from graphscc.config import SccConfig
from graphscc.functions import measures
from graphscc.kernels.packed import BLOCKS, PackedAdjacency, pack
from graphscc.kernels.shared_sim import shared_sim
from graphscc.model import Graph
from graphscc.operators import derive
from graphscc.operators.explore import explore, find_cycle, low_link_on_the_fly
from graphscc.operators.successors import ExprSuccessors, FunctionSuccessors, RangeSuccessors, TableSuccessors
from graphscc.plans.scc import scc, scc_grouped
from graphscc.queries.oracles import closure_sql, grouped_scc_sql, scc_sql
from graphscc.session import pinned, shared_dir, shuffles_dropped
from graphscc.sources import synth, synth_source
from graphscc.sources.tables import BUILDER_SQL, BUILDERS, STATE_SQL, same_part, table
from graphscc.streaming import edges as stream_edges
from graphscc.streaming.incremental import IncrementalScc

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

# Rounds to the end on the small tables: sixteen blocks at first, no final task.
ROUNDS = SccConfig(finish_edges=0)
WALKS = replace(ROUNDS, local_workers=False, walk_degree=float("inf"))
FINISH = SccConfig(finish_edges=100_000_000)


def add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle is not None:
        SQL[name] = oracle


def graph_of(name: str) -> Callable[[SparkSession, str], Graph]:
    return lambda spark, d: Graph(pinned(BUILDERS[name](spark, d), name))


def components(name: str, method: str = "shared_partial", cfg: SccConfig | None = None, **options) -> Query:
    return lambda spark, d: scc(graph_of(name)(spark, d), method, cfg, **options).components


def shared_components(name: str, cfg: SccConfig = ROUNDS) -> Query:
    """Components by partial sharing in rounds; fails if the graph was not cut into blocks."""

    def query(spark: SparkSession, d: str) -> DataFrame:
        result = scc(graph_of(name)(spark, d), cfg=cfg)
        first = result.rounds[0] if result.rounds else {"edges": 0, "blocks": 0}
        if first["edges"] > 1 and first["blocks"] < 2:
            raise AssertionError(f"{name} was not shared among workers: {first}")
        return result.components

    return query


def with_components(name: str, then: Callable[[Graph, DataFrame], DataFrame]) -> Query:
    def query(spark: SparkSession, d: str) -> DataFrame:
        graph = graph_of(name)(spark, d)
        return then(graph, pinned(scc(graph).components, "components"))

    return query


def least_source(graph: Graph) -> DataFrame:
    return graph.edges.agg(F.min("src").alias("id"))


# Edge tables.
EDGES = (
    "basket", "basket_sparse", "basket_brand", "user_hop", "event_state", "timeline", "trade", "trade_sparse", "cust_part",
    "lineage", "nation_trade", "key_map", "knn3", "dialogue", "turns", "nav", "bigram", "doc_bigram", "ring_of_parts", "seller_chain",
)
for _name in EDGES:
    add(f"edges_{_name}", BUILDERS[_name], BUILDER_SQL[_name])

# Graph basics.
_E, _S = BUILDER_SQL["trade_sparse"], BUILDER_SQL["basket_sparse"]
add("degree_in_out", lambda s, d: derive.degrees(graph_of("trade_sparse")(s, d)), f"""
    WITH e AS ({_E}), v AS (SELECT src AS id FROM e UNION SELECT dst FROM e)
    SELECT id, (SELECT count(*) FROM e WHERE src = id) AS out_degree, (SELECT count(*) FROM e WHERE dst = id) AS in_degree FROM v""")
add("degree_hist", lambda s, d: derive.degree_histogram(graph_of("basket_sparse")(s, d)), f"""
    WITH e AS ({_S}), v AS (SELECT src AS id FROM e UNION SELECT dst FROM e),
    g AS (SELECT v.id, count(e.src) AS out_degree FROM v LEFT JOIN e ON e.src = v.id GROUP BY 1)
    SELECT out_degree, count(*) AS vertices FROM g GROUP BY 1""")
add("top_hubs", lambda s, d: derive.top_hubs(graph_of("bigram")(s, d)), f"""
    WITH e AS ({BUILDER_SQL['bigram']}), m AS (SELECT src AS id FROM e UNION ALL SELECT dst FROM e)
    SELECT id, count(*) AS degree FROM m GROUP BY 1 ORDER BY degree DESC, id LIMIT 10""")
add("self_loops", lambda s, d: derive.self_loops(graph_of("basket_brand")(s, d)), f"SELECT src AS id FROM ({BUILDER_SQL['basket_brand']}) WHERE src = dst")
add("mutual_edges", lambda s, d: derive.mutual_edges(graph_of("user_hop")(s, d)), f"""
    WITH e AS ({BUILDER_SQL['user_hop']}) SELECT a.src, a.dst FROM e a JOIN e b ON a.src = b.dst AND a.dst = b.src WHERE a.src < a.dst""")
add("reverse_edges", lambda s, d: graph_of("trade_sparse")(s, d).reverse().edges, f"SELECT dst AS src, src AS dst FROM ({_E})")
add("isolated_customers", lambda s, d: table(s, d, "customer").select("c_custkey").join(
    table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti"),
    "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
_LEVELS = f"""WITH RECURSIVE e AS ({_E}), r(id, depth) AS (
    SELECT min(src), 0 FROM e UNION SELECT e.dst, r.depth + 1 FROM r JOIN e ON r.id = e.src WHERE r.depth < 60)
    SELECT id, min(depth) AS depth FROM r GROUP BY id"""


def from_least(then: Callable[[Graph, DataFrame], DataFrame], name: str = "trade_sparse") -> Query:
    def query(spark: SparkSession, d: str) -> DataFrame:
        graph = graph_of(name)(spark, d)
        return then(graph, least_source(graph))

    return query


add("bfs_levels", from_least(derive.bfs_levels), _LEVELS)
add("reach_from", from_least(derive.reach_from), f"SELECT id FROM ({_LEVELS})")
add("reach_to", from_least(derive.reach_to), f"""WITH RECURSIVE e AS ({_E}), r(id) AS (
    SELECT min(src) FROM e UNION SELECT e.src FROM r JOIN e ON r.id = e.dst) SELECT id FROM r""")
add("graph_profile", with_components("trade_sparse", lambda g, c: derive.graph_profile(g, c, least_source(g))), f"""
    WITH c AS ({scc_sql(_E)}), s AS (SELECT count(*) AS n FROM c GROUP BY component)
    SELECT (SELECT count(*) FROM c) AS vertices, (SELECT count(*) FROM s) AS sccs, (SELECT max(n) FROM s) AS largest,
    (SELECT count(*) FROM ({_E}) WHERE src <> dst) AS edges, (SELECT max(depth) FROM ({_LEVELS})) AS depth""")

# Components by the main method.
SHARED = (
    "basket_sparse", "basket_brand", "trade_sparse", "cust_part", "user_hop", "event_state", "dialogue", "key_map",
    "bigram", "nav", "nation_trade", "knn3", "lineage", "timeline", "turns", "ring_of_parts", "seller_chain",
)
for _name in SHARED:
    # a closure of a giant component of 10^3 vertices has 10^6 pairs, which DuckDB holds; longer chains are bounded by depth
    add(f"scc_shared_{_name}", shared_components(_name), scc_sql(BUILDER_SQL[_name]))
for _name in ("basket", "trade", "doc_bigram"):  # closures of these are out of SQL's reach; tests hold them against low-link search
    add(f"scc_shared_{_name}", shared_components(_name))
for _name in ("trade_sparse", "cust_part", "event_state"):
    add(f"scc_finish_{_name}", components(_name, cfg=FINISH), scc_sql(BUILDER_SQL[_name]))
for _name in ("basket_sparse", "trade_sparse", "dialogue", "nation_trade"):
    add(f"scc_rounds_{_name}", shared_components(_name, replace(ROUNDS, least_blocks=4, priority="weight")), scc_sql(BUILDER_SQL[_name]))
add("scc_walks_trade_sparse", components("trade_sparse", cfg=WALKS), scc_sql(_E))
add("scc_rounds_timeline", components("timeline", cfg=WALKS), scc_sql(BUILDER_SQL["timeline"]))
add("scc_single_pivot_basket_sparse", components("basket_sparse", cfg=replace(WALKS, pivot_mode="single")), scc_sql(_S))
add("scc_no_retire_trade_sparse", components("trade_sparse", cfg=replace(WALKS, retire_pivots=False)), scc_sql(_E))
add("scc_forward_only_trade_sparse", components("trade_sparse", cfg=replace(ROUNDS, trim_sources=False)), scc_sql(_E))
add("scc_auto_trade_sparse", components("trade_sparse", "auto", ROUNDS), scc_sql(_E))
add("scc_auto_basket_sparse", components("basket_sparse", "auto", ROUNDS), scc_sql(_S))

# Baselines and kernels.
for _name in ("trade_sparse", "cust_part", "basket_brand"):
    _sql = scc_sql(BUILDER_SQL[_name])
    add(f"scc_set_based_{_name}", components(_name, "set_based"), _sql)
    add(f"scc_set_based_derived_{_name}", components(_name, "set_based", track_visited=False, store="edges"), _sql)
    add(f"scc_low_link_{_name}", components(_name, "low_link"), _sql)
    add(f"scc_completed_share_{_name}", components(_name, "completed_share"), _sql)
    add(f"scc_sim_line_{_name}", components(_name, "shared_sim", workers=8, atomicity="line"), _sql)
    add(f"scc_sim_step_{_name}", components(_name, "shared_sim", workers=4, atomicity="step"), _sql)
    add(f"scc_sim_completed_{_name}", components(_name, "shared_sim", workers=8, share="completed"), _sql)
    add(f"scc_sim_independent_{_name}", components(_name, "shared_sim", workers=4, share="none"), _sql)
add("scc_sim_both_roots_trade_sparse", components("trade_sparse", "shared_sim", workers=4, atomicity="step", locking="both_roots"), scc_sql(_E))
add("scc_sim_double_list_trade_sparse", components("trade_sparse", "shared_sim", workers=4, atomicity="step", list_kind="double"), scc_sql(_E))
add("scc_sim_wide_trade_sparse", components("trade_sparse", "shared_sim", workers=70), scc_sql(_E))
add("scc_forward_backward_basket_sparse", components("basket_sparse", "forward_backward", trim=8), scc_sql(_S))
add("scc_forward_backward_degree_nation_trade", components("nation_trade", "forward_backward", pivot="max_degree", trim=0), scc_sql(BUILDER_SQL["nation_trade"]))
add("scc_fb_regions_trade_sparse", components("trade_sparse", "fb_regions", trim=4), scc_sql(_E))
add("scc_fb_regions_dialogue", components("dialogue", "fb_regions", trim=4), scc_sql(BUILDER_SQL["dialogue"]))
add("scc_colouring_trade_sparse", components("trade_sparse", "colouring"), scc_sql(_E))
add("scc_colouring_basket_brand", components("basket_brand", "colouring"), scc_sql(BUILDER_SQL["basket_brand"]))
add("scc_closure_nation_trade", components("nation_trade", "closure"), scc_sql(BUILDER_SQL["nation_trade"]))

# Variants.
for _order in ("fixed", "random", "rotate"):
    add(f"scc_order_{_order}", components("trade_sparse", "shared_sim", workers=4, order=_order), scc_sql(_E))
for _link in ("size", "index"):
    add(f"scc_link_{_link}", shared_components("dialogue", replace(ROUNDS, link=_link)), scc_sql(BUILDER_SQL["dialogue"]))
_ROOTED = f"SELECT e.src, e.dst FROM ({_E}) e WHERE e.src IN (SELECT id FROM ({_LEVELS}))"
add("scc_rooted", lambda s, d: (g := graph_of("trade_sparse")(s, d)) and scc(g, roots=least_source(g)).components, scc_sql(_ROOTED))


def by_brand(spark: SparkSession, d: str) -> DataFrame:
    brands = table(spark, d, "part").select(F.col("p_partkey").alias("src"), "p_brand")
    return scc_grouped(same_part(spark, d, ["p_brand"]).join(brands, "src"), ["p_brand"])


def daily_hops(spark: SparkSession, d: str) -> DataFrame:
    """(day, ts, src, dst): consecutive users of one day."""
    from pyspark.sql import Window

    rows = table(spark, d, "events").withColumn("day", F.date_trunc("day", "ts").cast("timestamp_ntz"))
    order = Window.partitionBy("day").orderBy("ts", "event_id")
    return rows.select("day", "ts", F.col("user_id").alias("src"), F.lead("user_id").over(order).alias("dst")).where("dst is not null")


_DAILY = """SELECT date_trunc('day', ts)::TIMESTAMP AS day, ts, user_id AS src,
    lead(user_id) OVER (PARTITION BY date_trunc('day', ts) ORDER BY ts, event_id) AS dst FROM events"""
_BRANDED = f"SELECT p_brand, src, dst FROM ({BUILDER_SQL['basket_brand']}) JOIN part ON p_partkey = src"
add("scc_grouped_by_brand", by_brand, grouped_scc_sql(_BRANDED, "p_brand"))
add("scc_grouped_by_day", lambda s, d: scc_grouped(daily_hops(s, d), ["day"]), grouped_scc_sql(f"SELECT day, src, dst FROM ({_DAILY}) WHERE dst IS NOT NULL", "day"))

# On the fly.
_MODULO = "(SELECT count(*) FROM part)"


def modular(spark: SparkSession, d: str) -> ExprSuccessors:
    n = F.lit(max(1, table(spark, d, "part").count()))
    return ExprSuccessors([F.col("id") * 2 % n, (F.col("id") * 3 + 1) % n])


def one(spark: SparkSession, v: int = 1) -> DataFrame:
    return spark.createDataFrame([(v,)], "id long")


add("otf_reach_expr", lambda s, d: explore(one(s), modular(s, d)).visited, f"""
    WITH RECURSIVE r(id, depth) AS (SELECT 1::BIGINT, 0 UNION SELECT x, depth + 1 FROM
      (SELECT unnest([id * 2 % {_MODULO}, (id * 3 + 1) % {_MODULO}]) AS x, depth FROM r WHERE depth < 40))
    SELECT id, min(depth) AS depth FROM r GROUP BY id""")
add("otf_bounded_key_map", lambda s, d: explore(one(s), TableSuccessors(BUILDERS["key_map"](s, d)), max_depth=6).visited, f"""
    WITH RECURSIVE e AS ({BUILDER_SQL['key_map']}), r(id, depth) AS (
      SELECT 1::BIGINT, 0 UNION SELECT e.dst, depth + 1 FROM r JOIN e ON r.id = e.src WHERE depth < 6)
    SELECT id, min(depth) AS depth FROM r GROUP BY id""")
_REACHED = f"WITH RECURSIVE e AS ({BUILDER_SQL['key_map']}), r(id) AS (SELECT 1::BIGINT UNION SELECT e.dst FROM r JOIN e ON r.id = e.src)"
add("otf_reach_key_map", lambda s, d: explore(one(s), TableSuccessors(BUILDERS["key_map"](s, d))).visited.select("id"), f"{_REACHED} SELECT id FROM r")
add("otf_scc_key_map", lambda s, d: explore(one(s), TableSuccessors(BUILDERS["key_map"](s, d)), every=50).components.select("vertex", "component"),
    scc_sql(f"{_REACHED} SELECT src, dst FROM e WHERE src IN (SELECT id FROM r)"))


_MODULAR_SQL = f"""
    WITH RECURSIVE r(id) AS (SELECT 1::BIGINT UNION SELECT unnest([id * 2 % {_MODULO}, (id * 3 + 1) % {_MODULO}]) FROM r)
    SELECT DISTINCT id AS src, unnest([id * 2 % {_MODULO}, (id * 3 + 1) % {_MODULO}]) AS dst FROM r"""


def low_link_modular(spark: SparkSession, d: str) -> DataFrame:
    """Components of what the parts' keys reach; the search begins at every part."""
    part = table(spark, d, "part")
    n = max(1, part.count())
    return low_link_on_the_fly(part.select(F.col("p_partkey").alias("id")), FunctionSuccessors(lambda v: (v * 2 % n, (v * 3 + 1) % n)))


add("otf_low_link_expr", low_link_modular, scc_sql(_MODULAR_SQL.replace("SELECT 1::BIGINT UNION", "SELECT p_partkey FROM part UNION")))


def scc_of_vertex(spark: SparkSession, d: str) -> DataFrame:
    graph = graph_of("trade_sparse")(spark, d)
    root = least_source(graph)
    target = root.first()["id"]
    found = explore(root, TableSuccessors(graph.edges), every=6, stop_at="vertex", target=target)
    mine = found.components.where(F.col("vertex") == target).select("component")
    return found.components.join(F.broadcast(mine), "component", "left_semi").select("vertex", "component")


add("otf_scc_of_vertex", scc_of_vertex, f"""
    WITH c AS ({scc_sql(_E)}) SELECT vertex, component FROM c WHERE component =
    (SELECT component FROM c WHERE vertex = (SELECT min(src) FROM ({_E})))""")
add("otf_scc_expr", lambda s, d: explore(one(s), modular(s, d), every=50).components.select("vertex", "component"), scc_sql(_MODULAR_SQL))


def first_cycle(spark: SparkSession, d: str) -> DataFrame:
    """Share of the vertices seen when the first cycle is known."""
    graph = graph_of("trade_sparse")(spark, d)
    found = explore(least_source(graph), TableSuccessors(graph.edges), every=1, stop_at="cycle")
    seen = found.visited.agg(F.count(F.lit(1)).alias("visited"))
    return seen.crossJoin(graph.ids().agg(F.count(F.lit(1)).alias("vertices"))).select("visited", "vertices", (F.col("visited") / F.col("vertices")).alias("fraction"))


add("otf_first_cycle", first_cycle)
add("accepting_cycles", lambda s, d: (g := graph_of("event_state")(s, d)) and find_cycle(g, g.ids().where("id like 'error:%'")), f"""
    WITH c AS ({scc_sql(BUILDER_SQL['event_state'])})
    SELECT vertex, component FROM c WHERE vertex LIKE 'error:%' AND (component IN (SELECT component FROM c GROUP BY 1 HAVING count(*) > 1)
      OR vertex IN (SELECT src FROM ({BUILDER_SQL['event_state']}) WHERE src = dst))""")


def range_post(spark: SparkSession, d: str) -> DataFrame:
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1990-01-01").cast("date"))
    facts = table(spark, d, "orders").select(F.col("o_orderkey").alias("id"), F.col("o_custkey").alias("key"), day.alias("at"))
    return RangeSuccessors(facts, 30).of(facts)


add("otf_range_post", range_post, """
    SELECT a.o_orderkey AS src, b.o_orderkey AS dst FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey
    AND b.o_orderdate::DATE - a.o_orderdate::DATE BETWEEN 1 AND 30""")


def as_of_edges(spark: SparkSession, d: str) -> DataFrame:
    """Edge from each purchase to the latest earlier view of the same user."""
    from pyspark.sql import Window

    order = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(order)
    rows = table(spark, d, "events").select("event_type", F.col("event_id").alias("src"), seen.alias("dst"))
    return rows.where("event_type = 'purchase' and dst is not null").select("src", "dst")


add("as_of_edges", as_of_edges, """
    SELECT p.event_id AS src, max_by(v.event_id, (v.ts, v.event_id)) AS dst FROM events p JOIN events v
    ON v.user_id = p.user_id AND v.event_type = 'view' AND v.ts < p.ts WHERE p.event_type = 'purchase' GROUP BY 1""")



def interval_edges(spark: SparkSession, d: str, days: int = 30) -> DataFrame:
    """Edge from a customer to each part shipped in the `days` days from one of its orders' date on.

    Days are dealt to buckets as wide as the interval, so an order meets two buckets only.
    """
    day = lambda c: F.datediff(F.col(c).cast("date"), F.lit("1990-01-01").cast("date"))
    orders = table(spark, d, "orders").select("o_custkey", F.col("o_orderkey").alias("key"), day("o_orderdate").alias("from"))
    first = F.floor(F.col("from") / days)
    orders = orders.withColumn("bucket", F.explode(F.array(first, first + 1)))
    items = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("key"), "l_partkey", day("l_shipdate").alias("at"))
    items = items.withColumn("bucket", F.floor(F.col("at") / days))
    inside = (F.col("at") >= F.col("from")) & (F.col("at") < F.col("from") + days)
    found = orders.join(items, ["key", "bucket"]).where(inside)
    return found.select(F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst")).distinct()


add("interval_edges", interval_edges, """
    SELECT DISTINCT o_custkey AS src, l_partkey AS dst FROM orders JOIN lineitem ON l_orderkey = o_orderkey
    WHERE l_shipdate::DATE - o_orderdate::DATE BETWEEN 0 AND 29""")
add("vertex_count_approx", lambda s, d: BUILDERS["basket"](s, d).select(F.explode(F.array("src", "dst")).alias("id")).agg(
    F.approx_count_distinct("id", 0.01).alias("about"), F.count_distinct("id").alias("exact")))
add("edge_union_and_difference", lambda s, d: (g := graph_of("trade_sparse")(s, d)) and g.edges.union(g.reverse().edges).distinct().exceptAll(g.edges), f"""
    WITH e AS ({_E}) SELECT dst AS src, src AS dst FROM e EXCEPT SELECT src, dst FROM e""")

# Synthetic graphs against their closed forms.


def profile_of(edges: Callable[[SparkSession], DataFrame], rooted: bool = True, cfg: SccConfig | None = None) -> Query:
    def query(spark: SparkSession, _: str) -> DataFrame:
        graph = Graph(pinned(edges(spark), "synth"))
        return derive.graph_profile(graph, pinned(scc(graph, cfg=cfg).components, "components"), one(spark, 0) if rooted else None)

    return query


def form_sql(form: dict[str, int]) -> str:
    return "SELECT " + ", ".join(f"{v} AS {k}" for k, v in form.items())


add("synth_cycle2_tree_profile", profile_of(lambda s: synth.cycle2_tree(s, 12, 3)), form_sql(synth.cycle2_tree_profile(12, 3)))
add("synth_line2_cycle2_profile", profile_of(lambda s: synth.line2_cycle2(s, 4, 6)), form_sql(synth.line2_cycle2_profile(4, 6)))
add("synth_product3_profile", profile_of(lambda s: synth.product(s, [("cycle", 5), ("line", 3), ("cycle", 4), ("tree", 1)])), form_sql(
    {"vertices": 180, "edges": 180 + 120 + 180 + 120, "sccs": 9, "largest": 20, "depth": 4 + 2 + 3 + 1}))
add("synth_tree", profile_of(lambda s: synth.product(s, [("tree", 9)])), form_sql({"vertices": 1023, "edges": 1022, "sccs": 1023, "largest": 1, "depth": 9}))
add("synth_cycle", profile_of(lambda s: synth.product(s, [("cycle", 1000)]), False), form_sql({"vertices": 1000, "edges": 1000, "sccs": 1, "largest": 1000}))
add("synth_line", profile_of(lambda s: synth.product(s, [("line", 1000)]), False), form_sql({"vertices": 1000, "edges": 999, "sccs": 1000, "largest": 1}))
add("synth_cliques", profile_of(lambda s: synth.cliques(s, 6, 20), False), form_sql({"vertices": 120, "edges": 6 * 20 * 19 + 5, "sccs": 6, "largest": 20}))
# Published instances at their published sizes, in rounds.
for _kind, _x, _y in (("cycle2_tree", 5, 16), ("line2_cycle2", 200, 10)):
    _form = getattr(synth, f"{_kind}_profile")(_x, _y)
    add(f"synth_{_kind}_{_x}_{_y}", profile_of(lambda s, k=_kind, x=_x, y=_y: getattr(synth, k)(s, x, y), False, ROUNDS), form_sql({k: v for k, v in _form.items() if k != "depth"}))


def materialized(spark: SparkSession, _: str) -> DataFrame:
    """Profile of an implicit graph that was explored, stored as an edge table and given to an offline method."""
    graph = synth.implicit_product(spark, [("cycle", 6), ("cycle", 6), ("tree", 2)]).materialize(f"{shared_dir(spark)}/stored-{uuid.uuid4().hex}")
    return derive.graph_profile(graph, pinned(scc(graph, "set_based").components, "components"), one(spark, 0))


add("synth_materialized", materialized, form_sql(synth.cycle2_tree_profile(6, 2)))
add("synth_uniform", profile_of(lambda s: synth.uniform(s, 2000, 8000), False))
add("synth_rmat", profile_of(lambda s: synth.rmat(s, 11, 16_000), False))


def synth_table(spark: SparkSession, d: str) -> DataFrame:
    """Edges and tails by brand of a composition whose first component is a cycle of all parts."""
    synth_source.register(spark)
    part = table(spark, d, "part").select("p_partkey", "p_brand")
    n = part.count()
    if not n:
        return part.select("p_brand", F.lit(0).cast("long").alias("edges"), F.lit(0).cast("long").alias("tails"))
    edges = spark.read.format("synthgraph").option("parts", f"cycle:{n},tree:1").load()
    found = edges.withColumn("p_partkey", F.col("src") % n).join(part, "p_partkey")
    return found.groupBy("p_brand").agg(F.count(F.lit(1)).alias("edges"), F.count_distinct("src").alias("tails"))


# Each part has three states: a step of the cycle from each, and two of the tree from its root.
add("synth_source", synth_table, """
    SELECT p_brand, 5 * count(*) AS edges, 3 * count(*) AS tails FROM part
    WHERE p_partkey BETWEEN 0 AND (SELECT count(*) FROM part) - 1 GROUP BY 1""")

# Derivations.
_C = f"({scc_sql(_E)})"
_CE = f"WITH e AS (SELECT * FROM ({_E}) WHERE src <> dst), c AS {_C}, l AS (SELECT a.component AS a, b.component AS b FROM e JOIN c a ON a.vertex = src JOIN c b ON b.vertex = dst)"
add("scc_sizes", with_components("trade_sparse", lambda g, c: derive.scc_sizes(c)), f"SELECT component, count(*) AS size FROM {_C} GROUP BY 1")
add("scc_size_hist", with_components("trade_sparse", lambda g, c: derive.size_histogram(c)), f"""
    SELECT size, count(*) AS sccs FROM (SELECT count(*) AS size FROM {_C} GROUP BY component) GROUP BY 1""")
add("top_sccs", with_components("basket_brand", lambda g, c: derive.top_sccs(c)), f"""
    WITH c AS ({scc_sql(BUILDER_SQL['basket_brand'])}), s AS (SELECT component, count(*) AS size FROM c GROUP BY 1)
    SELECT row_number() OVER w AS rank, component, size, round(sum(size) OVER w / (SELECT count(*) FROM c), 6) AS share FROM s
    WINDOW w AS (ORDER BY size DESC, component ROWS UNBOUNDED PRECEDING) ORDER BY size DESC, component LIMIT 5""")
add("condensation_edges", with_components("trade_sparse", derive.condensation), f"{_CE} SELECT DISTINCT a AS src, b AS dst FROM l WHERE a <> b")
add("condensation_levels", with_components("trade_sparse", derive.condensation_levels), f"""
    WITH RECURSIVE d AS ({_CE} SELECT DISTINCT a, b FROM l WHERE a <> b), v AS (SELECT DISTINCT component FROM {_C}),
    r(component, level) AS (SELECT component, 0 FROM v UNION SELECT d.b, level + 1 FROM r JOIN d ON d.a = r.component)
    SELECT component, max(level) AS level FROM r GROUP BY 1""")
add("edge_class", with_components("trade_sparse", derive.edge_class), f"""
    {_CE} SELECT CASE WHEN a = b THEN 'internal' ELSE 'between' END AS class, count(*) AS edges FROM l GROUP BY 1""")
add("is_acyclic", with_components("timeline", derive.is_acyclic), "SELECT true AS acyclic")
add("on_cycle", with_components("basket_brand", derive.on_cycle), f"""
    WITH RECURSIVE e AS ({BUILDER_SQL['basket_brand']}), r(a, b) AS (SELECT src, dst FROM e UNION SELECT r.a, e.dst FROM r JOIN e ON r.b = e.src)
    SELECT a AS id FROM r WHERE a = b""")
add("component_members", with_components("basket_brand", lambda g, c: derive.component_members(c)), f"""
    SELECT component, list(vertex ORDER BY vertex) AS members FROM ({scc_sql(BUILDER_SQL['basket_brand'])})
    GROUP BY 1 HAVING count(*) BETWEEN 2 AND 1000""")
add("bowtie", with_components("trade_sparse", derive.bowtie), f"""
    WITH e AS ({_E}), p AS ({closure_sql(_E)}), c AS {_C},
    k AS (SELECT vertex FROM c WHERE component = (SELECT component FROM c GROUP BY 1 ORDER BY count(*) DESC, 1 LIMIT 1)),
    o AS (SELECT DISTINCT b AS v FROM p WHERE a IN (SELECT vertex FROM k) AND b NOT IN (SELECT vertex FROM k)),
    i AS (SELECT DISTINCT a AS v FROM p WHERE b IN (SELECT vertex FROM k) AND a NOT IN (SELECT vertex FROM k))
    SELECT CASE WHEN vertex IN (SELECT vertex FROM k) THEN 'core' WHEN vertex IN (SELECT v FROM o) THEN 'out'
      WHEN vertex IN (SELECT v FROM i) THEN 'in' ELSE 'rest' END AS class, count(*) AS vertices FROM c GROUP BY 1""")

# Measures.


def event_runs(spark: SparkSession, d: str, mode: str) -> DataFrame:
    """Events as runs: users are graphs, mornings are on the fly, types are methods and values seconds. Runs without time are none."""
    method = F.expr("CASE event_type WHEN 'view' THEN 'low_link' WHEN 'click' THEN 'other' WHEN 'purchase' THEN 'partial' END")
    rows = table(spark, d, "events").where(F.expr("value > 0") & F.expr("hour(ts) < 12" if mode == "on_the_fly" else "hour(ts) >= 12"))
    return rows.select(F.col("user_id").alias("graph"), method.alias("method"), F.col("value").alias("seconds")).where("method is not null")


def run_speedups(spark: SparkSession, d: str, mode: str) -> DataFrame:
    """(graph, low_link, other): speed-ups of the partial method over both others, where there are runs of either."""
    runs = event_runs(spark, d, mode)
    a, b = (measures.speedup(runs, base, "partial", ["graph"]).withColumnRenamed("speedup", base) for base in ("low_link", "other"))
    return a.join(b, "graph", "full")


for _mode, _half in (("on_the_fly", "hour(ts) < 12"), ("offline", "hour(ts) >= 12")):
    _means = ", ".join(f"avg(value) FILTER (WHERE event_type = '{kind}') AS {name}" for kind, name in (("view", "low_link"), ("click", "other"), ("purchase", "partial")))
    _RUNS = f"(SELECT user_id AS graph, {_means} FROM events WHERE value > 0 AND {_half} GROUP BY 1)"
    add(f"speedup_published_{_mode}", lambda s, d, m=_mode: run_speedups(s, d, m).selectExpr("graph", "round(low_link, 6) AS over_low_link", "round(other, 6) AS over_other"), f"""
        SELECT graph, round(low_link / partial, 6) AS over_low_link, round(other / partial, 6) AS over_other FROM {_RUNS}
        WHERE partial IS NOT NULL AND coalesce(low_link, other) IS NOT NULL""")
    add(f"geomean_published_{_mode}", lambda s, d, m=_mode: run_speedups(s, d, m).agg(
        F.round(measures.geometric_mean("low_link"), 6).alias("over_low_link"), F.round(measures.geometric_mean("other"), 6).alias("over_other")),
        f"SELECT round(exp(avg(ln(low_link / partial))), 6) AS over_low_link, round(exp(avg(ln(other / partial))), 6) AS over_other FROM {_RUNS}")


def graph_bounds(spark: SparkSession, d: str) -> DataFrame:
    """Both families' bounds for one worker and for 64 on a graph of the tables."""
    graph = graph_of("trade_sparse")(spark, d)
    size = graph.ids().agg(F.count(F.lit(1)).alias("n")).crossJoin(graph.edges.agg(F.count(F.lit(1)).alias("m")))
    return measures.bounds(size.withColumn("p", F.explode(F.array(F.lit(1), F.lit(64)))))


add("bounds_table", graph_bounds, f"""
    WITH e AS ({_E}), s AS (SELECT (SELECT count(*) FROM (SELECT src FROM e UNION SELECT dst FROM e))::DOUBLE AS n,
      (SELECT count(*) FROM e)::DOUBLE AS m, unnest([1, 64]) AS p), l AS (SELECT *, m * log2(greatest(n, 1)) AS f FROM s)
    SELECT p, 'fix-point' AS family, 'best' AS "case", round((n + m) / p, 3) AS "time", n + m AS work, n + m AS memory FROM l
    UNION ALL SELECT p, 'fix-point', 'worst', round(f, 3), round(f, 3), n + m FROM l
    UNION ALL SELECT p, 'randomised search', 'best', round((n + m) / p, 3), n + m, n FROM l
    UNION ALL SELECT p, 'randomised search', 'worst', n + m, p * (n + m), p * n FROM l""")
add("memory_bound", lambda s, d: graph_of("trade_sparse")(s, d).ids().agg(F.count(F.lit(1)).alias("n")).select(
    "n", F.explode(F.array(*[F.lit(1 << i).cast("long") for i in range(7)])).alias("p")).select("n", "p", measures.memory_bound(F.col("n"), F.col("p")).alias("units")), f"""
    WITH e AS ({_E}), n AS (SELECT count(*) AS n FROM (SELECT src FROM e UNION SELECT dst FROM e))
    SELECT n, p, p * n + 4 * n AS units FROM n, (SELECT unnest([1, 2, 4, 8, 16, 32, 64])::BIGINT AS p)""")


def simulated(spark: SparkSession, d: str, graphs: tuple[str, ...], workers: tuple[int, ...], share: str = "partial") -> DataFrame:
    """One row of counters for each graph and number of workers; each of these searches has a task of its own.

    Graphs are built one after the other, and only their packed edges stay and go to the searches.
    """
    fields = "explored long, find long, unite long, lock_wait long, cas_failed long, list_hop long, pick long, steps long, same_set_retry long"
    schema = f"graph string, share string, workers int, vertices long, makespan long, reexploration double, share_per_worker double, bytes_per_vertex double, {fields}"
    jobs = [(name, p) for name in graphs for p in workers]
    blocks: DataFrame | None = None
    with shuffles_dropped(spark):
        for at, name in enumerate(graphs):
            edges = BUILDERS[name](spark, d).select(F.xxhash64("src").alias("src"), F.xxhash64("dst").alias("dst"))
            held = pinned(edges.repartition("src").sortWithinPartitions("src", "dst").mapInArrow(pack, BLOCKS), name)
            job = F.explode(F.sequence(F.lit(at * len(workers)), F.lit((at + 1) * len(workers) - 1)))
            own = held.select("*", job.alias("job"))
            blocks = own if blocks is None else blocks.unionByName(own)

    def run(batches):
        import pyarrow as pa

        batches = (batch for batch in batches if batch.num_rows)
        for first in batches:
            (name, p), graph = jobs[first.column("job")[0].as_py()], PackedAdjacency(chain([first], batches))
            row = shared_sim(graph.post, range(graph.n), p, seed=p, share=share, atomicity="line", dense=share == "partial").row()
            yield pa.RecordBatch.from_pylist([{"graph": name, "share": share, **row}], to_arrow_schema(kinds))

    kinds = StructType.fromDDL(schema)
    return blocks.repartitionById(len(jobs), F.col("job")).mapInArrow(run, schema)


_SIM_GRAPHS = ("basket_brand", "trade_sparse", "cust_part", "dialogue", "event_state")
_COUNTS = " UNION ALL ".join(
    f"SELECT '{g}' AS graph, (SELECT count(*) FROM (SELECT src FROM ({BUILDER_SQL[g]}) UNION SELECT dst FROM ({BUILDER_SQL[g]}))) AS vertices" for g in _SIM_GRAPHS)
# One worker that keeps unfinished components to itself explores each vertex once.
add("reexploration_alone", lambda s, d: simulated(s, d, _SIM_GRAPHS, (1,), "completed").select(
    "graph", "vertices", "explored", "reexploration", (F.col("bytes_per_vertex") >= 40).alias("records_held"),
    (F.col("bytes_per_vertex") <= 8 * measures.memory_bound(F.lit(1), F.lit(1)) + 8).alias("within_bound")),
    f"SELECT graph, vertices, vertices AS explored, 0.0::DOUBLE AS reexploration, true AS records_held, true AS within_bound FROM ({_COUNTS})")
add("reexploration", lambda s, d: simulated(s, d, SHARED, (4, 64)).select("graph", "workers", "vertices", "reexploration", "share_per_worker"))
add("reexploration_completed", lambda s, d: simulated(s, d, _SIM_GRAPHS, (1, 4, 16, 64), "completed").select("graph", "workers", "vertices", "reexploration", "share_per_worker"))
add("bytes_per_vertex", lambda s, d: simulated(s, d, SHARED, (64,)).select("graph", "workers", "bytes_per_vertex", measures.memory_bound(F.col("vertices"), F.col("workers")).alias("bound_units")))
add("memory_correlation", lambda s, d: measures.memory_reexploration_correlation(simulated(s, d, _SIM_GRAPHS, (16, 64))))
add("operation_counts", lambda s, d: simulated(s, d, _SIM_GRAPHS, (1, 8, 64)))


def agreement(spark: SparkSession, d: str) -> DataFrame:
    """Disagreements of every method with the low-link kernel; all zero."""
    graph = graph_of("trade_sparse")(spark, d)
    base = pinned(scc(graph, "low_link").components, "base")
    runs = {
        "shared_partial": {}, "shared_rounds": {"method": "shared_partial", "cfg": ROUNDS}, "set_based": {}, "completed_share": {},
        "colouring": {}, "shared_sim": {"workers": 5},
    }
    out: DataFrame | None = None
    for name, options in runs.items():
        options = {"method": name, **options}
        row = measures.disagreement(base, scc(graph, **options).components).select(F.lit(name).alias("name"), "alone", "split")
        out = row if out is None else out.unionByName(row)
    return out.agg(F.sum(F.col("alone") + F.col("split")).alias("mismatches"), F.count(F.lit(1)).alias("methods"))




def node_records(spark: SparkSession, d: str) -> DataFrame:
    """Records of the shared structure after a search by eight workers, one row per vertex."""
    edges = BUILDERS["nation_trade"](spark, d)

    def run(group):
        import pandas as pd

        from graphscc.kernels.shared_sim import Simulation

        post: dict[int, list[int]] = {}
        for a, b in zip(group["src"].tolist(), group["dst"].tolist()):
            post.setdefault(a, []).append(b)
            post.setdefault(b, [])
        simulation = Simulation(post.__getitem__, sorted(post), 8, 5)
        simulation.run()
        rows = [{"vertex": simulation.vertex[r["node"]], "root": simulation.vertex[simulation.uf.root(r["node"])], **r} for r in simulation.uf.dump()]
        return pd.DataFrame(rows)[["vertex", "root", "workers", "uf_status", "list_status"]]

    schema = "vertex int, root int, workers array<int>, uf_status string, list_status string"
    return edges.withColumn("graph", F.lit("nation_trade")).groupBy("graph").applyInPandas(run, schema)


def worker_sets(spark: SparkSession, d: str) -> DataFrame:
    """Workers that met each component, as a set of bits joined over its vertices."""
    bits = F.aggregate("workers", F.lit(0).cast("long"), lambda a, w: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), w)))
    return node_records(spark, d).select("root", bits.alias("bits")).groupBy("root").agg(
        F.bit_or("bits").alias("workers"), F.count(F.lit(1)).alias("vertices"))


def scalability(spark: SparkSession, d: str) -> DataFrame:
    """Self-speed-up of simulated searches in time steps, those of the worker that has the most, for both ways of sharing."""
    out: DataFrame | None = None
    for share in ("partial", "completed"):
        runs = simulated(spark, d, ("trade_sparse", "basket_brand", "event_state", "dialogue"), (1, 2, 4, 8, 16, 32, 64), share)
        runs = runs.select("graph", F.lit(share).alias("method"), "workers", F.col("makespan").alias("seconds"))
        own = measures.self_speedup(runs, share, ["graph"]).withColumn("share", F.lit(share))
        out = own if out is None else out.unionByName(own)
    return out


add("node_records", node_records)
add("worker_sets", worker_sets)
add("scalability", scalability)
add("method_agreement", agreement, "SELECT 0 AS mismatches, 6 AS methods")


def agreement_all(spark: SparkSession, d: str) -> DataFrame:
    """Disagreements of all methods, and of the rounds under three seeds, with low-link search on a graph of few vertices."""
    graph = graph_of("nation_trade")(spark, d)
    base = pinned(scc(graph, "low_link").components, "base")
    runs = [("shared_partial", {"cfg": replace(ROUNDS, seed=seed)}) for seed in (1, 2, 3)]
    runs += [(m, {}) for m in ("set_based", "completed_share", "shared_sim", "forward_backward", "fb_regions", "colouring", "closure")]
    out: DataFrame | None = None
    for name, options in runs:
        row = measures.disagreement(base, scc(graph, name, **options).components).select("alone", "split")
        out = row if out is None else out.unionByName(row)
    return out.agg(F.sum(F.col("alone") + F.col("split")).alias("mismatches"), F.count(F.lit(1)).alias("runs"))


add("method_agreement_all", agreement_all, "SELECT 0 AS mismatches, 10 AS runs")


def timed_runs(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of three methods, five runs each, on one graph: the table that measures work on."""
    graph = graph_of("trade_sparse")(spark, d)
    rows = []
    for method in ("low_link", "set_based", "shared_partial"):
        for run in range(5):
            began = time.perf_counter()
            scc(graph, method).components.count()
            rows.append(("trade_sparse", "offline", method, run, time.perf_counter() - began))
    return spark.createDataFrame(rows, "graph string, mode string, method string, run int, seconds double")


def own_speedups(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of four methods on graphs of these tables, and the main method's speed-up over the others."""
    rows = []
    for name in ("dialogue", "basket_brand"):
        graph = graph_of(name)(spark, d)
        for method, cfg in (("low_link", None), ("completed_share", None), ("fb_regions", None), ("shared_partial", ROUNDS)):
            began = time.perf_counter()
            scc(graph, method, cfg).components.count()
            rows.append((name, "offline", method, time.perf_counter() - began))
    runs = spark.createDataFrame(rows, "graph string, mode string, method string, seconds double")
    out: DataFrame | None = None
    for base in ("low_link", "completed_share", "fb_regions"):
        own = measures.speedup(runs, base, "shared_partial", ["graph", "mode"]).withColumn("over", F.lit(base))
        out = own if out is None else out.unionByName(own)
    return out


add("speedup_own", own_speedups)
add("time_mean_ci", lambda s, d: measures.mean_ci(timed_runs(s, d), ["graph", "mode", "method"]))
add("time_spread", lambda s, d: measures.spread(timed_runs(s, d), ["graph", "mode", "method"]))

# SQL surface and grouping sets.


def udtf_query(spark: SparkSession, d: str) -> DataFrame:
    surface.register(spark)
    daily_hops(spark, d).select("day", "src", "dst").createOrReplaceTempView("daily_hops")
    return spark.sql("SELECT vertex, component, count(*) AS days FROM scc(TABLE(daily_hops) PARTITION BY day) GROUP BY ALL")


add("sql_scc_udtf", udtf_query, f"""
    SELECT vertex, component, count(*) AS days FROM ({grouped_scc_sql(f"SELECT day, src, dst FROM ({_DAILY}) WHERE dst IS NOT NULL", "day")}) GROUP BY ALL""")
add("sql_recursive_bfs_capped", lambda s, d: surface.reachable_sql(s, BUILDERS["key_map"](s, d), 1, 8), f"""
    WITH RECURSIVE e AS ({BUILDER_SQL['key_map']}), r(id, depth) AS (
      SELECT 1::BIGINT, 0 UNION SELECT e.dst, depth + 1 FROM r JOIN e ON r.id = e.src WHERE depth < 8) SELECT DISTINCT id FROM r""")


def customer_classes(spark: SparkSession, d: str) -> DataFrame:
    """Customers with segment, nation and region, and whether they lie on a trade cycle."""
    graph = graph_of("trade_sparse")(spark, d)
    cyclic = derive.on_cycle(graph, scc(graph).components).select(F.col("id").alias("v"), F.lit(1).alias("c"))
    people = table(spark, d, "customer").withColumn("v", F.concat(F.lit("c"), "c_custkey"))
    people = people.join(cyclic, "v", "left").withColumn("cyclic", F.coalesce("c", F.lit(0)))
    people = people.join(table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return people.join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))


_PEOPLE = f"""(WITH c AS {_C} SELECT customer.*, n_name, r_name, CASE WHEN 'c' || c_custkey IN (SELECT vertex FROM c WHERE component IN
    (SELECT component FROM c GROUP BY 1 HAVING count(*) > 1)) THEN 1 ELSE 0 END AS cyclic
    FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""
add("cube_scc_segment", lambda s, d: customer_classes(s, d).cube("c_mktsegment", "cyclic").agg(F.count(F.lit(1)).alias("customers")),
    f"SELECT c_mktsegment, cyclic, count(*) AS customers FROM {_PEOPLE} GROUP BY CUBE (c_mktsegment, cyclic)")
add("rollup_scc_region", lambda s, d: customer_classes(s, d).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("customers"), F.sum("cyclic").alias("cyclic")),
    f"SELECT r_name, n_name, count(*) AS customers, sum(cyclic)::BIGINT AS cyclic FROM {_PEOPLE} GROUP BY ROLLUP (r_name, n_name)")

# Streams.


def incremental(spark: SparkSession, d: str) -> DataFrame:
    """User hops replayed as ten files, one per micro-batch; final labels of the growing graph."""
    home = f"{shared_dir(spark)}/replay-{uuid.uuid4().hex}"
    BUILDERS["user_hop"](spark, d).repartitionByRange(10, "src", "dst").write.parquet(f"{home}/in")
    stream = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(f"{home}/in")
    state = IncrementalScc(spark, f"{home}/state")
    state.start(stream, f"{home}/checkpoint").awaitTermination()
    return state.labels()


def replayed(rows: DataFrame, build: Callable[[DataFrame], DataFrame], files: int = 4) -> DataFrame:
    """`build` as a streaming query over `rows`, which arrive in files, one a batch; its last complete result."""
    spark = rows.sparkSession
    home = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    rows.repartitionByRange(files, *rows.columns).write.parquet(f"{home}/in")
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{home}/in")
    results: dict[int, DataFrame] = {}

    def keep(df: DataFrame, number: int) -> None:
        results[number] = pinned(df, "window")

    query = build(stream).writeStream.outputMode("complete").foreachBatch(keep)
    query.option("checkpointLocation", f"{home}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return results[max(results)] if results else build(rows)


def timed(df: DataFrame, *columns: str) -> DataFrame:
    """Window bounds as stored rows have them, without a zone."""
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in columns})


def stamped_hops(spark: SparkSession, d: str) -> DataFrame:
    return daily_hops(spark, d).select(F.col("ts").cast("timestamp").alias("ts"), "src", "dst").where("dst is not null")


def tumbling(spark: SparkSession, d: str) -> DataFrame:
    edges = replayed(stamped_hops(spark, d), lambda df: stream_edges.windowed_edges(df, "ts", "1 day"))
    return scc_grouped(timed(edges, "window_start").select("window_start", "src", "dst"), ["window_start"])


def sliding(spark: SparkSession, d: str) -> DataFrame:
    return timed(replayed(stamped_hops(spark, d), lambda df: stream_edges.windowed_edges(df, "ts", "2 days", "1 day")), "window_start")


def sessions(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "events").select(F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_id")
    return timed(replayed(rows, lambda df: stream_edges.session_chains(df, "ts", "user_id", "2 hours")), "session_start", "session_end")


add("stream_incremental_final", incremental, scc_sql(BUILDER_SQL["user_hop"]))
add("stream_tumbling_scc", tumbling,
    grouped_scc_sql(f"SELECT day AS window_start, src, dst FROM ({_DAILY}) WHERE dst IS NOT NULL", "window_start"))
add("stream_sliding_edges", sliding, f"""
    SELECT window_start, src, dst, count(*) AS n FROM (SELECT unnest([day, day - INTERVAL 1 DAY]) AS window_start, src, dst
    FROM ({_DAILY}) WHERE dst IS NOT NULL) GROUP BY 1, 2, 3""")
add("stream_session_chains", sessions, """
    WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
    h AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS part FROM g)
    SELECT user_id, min(ts) AS session_start, max(ts) + INTERVAL 2 HOUR AS session_end, count(*) AS events FROM h GROUP BY user_id, part""")


def late_edges(spark: SparkSession, d: str) -> DataFrame:
    """Events replayed in three files; the last holds rows of the second day that come far too late."""
    home = f"{shared_dir(spark)}/late-{uuid.uuid4().hex}"
    rows = table(spark, d, "events").select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("src"), F.col("user_id").alias("dst"), "event_id")
    first = rows.agg(F.to_date(F.min("ts"))).first()[0]
    held = (F.to_date("ts") == F.date_add(F.lit(first), 1)) & (F.col("event_id") % 7 == 0)
    early = F.to_date("ts") < F.date_add(F.lit(first), 10)
    for n, part in enumerate((~held & early, ~held & ~early, held)):
        rows.where(part).coalesce(1).write.mode("append").parquet(f"{home}/in")
        time.sleep(1.1 if n < 2 else 0)  # files are taken in the order of their times
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{home}/in")
    counted = stream.withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    out = counted.select(F.col("w.start").alias("window_start"), "n").writeStream.format("parquet")
    out = out.option("path", f"{home}/out").option("checkpointLocation", f"{home}/checkpoint").trigger(availableNow=True)
    out.start().awaitTermination()
    return spark.read.parquet(f"{home}/out").select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "n")


add("stream_late_edges", late_edges, """
    SELECT date_trunc('day', ts)::TIMESTAMP AS window_start, count(*) AS n FROM events
    WHERE NOT (ts::DATE = (SELECT min(ts)::DATE + 1 FROM events) AND event_id % 7 = 0)
      AND date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 DAY FROM events) GROUP BY 1""")


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Components of the parts that follow each other in orders within one brand."""
    return components("basket_brand")(spark, d)
