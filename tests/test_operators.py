"""Exploration, sources, streams, measures, and the catalogue against DuckDB."""

import glob
import random
import math

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from graphscc.functions import measures
from graphscc.model import Graph, ImplicitGraph
from graphscc.operators import derive
from graphscc.operators import explore as explore_module
from graphscc.operators.explore import explore, find_cycle
from graphscc.operators.successors import ExprSuccessors, FunctionSuccessors, PredicateSuccessors, RangeSuccessors, TableSuccessors
from graphscc.plans.scc import scc
from graphscc.queries import catalogue
from graphscc.sources import files, synth, synth_source
from graphscc.session import counted
from graphscc.streaming.incremental import IncrementalScc

DATA = "/root/testdata/sf0.001"


def roots(spark, *ids):
    return spark.createDataFrame([(i,) for i in ids], "id long")


def test_exploration_and_stops(spark):
    post = ExprSuccessors([(F.col("id") + 1) % 12])
    full = explore(roots(spark, 0), post)
    assert full.visited.count() == 12 and not full.stopped
    assert explore(roots(spark, 0), post, max_depth=5).visited.count() == 6
    assert explore(roots(spark, 0), post, until=F.col("id") == 7).visited.count() == 8
    assert explore(roots(spark, 0), post, max_vertices=5).stopped
    assert explore(roots(spark), post).visited.count() == 0
    edges = spark.createDataFrame([(0, 1), (1, 2), (2, 1), (1, 3), (3, 4), (4, 5), (5, 6)], "src long, dst long")
    early = explore(roots(spark, 0), TableSuccessors(edges), every=1, stop_at="cycle")
    assert early.stopped and early.visited.count() < 7
    whole = explore(roots(spark, 0), TableSuccessors(edges), every=100)
    assert all(r["complete"] for r in whole.components.collect())
    some = explore(roots(spark, 0), TableSuccessors(edges), every=1, stop_at="vertex", target=6)
    assert some.components.where("vertex = 6 and complete").count() == 1
    assert explore(roots(spark, 0), TableSuccessors(edges), every=1, stop_at="count", wanted=1).components.where("complete").count() >= 1


def test_successor_kinds_agree(spark):
    n = 30
    table = spark.range(n).select(F.col("id").alias("src"), ((F.col("id") * 7 + 3) % n).alias("dst"))
    want = sorted(map(tuple, table.collect()))
    everyone = spark.range(n).toDF("id")
    for post in (TableSuccessors(table), ExprSuccessors([(F.col("id") * 7 + 3) % n]), FunctionSuccessors(lambda v: [(v * 7 + 3) % 30])):
        assert sorted(map(tuple, post.of(everyone).collect())) == want
    facts = spark.createDataFrame([(i, i % 3, i * 1.5) for i in range(40)], "id long, key long, at double")
    near = lambda: F.expr("d_at > s_at and d_at - s_at <= 10")
    a = RangeSuccessors(facts, 10).of(facts.select("id"))
    b = PredicateSuccessors(facts, near(), ["key"]).of(facts.select("id"))
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect())) and a.count()


def test_implicit_graph_and_closed_forms(spark):
    parts = [("cycle", 4), ("cycle", 4), ("tree", 2)]
    implicit = synth.implicit_product(spark, parts)
    graph = implicit.materialize()
    form = synth.cycle2_tree_profile(4, 2)
    assert graph.simple().count() == form["edges"] and graph.ids().count() == form["vertices"]
    assert scc(graph).components.select("component").distinct().count() == form["sccs"]
    explicit = synth.product(spark, parts)
    assert explicit.exceptAll(graph.edges.select("src", "dst")).count() == 0
    synth_source.register(spark)
    made = spark.read.format("synthgraph").option("parts", "cycle:4,cycle:4,tree:2").load()
    assert made.exceptAll(explicit).count() == 0 and explicit.exceptAll(made).count() == 0
    assert isinstance(implicit, ImplicitGraph)
    with pytest.raises(ValueError):
        synth.part_size(("star", 3))


def test_published_instances_have_the_closed_forms():
    assert synth.cycle2_tree_profile(1751, 1)["sccs"] == 3 and synth.cycle2_tree_profile(351, 4)["largest"] == 123_201
    assert synth.cycle2_tree_profile(5, 16)["sccs"] == 131_071
    assert synth.line2_cycle2_profile(10, 200)["depth"] == 416 and synth.line2_cycle2_profile(50, 40)["sccs"] == 2500


def test_accepting_cycles(spark):
    graph = Graph(spark.createDataFrame([(1, 2), (2, 1), (2, 3), (4, 4)], "src long, dst long"))
    assert sorted(r["vertex"] for r in find_cycle(graph, roots(spark, 1, 3, 4)).collect()) == [1, 4]


def test_files_round_trip(spark, tmp_path):
    (tmp_path / "edges.tsv").write_text("# comment\n1\t2\n2\t3\n2\t1\n")
    graph = files.edge_list(spark, str(tmp_path / "edges.tsv"))
    assert graph.edges.count() == 3
    arrays = files.to_arrays(graph)
    assert {r["id"]: r["out"] for r in arrays.collect()} == {1: [2], 2: [1, 3], 3: []}
    arrays.write.json(str(tmp_path / "adjacency"))
    again = files.adjacency_json(spark, str(tmp_path / "adjacency"))
    assert again.ids().count() == 3 and again.edges.count() == 3
    bucketed = files.save_bucketed(graph, "bucketed_edges", 4)
    assert bucketed.count() == 3
    files.save_result(scc(graph), str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out/components")).count() == 3


def test_measures(spark):
    runs = spark.createDataFrame(
        [("g", "base", 1, s) for s in (4.0, 4.2, 3.8)] + [("g", "own", 1, 2.0), ("g", "own", 4, 0.5)], "graph string, method string, workers int, seconds double"
    )
    row = measures.mean_ci(runs.where("method = 'base'"), ["graph"]).first()
    assert row["mean"] == pytest.approx(4) and row["half_width"] == pytest.approx(4.303 * 0.2 / math.sqrt(3), rel=1e-3)
    assert measures.speedup(runs, "base", "own", ["graph"]).first()["speedup"] == pytest.approx(3.2)
    assert {r["workers"]: r["speedup"] for r in measures.self_speedup(runs, "own", ["graph"]).collect()} == {1: 1.0, 4: 4.0}
    assert measures.spread(runs, ["graph"]).first()["most"] == 4.2
    one = spark.createDataFrame([(10.0, 2.0)], "v double, s double")
    assert one.select(measures.throughput("v", "s")).first()[0] == 5
    assert one.select(measures.bytes_per_vertex(F.lit(10), F.lit(5))).first()[0] == 44


def test_incremental_stream_equals_batch(spark, tmp_path):
    batches = [[(1, 2), (3, 4)], [(2, 1), (4, 5)], [(5, 3), (2, 3)], [(5, 1), (9, 9)]]
    state = IncrementalScc(spark, str(tmp_path / "state"))
    for n, batch in enumerate(batches):
        state.add(spark.createDataFrame(batch, "src long, dst long"), n)
        state.add(spark.createDataFrame(batch, "src long, dst long"), n)  # a repeated batch changes nothing
        so_far = Graph(spark.createDataFrame(sum(batches[: n + 1], []), "src long, dst long"))
        assert sorted(map(tuple, state.labels().collect())) == sorted(map(tuple, scc(so_far, "low_link").components.collect()))


@pytest.mark.parametrize("partitions", [1, 7])
def test_members_of_large_components_come_in_runs(spark, partitions):
    sizes = {0: 1, 1: 2, 10: 10, 100: 11, 1000: 95}
    rows = [(c + i, c) for c, n in sizes.items() for i in range(n)]
    random.Random(2).shuffle(rows)
    table = spark.createDataFrame(rows, "vertex long, component long").repartition(partitions)
    got = [(r["component"], r["members"]) for r in derive.component_members(table, 10).collect()]
    want = [(c, list(range(c + at, c + min(n, at + 10)))) for c, n in sizes.items() if n > 1 for at in range(0, n, 10)]
    assert sorted(got) == want


FAST = [
    "edges_basket_sparse", "edges_user_hop", "edges_event_state", "edges_trade_sparse", "edges_cust_part", "edges_lineage", "edges_knn3",
    "edges_dialogue", "edges_nav", "edges_bigram", "edges_ring_of_parts", "scc_shared_basket_sparse", "scc_shared_trade_sparse",
    "scc_shared_dialogue", "scc_set_based_trade_sparse", "scc_sim_line_trade_sparse", "scc_completed_share_basket_brand", "degree_in_out",
    "top_hubs", "mutual_edges", "condensation_edges", "edge_class", "component_members", "speedup_published_offline", "geomean_published_on_the_fly",
    "cube_scc_segment", "rollup_scc_region", "stream_tumbling_scc", "stream_session_chains", "stream_sliding_edges", "sql_scc_udtf",
    "as_of_edges", "otf_range_post", "accepting_cycles", "scc_grouped_by_brand", "bounds_table",
]


@pytest.fixture(scope="module")
def duck():
    connection = duckdb.connect()
    for path in glob.glob(f"{DATA}/*.parquet"):
        connection.sql(f"create view {path.split('/')[-1][:-8]} as select * from '{path}'")
    return connection


def plain(value):
    if isinstance(value, (list, tuple)):
        return tuple(map(plain, value))
    return round(value, 9) if isinstance(value, float) else value


@pytest.mark.parametrize("name", FAST)
def test_catalogue_equals_sql(spark, duck, name):
    got = __spark_entry__.queries()[name](spark, DATA)
    columns = sorted(got.columns)
    mine = sorted(str([plain(r[c]) for c in columns]) for r in got.collect())
    relation = duck.sql(__spark_entry__.oracle_sql()[name])
    order = [relation.columns.index(c) for c in columns]
    assert sorted(relation.columns) == columns
    assert mine == sorted(str([plain(r[i]) for i in order]) for r in relation.fetchall())


@pytest.mark.parametrize("name", ["otf_reach_key_map", "otf_scc_key_map"])
def test_uncapped_key_map_equals_sql(spark, duck, name):
    test_catalogue_equals_sql(spark, duck, name)


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() > 0


def test_every_oracle_belongs_to_a_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_every_simulated_search_has_its_own_task(spark):
    rows = catalogue.simulated(spark, DATA, ("basket_brand", "trade_sparse"), (1, 2, 3)).withColumn("task", F.spark_partition_id()).collect()
    assert sorted((r["graph"], r["workers"]) for r in rows) == [(g, p) for g in ("basket_brand", "trade_sparse") for p in (1, 2, 3)]
    assert len({r["task"] for r in rows}) == 6


def test_simulated_searches_get_packed_edges_and_drop_shuffles(spark, tmp_path, monkeypatch):
    """What goes to the searches is blocks of at most 256 edges; the rows do not depend on partitions."""
    dropped, held = [], catalogue.pinned
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    monkeypatch.setattr(catalogue, "pinned", lambda df, tag: (dropped.append(spark.conf.get(key)), held(df, tag))[1])
    before, parts, rows = spark.conf.get(key, None), spark.conf.get("spark.sql.shuffle.partitions"), []
    try:
        for n in ("1", "7"):
            spark.conf.set("spark.sql.shuffle.partitions", n)
            rows.append({tuple(r) for r in catalogue.simulated(spark, DATA, ("basket_sparse", "nation_trade"), (4, 64)).collect()})
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", parts)
    assert rows[0] == rows[1] and len(rows[0]) == 4
    assert dropped == ["true"] * 4 and spark.conf.get(key, None) == before


READING = {
    "bounds_table": "lineitem", "geomean_published_offline": "events", "geomean_published_on_the_fly": "events", "otf_low_link_expr": "part",
    "speedup_published_offline": "events", "speedup_published_on_the_fly": "events", "synth_source": "part",
}


@pytest.mark.parametrize("name", sorted(READING))
def test_the_given_table_decides(spark, duck, tmp_path, name):
    """With every other row of its table the query has another result, and still that of its SQL."""
    test_catalogue_equals_sql(spark, duck, name)
    for path in glob.glob(f"{DATA}/*.parquet"):
        source = path.split("/")[-1][:-8]
        key = {"lineitem": "l_partkey", "events": "event_id", "part": "p_partkey"}.get(source)
        where = f"where {key} % 2 = 0" if source == READING[name] else ""
        duckdb.sql(f"copy (select * from '{path}' {where}) to '{tmp_path}/{source}.parquet'")
    halved = duckdb.connect()
    for path in glob.glob(f"{tmp_path}/*.parquet"):
        halved.sql(f"create view {path.split('/')[-1][:-8]} as select * from '{path}'")
    query = __spark_entry__.queries()[name]
    show = lambda rows, columns: sorted(str([plain(r[c]) for c in columns]) for r in rows)
    got, whole = query(spark, str(tmp_path)), query(spark, DATA)
    columns = sorted(got.columns)
    relation = halved.sql(__spark_entry__.oracle_sql()[name])
    order = [relation.columns.index(c) for c in columns]
    mine = show(got.collect(), columns)
    assert mine == show(relation.fetchall(), order) and mine != show(whole.collect(), columns)


def test_long_paths_take_few_passes(spark, monkeypatch):
    """A path of 300 vertices into a cycle; before, each vertex was a wave with jobs of its own."""
    n, passes = 300, []
    monkeypatch.setattr(explore_module, "counted", lambda *a: passes.append(1) or counted(*a))
    edges = spark.range(n + 20).select(F.col("id").alias("src"), F.when(F.col("id") == n + 19, n).otherwise(F.col("id") + 1).alias("dst"))
    found = explore(roots(spark, 0, 40), TableSuccessors(edges), every=50)
    depths = {r["id"]: r["depth"] for r in found.visited.collect()}
    assert depths == {i: i if i < 40 else i - 40 for i in range(n + 20)} and found.waves == n + 20 - 40
    components = {r["vertex"]: r["component"] for r in found.components.collect()}
    assert components == {i: min(i, n) for i in range(n + 20)} and all(r["complete"] for r in found.components.collect())
    assert 0 < len(passes) <= 11
    assert explore(roots(spark), TableSuccessors(edges)).visited.count() == 0
