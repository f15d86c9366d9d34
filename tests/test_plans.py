"""Distributed decomposition, baselines, identifiers and special cases."""

import datetime
import random
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from graphscc import session
from graphscc.config import SccConfig
from graphscc.functions import ids
from graphscc.functions.measures import disagreement
from graphscc.model import Graph, GraphSchemaError
from graphscc.operators import derive
from graphscc.operators.explore import explore
from graphscc.operators.successors import PredicateSuccessors, TableSuccessors
from graphscc.operators.undirected import star_components
from graphscc.plans.phases import local_workers
from graphscc.plans.scc import scc, scc_grouped
from graphscc.session import Grown, counted, pinned
from graphscc.sources.tables import BUILDERS
from graphscc.streaming.incremental import IncrementalScc

ROUNDS = SccConfig(worker_edges=40)


def edges_of(spark, pairs, kind="long"):
    return spark.createDataFrame(pairs, f"src {kind}, dst {kind}")


def components(graph, method="shared_partial", cfg=None, **options):
    return {r["vertex"]: r["component"] for r in scc(graph, method, cfg, **options).components.collect()}


def random_pairs(n, m, seed):
    rng = random.Random(seed)
    return [(rng.randrange(n), rng.randrange(n)) for _ in range(m)]


CONFIGS = {
    "finish": SccConfig(finish_edges=2_000_000),
    "default": SccConfig(),
    "rounds": ROUNDS,
    "walks": replace(ROUNDS, local_workers=False),
    "closure": replace(ROUNDS, local_workers=False, random_walks=False),
    "forward": replace(ROUNDS, trim_sources=False, local_workers=False),
    "single": replace(ROUNDS, local_workers=False, pivot_mode="single"),
    "contracted": replace(ROUNDS, local_workers=False, retire_pivots=False, link="index", priority="random"),
    "stretches": replace(ROUNDS, worker_edges=6),
}


@pytest.mark.parametrize("name", CONFIGS)
def test_configurations_agree(spark, name):
    graph = Graph(edges_of(spark, random_pairs(90, 125, 3)))
    assert components(graph, cfg=CONFIGS[name]) == components(graph, "low_link")


@pytest.mark.parametrize("method", ["set_based", "completed_share", "fb_regions", "colouring", "closure", "shared_sim", "auto"])
def test_methods_agree(spark, method):
    graph = Graph(edges_of(spark, random_pairs(40, 60, 8)))
    assert components(graph, method, ROUNDS) == components(graph, "low_link")


@pytest.mark.parametrize("pivot", ["random", "max_degree", "max_id"])
def test_forward_backward_pivots(spark, pivot):
    graph = Graph(edges_of(spark, [(0, 1), (1, 2), (2, 0), (2, 3), (3, 4), (4, 3)]))
    assert components(graph, "forward_backward", pivot=pivot) == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3}


SPECIAL = {
    "empty": ([], [], {}),
    "isolated": ([], [7], {7: 7}),
    "loop": ([(1, 1)], [], {1: 1}),
    "parallel": ([(1, 2), (1, 2), (2, 1)], [], {1: 1, 2: 1}),
    "nulls": ([(1, None), (None, 2), (3, 4)], [], {1: 1, 2: 2, 3: 3, 4: 4}),
    "one": ([(0, 1), (1, 2), (2, 0)], [9], {0: 0, 1: 0, 2: 0, 9: 9}),
    "line": ([(i, i + 1) for i in range(20)], [], {i: i for i in range(21)}),
    "hub": ([(0, i) for i in range(1, 20)] + [(i, 0) for i in range(1, 10)], [], {i: 0 if i < 10 else i for i in range(20)}),
}


@pytest.mark.parametrize("name", SPECIAL)
@pytest.mark.parametrize("method, cfg", [("shared_partial", None), ("shared_partial", ROUNDS), ("low_link", None), ("completed_share", None)])
def test_special_cases(spark, name, method, cfg):
    pairs, extra, want = SPECIAL[name]
    graph = Graph(edges_of(spark, pairs), spark.createDataFrame([(v,) for v in extra], "id long"))
    assert components(graph, method, cfg) == want


def test_ids_round_trip(spark):
    days = [datetime.datetime(2024, 1, d) for d in (1, 2, 3)]
    for kind, a, b, c in (("string", "x", "y", "é"), ("timestamp_ntz", *days), ("decimal(20,2)", *map(__import__("decimal").Decimal, ("1.00", "2.50", "9.99")))):
        graph = Graph(edges_of(spark, [(a, b), (b, a), (b, c)], kind))
        assert components(graph) == {a: a, b: a, c: c}
    pair = spark.createDataFrame([(1, "p", 2, "q"), (2, "q", 1, "p")], "a long, b string, c long, d string")
    graph = Graph(pair.select(F.struct("a", "b").alias("src"), F.struct(F.col("c").alias("a"), F.col("d").alias("b")).alias("dst")))
    assert len({tuple(v) for v in components(graph).values()}) == 1


def test_numbered_codes_replace_colliding_hashes(spark):
    graph = Graph(edges_of(spark, [("x", "y"), ("y", "x"), ("y", "z")], "string"))
    coded = ids.encode(graph, hashed=False)
    assert ids.collisions(coded.ids) == 0 and coded.edges.count() == 3


def test_schema_errors(spark):
    with pytest.raises(GraphSchemaError, match="dst"):
        Graph(spark.createDataFrame([(1,)], "src long"))
    with pytest.raises(GraphSchemaError, match="map"):
        Graph(spark.sql("select map(1, 2) as src, map(1, 2) as dst"))
    with pytest.raises(GraphSchemaError, match="differ"):
        Graph(spark.sql("select 1 as src, 'a' as dst"))
    with pytest.raises(ValueError):
        SccConfig(link="none")


def test_relabelling_reversal_and_growth(spark):
    pairs = random_pairs(50, 70, 12)
    base = components(Graph(edges_of(spark, pairs)))
    turn = lambda v: (v * 37 + 11) % 1009
    moved = components(Graph(edges_of(spark, [(turn(a), turn(b)) for a, b in pairs])), cfg=ROUNDS)
    groups = lambda c, f=lambda v: v: {frozenset(f(v) for v in c if c[v] == k) for k in c.values()}
    assert groups(base, turn) == groups(moved)
    assert components(Graph(edges_of(spark, pairs)).reverse()) == base
    grown = components(Graph(edges_of(spark, pairs + [(pairs[0][1], pairs[5][0])])))
    assert all(len({grown[v] for v in base if base[v] == k}) == 1 for k in set(base.values()))


def test_certificate(spark):
    """Each component is covered by its members' reach both ways, and the condensation has no cycle."""
    graph = Graph(edges_of(spark, random_pairs(40, 62, 21)))
    found = pinned(scc(graph, cfg=ROUNDS).components)
    for row in found.groupBy("component").count().where("count > 1").collect():
        inside = derive.induced(graph, found.where(F.col("component") == row["component"]).select(F.col("vertex").alias("id")))
        start = spark.createDataFrame([(row["component"],)], "id long")
        assert derive.reach_from(inside, start).count() == derive.reach_to(inside, start).count() == row["count"]
    assert derive.condensation_levels(graph, found).count() == found.select("component").distinct().count()


def test_rooted_and_grouped(spark):
    graph = Graph(edges_of(spark, [(1, 2), (2, 1), (2, 3), (8, 9), (9, 8)]))
    assert components(graph, roots=spark.createDataFrame([(1,)], "id long")) == {1: 1, 2: 1, 3: 3}
    rows = spark.createDataFrame([("x", 1, 2), ("x", 2, 1), ("y", 1, 2)], "g string, src long, dst long")
    assert sorted(map(tuple, scc_grouped(rows, ["g"]).collect())) == [("x", 1, 1), ("x", 2, 1), ("y", 1, 1), ("y", 2, 2)]


def test_disagreement_counts(spark):
    a = spark.createDataFrame([(1, 1), (2, 1), (3, 3)], "vertex long, component long")
    b = spark.createDataFrame([(1, 1), (2, 2), (3, 2)], "vertex long, component long")
    assert tuple(disagreement(a, a).first()) == (0, 0)
    assert tuple(disagreement(a, b).first()) == (0, 2)


def test_star_components(spark):
    pairs = [(i, i + 1) for i in range(60)] + [(100, 101), (103, 101), (5, 5), (None, 3)]
    found = dict(map(tuple, star_components(edges_of(spark, pairs), pinned).collect()))
    assert found == {**{i: 0 for i in range(61)}, 100: 100, 101: 100, 103: 100}


def test_many_productive_rounds(spark):
    """Without walks and pivots the blocks alone decompose the graph, round by round."""
    pairs = random_pairs(300, 520, 5)
    graph = Graph(edges_of(spark, [((a * 7919) % 1_000_003, (b * 7919) % 1_000_003) for a, b in pairs]))
    cfg = SccConfig(finish_edges=0, least_blocks=4, random_walks=False, pivot_closure=False)
    result = scc(graph, cfg=cfg)
    productive = [r for r in result.rounds if r["merged"] + r["dead"]]
    assert len(productive) >= 3 and result.rounds[0]["blocks"] >= 4 and sum(r["merged"] for r in productive[:-1]) > 0
    assert [r["edges"] for r in result.rounds] == sorted((r["edges"] for r in result.rounds), reverse=True)
    assert {r["vertex"]: r["component"] for r in result.components.collect()} == components(graph, "low_link")


def test_single_successors_end_after_one_round(spark):
    """Long paths before cycles, cycles and dead ends of single successors need no peeling round by round."""
    rng = random.Random(4)
    pairs = [(v, rng.randrange(1500)) for v in range(1400)] + [(2000 + i, 2001 + i) for i in range(300)] + [(2300, 2180)]
    pairs += [(3000 + 7 * i % 50, 3000 + 7 * (i + 1) % 50) for i in range(50)] + [(4000, 3000)]
    graph = Graph(edges_of(spark, pairs))
    result = scc(graph, cfg=SccConfig(finish_edges=0))
    assert len(result.rounds) == 1 and result.rounds[0]["blocks"] == 16
    assert {r["vertex"]: r["component"] for r in result.components.collect()} == components(graph, "low_link")


@pytest.mark.parametrize("name", ["basket", "doc_bigram"])
def test_whole_table_graphs_in_rounds(spark, name):
    graph = Graph(pinned(BUILDERS[name](spark, "/root/testdata/sf0.001"), name))
    result = scc(graph, cfg=SccConfig(finish_edges=0))
    assert result.rounds[0]["blocks"] == 16
    assert tuple(disagreement(result.components, scc(graph, "low_link").components).first()) == (0, 0)


def test_one_task_methods_refuse_what_is_too_large(spark):
    graph = Graph(edges_of(spark, [(i, (i + 1) % 30) for i in range(30)]))
    for method in ("low_link", "set_based", "completed_share"):
        with pytest.raises(ValueError, match="task_edges"):
            scc(graph, method, SccConfig(finish_edges=0, task_edges=10))


def test_disjoint_pairs_take_one_round(spark):
    graph = Graph(edges_of(spark, [e for i in range(0, 60, 2) for e in ((i, i + 1), (i + 1, i))]))
    result = scc(graph, "fb_regions")
    assert len(result.rounds) == 1
    assert {r["vertex"]: r["component"] for r in result.components.collect()} == {v: v - v % 2 for v in range(60)}


def test_weak_parts_become_regions(spark):
    """Triangles have no pairs to trim: after one pivot all others go in one round."""
    graph = Graph(edges_of(spark, [e for i in range(0, 30, 3) for e in ((i, i + 1), (i + 1, i + 2), (i + 2, i))]))
    result = scc(graph, "fb_regions")
    assert len(result.rounds) <= 3 and components(graph, "fb_regions") == {v: v - v % 3 for v in range(30)}


def test_grown_tables_write_parts_once(spark):
    rows = lambda a, b: spark.range(a, b)
    table = Grown(rows(0, 1000), "grown")
    assert [table.add(rows(1000 + i, 1001 + i)) for i in range(20)] == [1] * 20
    assert table.add(rows(0, 0)) == 0 and table.last.count() == 0
    assert table.all().count() == 1020 and len(table.parts) <= Grown.PARTS + 1
    assert table.written < 1100  # the large part is never written again
    assert counted(rows(0, 0))[1] == 0 and counted(rows(0, 7).where("id > 3"))[1] == 3


def test_frontiers_are_what_exploration_writes(spark, monkeypatch):
    written = []
    monkeypatch.setattr(session, "counted", lambda df, tag="t", held=session.counted: (out := held(df, tag), written.append(out[1]))[0])
    graph = edges_of(spark, [(i, i + 1) for i in range(8)])
    found = explore(spark.createDataFrame([(0,)], "id long"), TableSuccessors(graph))
    assert found.visited.count() == 9 and sum(written) == 9 and found.waves == 9


def test_incremental_state_survives_a_restart(spark, tmp_path):
    folder = str(tmp_path / "state")
    first = IncrementalScc(spark, folder)
    first.add(edges_of(spark, [(1, 2), (2, 3)]), 0)
    again = IncrementalScc(spark, folder)
    assert again.done == 0 and again.labels().count() == 3
    again.add(edges_of(spark, [(9, 9)]), 0)  # repeated number: nothing changes
    assert again.labels().count() == 3
    again.add(edges_of(spark, [(3, 1)]), 1)
    for state in (again, IncrementalScc(spark, folder)):
        assert {r["vertex"]: r["component"] for r in state.labels().collect()} == {1: 1, 2: 1, 3: 1}
    assert IncrementalScc(spark, str(tmp_path / "other")).labels().count() == 0


def test_a_hub_does_not_fill_one_block(spark):
    """Edges of one vertex are ranged over blocks by their other end."""
    edges = edges_of(spark, [(0, i) for i in range(1, 2001)] + [(5, 0)])
    laid = local_workers(edges, 8, None)._jdf.queryExecution().optimizedPlan().toString()
    assert "RepartitionByExpression [at" in laid and "far" in laid
    result = scc(Graph(edges), cfg=SccConfig(finish_edges=0, least_blocks=8))
    assert result.components.where("component = 0").count() == 2


def test_predicates_without_a_key_are_bounded(spark):
    facts = spark.range(200).toDF("id")
    near = F.col("d_id") == F.col("s_id") + 1
    assert PredicateSuccessors(facts, near).of(facts).count() == 199
    with pytest.raises(ValueError, match="pairs"):
        PredicateSuccessors(facts, near, most=1000).of(facts)
