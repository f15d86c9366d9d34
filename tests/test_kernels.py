"""Kernels: worked examples, exhaustive small graphs, interleavings and invariants."""

import itertools
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from graphscc.kernels.arrays import Adjacency, least_member
from graphscc.kernels.block import peeled, settle
from graphscc.kernels.iterable_uf import BUSY, DEAD, DONE, Claim, IterableUF, at_once
from graphscc.kernels.low_link import low_link, low_link_search
from graphscc.kernels.set_based import set_based
from graphscc.kernels.shared_sim import shared_sim


def graph(edges, n):
    src, dst = (np.array([e[i] for e in edges], dtype=np.int64) for i in (0, 1))
    return Adjacency(src, dst, np.arange(n))


def by_closure(edges, n):
    reach = [[a == b for b in range(n)] for a in range(n)]
    for a, b in edges:
        reach[a][b] = True
    for k, a, b in itertools.product(range(n), repeat=3):
        reach[a][b] = reach[a][b] or (reach[a][k] and reach[k][b])
    return [min(b for b in range(n) if reach[a][b] and reach[b][a]) for a in range(n)]


def canonical(labels):
    return least_member(labels).tolist()


def test_all_digraphs_of_three_vertices_with_loops():
    pairs = list(itertools.product(range(3), repeat=2))
    for bits in range(512):
        edges = [p for i, p in enumerate(pairs) if bits >> i & 1]
        g, want = graph(edges, 3), by_closure(edges, 3)
        assert canonical(low_link(g)) == want
        assert canonical(set_based(g, debug=True).labels) == want


def test_all_loop_free_digraphs_of_four_vertices():
    pairs = [p for p in itertools.product(range(4), repeat=2) if p[0] != p[1]]
    for bits in range(4096):
        edges = [p for i, p in enumerate(pairs) if bits >> i & 1]
        g, want = graph(edges, 4), by_closure(edges, 4)
        assert canonical(low_link(g)) == canonical(set_based(g, track_visited=False).labels) == want


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 7), st.integers(0, 7)), max_size=24), st.integers(0, 10**6), st.sampled_from([1, 2, 3, 5]))
def test_every_interleaving_gives_the_same_components(edges, seed, p):
    g = graph(edges, 8)
    want = canonical(low_link(g))
    for options in (
        {"atomicity": "line", "check": True}, {"atomicity": "step"}, {"atomicity": "step", "locking": "both_roots"},
        {"atomicity": "step", "list_kind": "double"}, {"share": "completed"}, {"share": "none"},
        {"order": "rotate"}, {"order": "fixed"},
    ):
        met = shared_sim(g.post, range(8), p, seed, limit=500_000, **options).component
        assert [met[v] for v in range(8)] == want, options


def test_wide_worker_sets():
    edges = [(i, (i + 1) % 40) for i in range(40)] + [(5, 41), (41, 42), (42, 41)]
    g = graph(edges, 43)
    found = shared_sim(g.post, range(43), 70, 3)
    assert [found.component[v] for v in range(43)] == canonical(low_link(g))
    assert found.row()["share_per_worker"] == pytest.approx((1 + found.reexploration) / 70)


def test_unite_example():
    uf = IterableUF(3)
    at_once(uf.unite(1, 2))
    at_once(uf.unite(0, 1))
    assert len({uf.root(v) for v in range(3)}) == 1
    assert uf.busy_members(0) == {0, 1, 2}
    assert uf.root(0) == 2  # the largest index stays


def test_worker_set_example():
    """One worker has joined a-b-c-d; the other comes over a, e, f and must recognise c."""
    a, b, c, d, e, f = range(6)
    uf = IterableUF(6)
    for v in (a, b, c, d):
        assert at_once(uf.claim(v, 0)) is Claim.NEW
    assert at_once(uf.claim(a, 1)) is Claim.NEW
    for x, y in ((a, b), (b, c), (c, d)):
        at_once(uf.unite(x, y))
    for v in (e, f):
        assert at_once(uf.claim(v, 1)) is Claim.NEW
    at_once(uf.unite(e, f))
    assert at_once(uf.claim(c, 1)) is Claim.FOUND
    at_once(uf.unite(f, c))
    assert uf.busy_members(a) == set(range(6))
    edges = [(a, b), (b, c), (c, d), (d, a), (a, e), (e, f), (f, e), (f, c)]
    g = graph(edges, 6)
    assert set(shared_sim(g.post, [a], 2, 9, atomicity="step").component.values()) == {a}


def test_list_example_and_removal():
    a, b, c, d, e, f = range(6)
    uf = IterableUF(6)
    for x, y in ((a, b), (b, c), (c, d)):
        at_once(uf.unite(x, y))
    at_once(uf.remove(a))
    at_once(uf.remove(c))
    at_once(uf.remove(e))
    assert at_once(uf.pick(e)) is None and uf.uf[uf.root(e)] == DEAD
    for v in (a, b, c, d):
        assert at_once(uf.pick(v)) in (b, d)
    at_once(uf.unite(a, f))
    assert uf.busy_members(f) == {b, d, f}
    for v in (a, c):
        assert uf.member[v] == DONE and uf.busy_members(v) == {b, d, f}


def test_unite_with_dead_list_releases_its_lock():
    uf = IterableUF(2)
    at_once(uf.remove(0))
    assert at_once(uf.unite(0, 1)) is False
    assert uf.uf == [0, 0] and uf.member[1] == BUSY


@settings(max_examples=80, deadline=None)
@given(st.lists(st.tuples(st.sampled_from(["unite", "remove"]), st.integers(0, 9), st.integers(0, 9)), max_size=40))
def test_no_busy_member_is_ever_lost(steps):
    uf, sets, done = IterableUF(10), {v: {v} for v in range(10)}, set()
    for what, a, b in steps:
        busy = lambda v: sets[v] - done
        if what == "unite" and busy(a) and busy(b):
            at_once(uf.unite(a, b))
            joined = sets[a] | sets[b]
            for v in joined:
                sets[v] = joined
        elif what == "remove":
            at_once(uf.remove(a))
            done.add(a)
        for v in range(10):
            if busy(v):
                assert uf.busy_members(v) == busy(v)
                assert at_once(uf.pick(v)) in busy(v)


@pytest.mark.parametrize("list_kind", ["single", "double"])
def test_whole_operations_do_what_their_steps_do(list_kind):
    rng = random.Random(8)
    for _ in range(60):
        a, b = IterableUF(12, list_kind=list_kind), IterableUF(12, list_kind=list_kind)
        for _ in range(60):
            name, v, w = rng.choice(["find", "same_set", "claim", "pick", "unite", "remove"]), rng.randrange(12), rng.randrange(12)
            given = {"same_set": (v, w), "claim": (v, w), "unite": (v, w)}.get(name, (v,))
            assert at_once(getattr(a, name)(*given)) == getattr(b, f"{name}_now")(*given)
            assert (a.parent, a.next, a.workers, a.uf, a.member, a.reported, a.count) == (b.parent, b.next, b.workers, b.uf, b.member, b.reported, b.count)


@pytest.mark.parametrize("options", [{}, {"atomicity": "step"}, {"share": "completed"}])
def test_simulations_end_however_many_steps_they_need(options):
    edges = [(2 * i, 2 * i + 1) for i in range(400)]
    g = graph(edges, 800)
    found = shared_sim(g.post, range(800), 16, 3, limit=1000, **options)
    assert [found.component[v] for v in range(800)] == list(range(800)) and found.count["steps"] > 1000
    assert found.reexploration < 0.5  # workers begin at different roots
    assert found.count["steps"] < 10 * 800 * (3 if options.get("atomicity") else 1)  # and ask for no dead root again


def test_marks_before_parent_is_caught():
    """With the wrong order of steps some schedule loses a worker's mark and a component falls apart."""
    rng, caught = random.Random(4), False
    for seed in range(4000):
        edges = [(rng.randrange(6), rng.randrange(6)) for _ in range(12)]
        g = graph(edges, 6)
        try:
            met = shared_sim(g.post, range(6), 4, seed, limit=50_000, atomicity="step", early_marks=True).component
            caught = [met[v] for v in range(6)] != canonical(low_link(g))
        except (AssertionError, RuntimeError, IndexError):
            caught = True
        if caught:
            break
    assert caught


def test_deep_graphs_do_not_overflow():
    n = 200_000
    g = Adjacency(np.arange(n - 1), np.arange(1, n))
    assert len(set(low_link(g))) == n
    assert len(set(set_based(g).labels)) == n


def test_search_on_demand_stops_early():
    asked = []

    def post(v):
        asked.append(v)
        return [(v * 2) % 1001, (v * 3 + 1) % 1001]

    found = low_link_search(post, [1], until=lambda members: len(members) > 1)
    assert len(found[-1]) > 1 and len(asked) <= 1001


def test_counters():
    g = graph([(i, (i + 1) % 30) for i in range(30)] + [(i, (i * 7) % 30) for i in range(30)], 30)
    one = shared_sim(g.post, range(30), 1, 1)
    assert 0 <= one.reexploration <= 1 and one.count["unite"] == 29  # a member under way may be picked again from above
    many = shared_sim(g.post, range(30), 16, 1)
    assert many.reexploration >= 0 and many.bytes_per_vertex >= 40
    private = shared_sim(g.post, range(30), 16, 1, share="none")
    assert private.reexploration == pytest.approx(15)
    run = set_based(g, store="edges")
    assert run.unites == 29 and run.pending_edges >= 2
    dump = IterableUF(2)
    at_once(dump.claim(1, 5))
    assert dump.dump()[1]["workers"] == [5]


def test_blocks_settle_only_what_they_can_know():
    """Merges stay inside components, dead sets are whole components, whole blocks are decomposed."""
    for seed in range(150):
        rng = random.Random(seed)
        n = rng.randrange(3, 40)
        edges = np.array([(a, b) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(rng.randrange(2, 70))) if a != b])
        if not len(edges):
            continue
        graph = Adjacency(edges[:, 0], edges[:, 1])
        component = dict(zip(graph.keys.tolist(), low_link(graph)))
        sizes = {c: list(component.values()).count(c) for c in component.values()}
        at = edges.T.ravel()
        tail = np.arange(len(at)) < len(edges)
        here = (at >= rng.randrange(n // 2)) & (at <= rng.randrange(n // 2, n + 1))
        if not here.any():
            continue
        both = np.concatenate([edges, edges])[here]
        found = settle(both[:, 0], both[:, 1], at[here], tail[here])
        sets = {}
        for v, root in zip(found.node.tolist(), found.root.tolist()):
            assert component[v] == component[root]
            assert at[here].min() < v < at[here].max()
            sets.setdefault(root, {root}).add(v)
        for root, dead in zip(found.root.tolist(), found.dead.tolist()):
            assert not dead or len(sets[root]) == sizes[component[root]]
        found = settle(edges[:, 0], edges[:, 1])
        assert found.dead.all() and len(found.node) == graph.n
        named = dict(zip(found.node.tolist(), found.root.tolist()))
        assert len({(component[v], named[v]) for v in named}) == len(set(component.values())) == len(set(named.values()))


def test_long_chains_and_wide_levels_are_peeled():
    line = np.arange(5000)
    own = np.ones(5001, dtype=bool)
    assert peeled(line, line + 1, own).all()
    own[2500] = False
    assert peeled(line, line + 1, own).sum() == 2500
    star = np.zeros(500, dtype=np.int64)
    assert peeled(star, np.arange(1, 501), np.ones(501, dtype=bool)).all()


def test_pending_edges_are_those_of_unfinished_sets():
    for seed in range(30):
        rng = random.Random(seed)
        pairs = np.array([(rng.randrange(15), rng.randrange(15)) for _ in range(30)])
        graph = Adjacency(pairs[:, 0], pairs[:, 1])
        run = set_based(graph, store="edges")
        assert run.labels == set_based(graph).labels
        assert max(len(graph.post(v)) for v in range(graph.n)) <= run.pending_edges <= graph.m
    ring = Adjacency(np.arange(6), (np.arange(6) + 1) % 6)
    assert set_based(ring, store="edges").pending_edges == 6
    assert set_based(Adjacency(np.arange(6), np.arange(1, 7)), store="edges").pending_edges == 6


def test_makespan_is_the_longest_worker():
    edges = {v: [(v + 1) % 30, (v * 7) % 30] for v in range(30)}
    for workers in (1, 4):
        result = shared_sim(edges.__getitem__, range(30), workers)
        assert len(result.worker_steps) == workers and sum(result.worker_steps) == result.count["steps"]
        assert result.row()["makespan"] == max(result.worker_steps)


def test_packed_graph_and_dense_search_are_the_plain_ones():
    """Blocks may come in any order; a tail's edges may be in several of them."""
    import pyarrow as pa

    from graphscc.kernels.packed import PackedAdjacency, pack

    for seed in range(6):
        dice = random.Random(seed)
        edges = sorted({(dice.randrange(-90, 90) << 50, dice.randrange(-90, 90) << 50) for _ in range(400)} | {(5 << 50, i << 50) for i in range(700 * (seed % 2))})
        src, dst = (np.array(c, dtype=np.int64) for c in zip(*edges))
        plain = Adjacency(src, dst)
        cut = [pa.RecordBatch.from_arrays([pa.array(src[i : i + 300]), pa.array(dst[i : i + 300])], ["src", "dst"]) for i in range(0, len(src), 300)]
        blocks = [b.slice(i, 1) for b in pack(cut) for i in range(b.num_rows)]
        dice.shuffle(blocks)
        graph = PackedAdjacency(blocks)
        assert (graph.n, graph.m) == (plain.n, plain.m) and all(plain.post(v) == graph.post(v).tolist() for v in range(plain.n))
        for workers in (1, 8, 64, 70):
            a = shared_sim(plain.post, range(plain.n), workers, seed)
            b = shared_sim(graph.post, range(graph.n), workers, seed, dense=True)
            assert a.row() == b.row() and [a.component[v] for v in range(plain.n)] == b.component.tolist()
