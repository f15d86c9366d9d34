"""Sharding, archives, neighbours and the three classifiers."""

import glob
import hashlib
import importlib
import itertools
import random
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from graphscc.llm import ann, common, exact, langid, quality, sharding, toxicity, warc

DATA = "/root/testdata/sf0.01"
LARGER = "/root/testdata/sf0.1"
LINES = "doc_id long, text string, lang string, score double"


def test_jump_moves_only_into_the_new_shard():
    rng = random.Random(1)
    keys = np.array([rng.getrandbits(64) - 2**63 for _ in range(20_000)], dtype=np.int64)
    before = sharding.jump(keys, 24)
    after = sharding.jump(keys, 25)
    moved = before != after
    assert (after[moved] == 24).all() and abs(moved.mean() - 1 / 25) < 0.006
    assert np.bincount(before, minlength=24).min() > 700
    assert (sharding.jump(keys, 1) == 0).all()
    with pytest.raises(ValueError):
        sharding.jump(keys, 0)


def plain_jump(key, shards):
    """One key at a time, in whole numbers and exact fractions."""
    at, ahead = -1, 0
    while ahead < shards:
        at = ahead
        key = (key * 2862933555777941757 + 1) % 2**64
        ahead = int((at + 1) * (float(2**31) / float((key >> 33) + 1)))
    return at


@pytest.mark.parametrize("shards", [1, 2, 24, 25, 1000])
def test_jump_equals_one_key_at_a_time(shards):
    rng = random.Random(2)
    keys = [rng.getrandbits(64) for _ in range(3000)] + [0, 1, 2**63, 2**64 - 1]
    got = sharding.jump(np.array(keys, dtype=np.uint64).view(np.int64), shards)
    assert got.tolist() == [plain_jump(k, shards) for k in keys]


def test_shared_folder_must_be_named_on_a_cluster():
    from types import SimpleNamespace

    for master in ("local-cluster[3,2,1024]", "spark://host:7077", "yarn"):
        context = SimpleNamespace(getCheckpointDir=lambda: None, getConf=dict, master=master)
        with pytest.raises(RuntimeError):
            common.shared_dir(SimpleNamespace(sparkContext=context))


def test_shards_have_gapless_slots(spark):
    texts = ["a", None, "", "é", "a", "x" * 40_000] * 30
    ids = [*range(178), None, 5]
    docs = spark.createDataFrame([(i, t, "en", 0.0) for i, t in zip(ids, texts)], LINES)
    rows = sharding.assign_shards(docs).collect()
    assert len(rows) == len(texts)
    for shard in {r["shard"] for r in rows}:
        assert sorted(r["slot"] for r in rows if r["shard"] == shard) == list(range(sum(r["shard"] == shard for r in rows)))
    for r in rows:
        assert r["grown_shard"] in (r["shard"], 24)
    by_id = {r["doc_id"]: r for r in rows}
    assert by_id[3]["size"] == 10 and by_id[3]["text_crc32"] == zlib.crc32("é".encode())
    assert by_id[1]["size"] == 8 and by_id[1]["text_crc32"] == 0
    assert sharding.assign_shards(docs.limit(0)).count() == 0


def test_warc_round_trip(spark):
    long = "<p>" + "é" * 200
    pages = [(1, "u1", long), (0, "u\r\n0", long), (2, "u2", "short"), (3, None, "short"), (4, "u4", None), (5, "u5", "z" * 300_000), (None, "u6", long), (1, "u1", long)]
    table = spark.createDataFrame(pages, "page_id long, url string, html string")
    folder = f"{common.shared_dir(spark)}/warc-test"
    index = warc.write_archives(table, folder)
    rows = warc.read_archives(index, folder).collect()
    assert len(rows) == len(pages)
    for r in rows:
        html = next(h for p, _, h in pages if p == r["page_id"]) or ""
        assert r["payload_bytes"] == len(html.encode()) and r["payload_digest"] == hashlib.sha256(html.encode()).hexdigest()
        revisit = html == long and r["page_id"] != 0
        assert r["record_type"] == ("revisit" if revisit else "response") and r["refers_to"] == (0 if revisit else None)
        assert bytes(r["payload"]) == (b"" if revisit else html.encode())
    wide = spark.createDataFrame([(i % 5, "u", long, "x", i, "y") for i in range(300)], "page_id long, url string, html string, digest string, original long, payload string")
    hot = warc.read_archives(warc.write_archives(wide, folder), folder).groupBy("page_id", "record_type", "refers_to").count().collect()
    assert sorted((r["page_id"], r["record_type"], r["refers_to"], r["count"]) for r in hot) == [(0, "response", None, 60), *((i, "revisit", 0, 60) for i in range(1, 5))]
    some = warc.read_archives(index.where("page_id = 5"), folder).collect()
    assert [r["url"] for r in some] == ["u5"] and len(some[0]["payload"]) == 300_000
    assert warc.read_archives(warc.write_archives(table.limit(0), folder), folder).count() == 0


def test_byte_ranges_are_coalesced():
    assert warc.ranges([(0, 10), (20, 5), (10, 10)], gap=0, span=100) == [(0, 25, [(0, 10), (10, 10), (20, 5)])]
    assert [r[:2] for r in warc.ranges([(0, 10), (50, 10)], gap=5)] == [(0, 10), (50, 60)]
    assert [r[:2] for r in warc.ranges([(0, 10), (10, 10)], gap=5, span=15)] == [(0, 10), (10, 20)]


def brute(ids, vectors, queries, k):
    out = {}
    for q in queries:
        v = vectors[ids.index(q)]
        s = [(-float((v * w).sum() / np.sqrt((v * v).sum()) / np.sqrt((w * w).sum())), i) for i, w in zip(ids, vectors) if i != q]
        out[q] = [(i, -x) for x, i in sorted(s)[:k]]
    return out


def test_neighbours_recall(spark):
    rng = np.random.default_rng(2)
    centres = rng.normal(size=(20, 16))
    vectors = [(centres[i % 20] + 0.4 * rng.normal(size=16)).astype(np.float32).astype(float) for i in range(3000)]
    ids = list(range(3000))
    table = spark.createDataFrame([(i, v.tolist()) for i, v in zip(ids, vectors)], "vec_id long, embedding array<float>")
    got = {}
    for r in ann.nearest(table, table.where("vec_id % 50 = 0"), sample=1500).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = (r["vec_id"], r["score"])
    want = brute(ids, vectors, range(0, 3000, 50), 5)
    hits = 0
    for q, best in want.items():
        found = [got[q][i + 1] for i in range(5)]
        assert found == sorted(found, key=lambda x: (-x[1], x[0]))
        hits += len({i for i, _ in found} & {i for i, _ in best})
        for i, score in found:
            v, w = vectors[q], vectors[i]
            assert score == pytest.approx(float((v * w).sum() / np.sqrt((v * v).sum()) / np.sqrt((w * w).sum())), abs=1e-12)
    assert hits / (5 * len(want)) >= 0.9


def test_neighbours_of_awkward_vectors(spark):
    rows = [(i, [1.0, 0.0]) for i in range(0, 200, 10)] + [(1, [0.0, 1.0]), (2, None), (3, [0.0, 0.0]), (4, [float("nan"), 1.0]), (6, [float("inf"), 1.0]), (None, [1.0, 1.0]), (7, []), (8, [2.0, 0.0])]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = ann.nearest(table, table.where("vec_id % 50 = 0"), block=4).collect()
    by_query = {q: [r["vec_id"] for r in sorted(got, key=lambda r: r["rank"]) if r["query_id"] == q] for q in (0, 50, 100, 150)}
    assert by_query[0] == [8, 10, 20, 30, 40] and by_query[50] == [0, 8, 10, 20, 30]
    assert {r["query_id"] for r in got} == {0, 50, 100, 150}
    few = table.where("vec_id in (0, 1)")
    assert [(r["query_id"], r["vec_id"]) for r in ann.nearest(few, few.where("vec_id = 0")).collect()] == [(0, 1)]
    assert ann.nearest(table.limit(0), table.limit(0)).count() == 0


@pytest.fixture(scope="module")
def labelled():
    return duckdb.connect().sql(
        f"select d.doc_id, text, lang, quality, toxic from '{LARGER}/documents.parquet' d left join '{LARGER}/labels.parquet' l on d.doc_id = l.doc_id"
    ).fetchall()


def out_of_sight(doc_id):
    return zlib.crc32(str(doc_id).encode()) % 5 == 0


def area(marks, scores):
    pos, neg = scores[marks == 1], scores[marks == 0]
    return float(((pos[:, None] > neg).mean() + 0.5 * (pos[:, None] == neg).mean()))


def test_quality_on_held_out_rows(spark, labelled):
    rows = {r["doc_id"]: r for r in quality.op3_quality(spark, LARGER).collect()}
    assert len(rows) == len(labelled)
    test = [(q, rows[i]["score"]) for i, _, _, q, _ in labelled if q is not None and out_of_sight(i)]
    marks, scores = np.array([m for m, _ in test]), np.array([s for _, s in test])
    assert area(marks, scores) > 0.99 and ((scores >= quality.CUT) == marks).mean() > 0.98
    assert all(r["held_out"] == out_of_sight(i) and 0 <= r["score"] <= 1 for i, r in rows.items())


def test_negative_risk_is_held_up():
    rng = np.random.default_rng(1)
    pos, neg = rng.normal(1, 0.5, (400, quality.WIDTH)), rng.normal(-1, 0.5, (300, quality.WIDTH))
    model = quality.train(pos, np.vstack([pos + rng.normal(0, 0.1, pos.shape), neg]))
    assert abs(model.prior - 4 / 7) < 0.12
    assert model.score(neg).mean() < 0.2 and model.score(pos).mean() > 0.8
    assert quality.train(pos[:0], neg).score(neg)[0] == 0.5


def test_risk_gradient_against_differences():
    rng = np.random.default_rng(2)
    x_p, x_u = rng.normal(0.5, 1, (40, 6)), rng.normal(0, 1, (60, 6))
    for prior, sign in ((0.2, 1), (0.95, -1)):
        theta = rng.normal(size=6) if sign > 0 else np.full(6, 0.4)
        s = quality.sigmoid(x_u @ theta)
        got = quality.pu_gradient(theta, x_p, prior, float(s.mean()), x_u.T @ (s * (1 - s)) / len(x_u))
        plus, minus = quality.pu_risk(theta, x_p, x_u, prior)
        assert (minus >= 0) == (sign > 0)
        value = (lambda t: sum(quality.pu_risk(t, x_p, x_u, prior))) if sign > 0 else (lambda t: -quality.pu_risk(t, x_p, x_u, prior)[1])
        want = [(value(theta + e) - value(theta - e)) / 2e-5 for e in 1e-5 * np.eye(6)]
        assert np.allclose(got, want, atol=1e-6)


def test_quality_does_not_depend_on_how_rows_are_dealt(spark):
    docs, labels = common.table(spark, DATA, "documents"), common.table(spark, DATA, "labels")
    seen = []
    for parts in (1, 3, 8):
        forms = common.pinned(quality.described(docs.repartition(parts)), "forms")
        model = quality.fit(forms, labels)
        seen.append((model.prior, {r["doc_id"]: r["score"] for r in quality.scores_of(forms, model).collect()}))
    assert seen[0] == seen[1] == seen[2]
    odd = "%$#@ " * 400 + "\n" * 900
    z = np.abs(model.standard(quality.features(odd.encode())))
    assert z.max() <= quality.CLIP and 0 < model.score(quality.features(odd.encode())) < 1


def test_all_unlabelled_rows_enter_the_sums(spark):
    docs = spark.createDataFrame([(i, "word " * (i % 7)) for i in range(500)] + [(3, "other"), (None, "x")], "doc_id long, text string")
    forms = common.pinned(quality.described(docs), "forms")
    held = [quality.features(t.encode()) for t in ["word " * (i % 7) for i in range(500)] + ["other", "x"]]
    n, *rest = quality.summed(forms)(lambda x: quality.whole(np.hstack([np.ones((len(x), 1)), x]))) / quality.UNIT
    assert n == 502 and np.allclose(rest, np.sum(held, axis=0), atol=1e-3)


def test_toxicity_on_held_out_rows(spark, labelled):
    rows = {r["doc_id"]: r for r in toxicity.op10_toxicity(spark, LARGER).collect()}
    test = [(t, rows[i]["score"]) for i, _, _, _, t in labelled if t is not None and out_of_sight(i)]
    marks, scores = np.array([m for m, _ in test]), np.array([s for _, s in test])
    assert area(marks, scores) > 0.97 and ((scores >= 0.5) == marks).mean() > 0.97  # about one toxic row in twenty has no toxic word
    assert (scores[marks == 1] >= 0.5).mean() > 0.85


def test_ftrl_learns_neighbours_and_is_sparse():
    toxic, fine = ["you bad dog"] * 60, ["you good dog"] * 60 + ["bad weather, good dog"] * 60
    rows = [np.unique(toxicity.slots(toxicity.word_codes(t))) for t in toxic + fine]
    model = toxicity.ftrl(rows, np.array([1.0] * len(toxic) + [0.0] * len(fine)))
    dense = model.dense()
    assert toxicity.score("you bad dog", dense, model.bias) > 0.8
    assert toxicity.score("bad weather, good dog", dense, model.bias) < 0.2
    assert len(model.index) < 20
    assert 0 <= toxicity.score("", dense, model.bias) <= 1


def test_ftrl_against_plain_coordinates():
    """The same updates one coordinate at a time, with dictionaries."""
    rng = np.random.default_rng(6)
    rows = [np.unique(rng.integers(0, 40, 8)) for _ in range(80)]
    labels = np.array([float(3 in r or 5 in r) for r in rows])
    z, n, order = {}, {}, np.random.default_rng(3)

    def weight(i):
        past, free = z.get(i, 0.0), i == "bias"
        if not free and abs(past) <= toxicity.L1:
            return 0.0
        shrunk = past if free else past - np.sign(past) * toxicity.L1
        return -shrunk / ((toxicity.BETA + np.sqrt(n.get(i, 0.0))) / toxicity.ALPHA + (0.0 if free else toxicity.L2))

    for _ in range(5):
        for r in order.permutation(len(rows)):
            names = [*rows[r].tolist(), "bias"]
            held = {i: weight(i) for i in names}
            g = (1 / (1 + np.exp(-sum(held.values()))) - labels[r]) * (toxicity.TOXIC if labels[r] else 1)
            for i in names:
                step = (np.sqrt(n.get(i, 0.0) + g * g) - np.sqrt(n.get(i, 0.0))) / toxicity.ALPHA
                z[i], n[i] = z.get(i, 0.0) + g - step * held[i], n.get(i, 0.0) + g * g
    model = toxicity.ftrl(rows, labels, passes=5)
    want = {i: weight(i) for i in range(40) if weight(i)}
    assert model.index.tolist() == sorted(want) and len(want) > 1
    assert np.allclose(model.weight, [want[i] for i in sorted(want)]) and model.bias == pytest.approx(weight("bias"))


def test_classifiers_on_long_and_repeated_rows(spark):
    long = "you fool " + "the quiet river " * 200_000
    rows = [(1, "a fine house"), (1, "a fine house"), (1, "other words"), (None, "a fine house"), (2, long), (3, long + " fool")] + [(i, "a fine house" if i % 2 else "you fool") for i in range(10, 40)]
    docs = spark.createDataFrame([(i, t, "en" if (i or 0) % 3 else "de", 0.1) for i, t in rows], LINES).withColumn("form", F.lit("x")).withColumn("mark", F.lit(1))
    labels = spark.createDataFrame([(i, i % 2, 1 - i % 2) for i in range(10, 40)], "doc_id long, quality int, toxic int")
    forms = common.pinned(quality.described(docs), "forms")
    quality_model = quality.fit(forms, labels)
    for got in (quality.scored(docs, quality_model), toxicity.scored(docs, toxicity.fit(docs, labels)), langid.predicted(docs, langid.fit(docs))):
        found = got.collect()
        assert len(found) == len(rows)
        same = {r["score"] for r in found if r["doc_id"] in (None, 11)}
        assert len(same) == 1
    assert quality.keep_quality(docs, quality_model).columns == docs.columns


def test_language_on_held_out_rows(spark, labelled):
    rows = {r["doc_id"]: r for r in langid.op9_language_id(spark, LARGER).collect()}
    test = [(lang, rows[i]["lang_pred"]) for i, _, lang, _, _ in labelled if lang is not None and out_of_sight(i)]
    assert np.mean([a == b for a, b in test]) > 0.97


def test_forward_backward_against_enumeration():
    rng = np.random.default_rng(3)
    scores, moves, first = rng.normal(size=(150, 3)), rng.normal(size=(3, 3)), rng.normal(size=3)
    heads = np.array([0, 1, 70, 149])
    got = langid.posteriors(scores, heads, moves, first)
    for a, b in zip(heads, [*heads[1:], 150]):
        alpha = [first + scores[a]]
        for t in range(a + 1, b):
            alpha.append(np.logaddexp.reduce(alpha[-1][:, None] + moves, axis=0) + scores[t])
        beta = [np.zeros(3)]
        for t in range(b - 1, a, -1):
            beta.append(np.logaddexp.reduce(moves + scores[t] + beta[-1], axis=1))
        want = np.exp(np.array(alpha) + np.array(beta[::-1]))
        logs = np.array(alpha) + np.array(beta[::-1])
        want = np.exp(logs - np.logaddexp.reduce(logs, axis=1)[:, None])
        assert np.allclose(got[a:b], want, atol=1e-9)


def test_pair_marginals_against_enumeration():
    rng = np.random.default_rng(4)
    scores, moves, first = rng.normal(size=(130, 3)), 2 * rng.normal(size=(3, 3)), rng.normal(size=3)
    heads = np.array([0, 5, 62, 67])  # chains of 5 cross a stretch
    gamma, both = langid.posteriors(scores, heads, moves, first, pairs=True)
    assert np.allclose(gamma, langid.posteriors(scores, heads, moves, first))
    assert (both[heads] == 0).all()
    for a, b in ((0, 5), (62, 67)):
        want = np.zeros((b - a, 3, 3))
        for path in itertools.product(range(3), repeat=b - a):
            weight = np.exp(first[path[0]] + sum(scores[a + t, y] for t, y in enumerate(path)) + sum(moves[x, y] for x, y in zip(path, path[1:])))
            for t in range(1, b - a):
                want[t, path[t - 1], path[t]] += weight
        want[1:] /= want[1:].sum((1, 2), keepdims=True)
        assert np.allclose(both[a:b], want, atol=1e-9)
    inside = np.setdiff1d(np.arange(130), heads)
    assert np.allclose(both[inside].sum(1), gamma[inside]) and np.allclose(both[inside].sum(2), gamma[inside - 1])


def test_language_trains_on_whole_documents(spark, monkeypatch):
    read = []
    monkeypatch.setattr(langid, "train", lambda texts, langs: read.append((texts, langs)))
    texts = ["word " * 400 + f"tail{chr(97 + i)}" for i in range(20)]
    docs = spark.createDataFrame([(i, t, "en", 0.5) for i, t in enumerate(texts)], LINES)
    langid.fit(docs)
    langid.fit(docs, most=1000)
    seen = [i for i in range(20) if not out_of_sight(i)]
    assert all(len(w) == 401 for w in read[0][0])
    assert sorted(w[-1] for w in read[0][0]) == sorted(f"tail{chr(97 + i)}" for i in seen)
    assert [len(w) for w in read[1][0]] == [401] * 3


def test_code_switched_text_is_told_apart():
    english, german = "the house is near the old river and they were walking home", "das haus ist nahe dem alten fluss und sie waren zu fuss unterwegs"
    rng = random.Random(1)
    texts, langs = [], []
    for _ in range(150):
        for lang, line in (("en", english), ("de", german)):
            texts.append([rng.choice(line.split()) for _ in range(30)])
            langs.append(lang)
    crf = langid.train(texts, langs)
    words = langid.words_of(english + " " + german)
    found = langid.posteriors(crf.looked_up(words), np.array([0]), crf.moves, crf.first).argmax(1)
    truth = [crf.labels.index("en")] * len(english.split()) + [crf.labels.index("de")] * len(german.split())
    assert (found == truth).mean() > 0.9


def test_classifiers_on_awkward_rows(spark):
    lines = ["the house and the river"] * 20 + ["das haus und der fluss"] * 20 + [None, "", "1234 !!", "日本", "x" * 100_000]
    docs = spark.createDataFrame([(i, t, "en" if i < 20 else "de" if i < 40 else None, 0.5) for i, t in enumerate(lines)], LINES)
    labels = spark.createDataFrame([(i, int(i < 20), int(i >= 20)) for i in range(40)], "doc_id long, quality int, toxic int")
    lang = {r["doc_id"]: r for r in langid.predicted(docs, langid.fit(docs)).collect()}
    assert [lang[i]["lang_pred"] for i in (40, 41, 42)] == ["und"] * 3 and lang[0]["lang_pred"] == "en" and lang[25]["lang_pred"] == "de"
    assert langid.keep_language(docs, langid.fit(docs)).columns == docs.columns
    empty = docs.limit(0)
    assert langid.predicted(docs, langid.fit(empty)).where("lang_pred = 'und'").count() == len(lines)
    for module, read in ((quality, quality.described), (toxicity, lambda df: df)):
        for source in (docs, empty):
            rows = module.scored(docs, module.fit(read(source), labels)).collect()
            assert len(rows) == len(lines) and all(0 <= r["score"] <= 1 for r in rows)
        assert module.scored(empty, module.fit(read(docs), labels)).count() == 0
    assert quality.keep_quality(docs, quality.fit(quality.described(docs), labels)).columns == docs.columns


def test_sample_is_bounded_and_repeatable(spark):
    rows = spark.range(5000).toDF("doc_id")
    a = common.bounded_sample(rows, "doc_id", 300)
    assert a.count() == 300 and a.exceptAll(common.bounded_sample(rows, "doc_id", 300)).count() == 0
    assert common.bounded_sample(rows.limit(0), "doc_id", 10).count() == 0


def test_rank_is_gapless(spark):
    rows = spark.range(1000).select((F.col("id") % 7).alias("a"), F.col("id").alias("b"))
    ranked = common.globally_ranked(rows, ["a", "b"], "r").collect()
    assert [(r["a"], r["b"]) for r in sorted(ranked, key=lambda r: r["r"])] == sorted((i % 7, i) for i in range(1000))
    assert sorted(r["r"] for r in ranked) == list(range(1000))


@pytest.mark.parametrize("name, sql", [("op5_exact_dedup", exact.SQL), ("op6_warc", warc.SQL)])
def test_queries_equal_their_sql(spark, name, sql):
    queries = importlib.import_module("graphscc.llm.queries")
    duck = duckdb.connect()
    for path in glob.glob(f"{DATA}/*.parquet"):
        duck.sql(f"create view {path.split('/')[-1][:-8]} as select * from '{path}'")
    got = queries.QUERIES[name](spark, DATA)
    relation = duck.sql(sql)
    assert sorted(got.columns) == sorted(relation.columns)
    order = [relation.columns.index(c) for c in got.columns]
    assert sorted(str(tuple(r)) for r in got.collect()) == sorted(str(tuple(r[i] for i in order)) for r in relation.fetchall())


def test_pipeline_equals_its_stages(spark):
    """Each stage against a plain version of its decision on the stage's own input."""
    pipeline = importlib.import_module("corpus_pipeline")
    docs = common.table(spark, DATA, "documents")
    seen = {}
    for name, stage in pipeline.STAGES[:-1]:
        before = docs
        docs = common.pinned(stage(spark, docs, DATA), name)
        assert docs.columns == before.columns
        assert docs.exceptAll(before).count() == 0
        seen[name] = ({r["doc_id"]: r["text"] for r in before.collect()}, {r["doc_id"] for r in docs.collect()})
    labels = common.table(spark, DATA, "labels")
    first = common.table(spark, DATA, "documents")
    model = quality.fit(common.pinned(quality.described(first), "forms"), labels)
    texts, kept = seen["quality"]
    assert kept == {i for i, t in texts.items() if model.score(quality.features((t or "").encode())) >= quality.CUT}
    texts, kept = seen["language"]
    crf = langid.fit(first.where(F.col("doc_id").isin(list(texts))))
    told = dict(zip(texts, langid.document_scores(crf, list(texts.values()))))
    assert kept == {i for i, (lang, share) in told.items() if lang != langid.UNKNOWN and share >= 0.35}
    texts, kept = seen["exact_dedup"]
    last = {}
    for i in sorted(texts):
        last["".join(c.lower() if c.isascii() else c for c in texts[i] or "")] = i
    assert kept == set(last.values())
    texts, kept = seen["near_dedup"]
    ids = sorted(texts)
    sets = {}
    for i in ids:
        words = (texts[i] or "").encode().lower().split()
        sets[i] = {tuple(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()
    holders, root = {}, {i: i for i in ids}
    for i in ids:
        for s in sets[i]:
            holders.setdefault(s, []).append(i)
    pairs = {(a, b) for group in holders.values() for a, b in itertools.combinations(group, 2)}
    for a, b in pairs | set(itertools.combinations([i for i in ids if not sets[i]], 2)):
        if 9 * len(sets[a] & sets[b]) >= 4 * (len(sets[a]) + len(sets[b])):
            low, high = sorted((root[a], root[b]))
            root = {i: low if r == high else r for i, r in root.items()}
    assert kept == {i for i in ids if root[i] == i}
    packed = pipeline.run(spark, DATA)
    assert {r["doc_id"] for r in packed.select("doc_id").distinct().collect()} == kept
    assert pipeline.ORACLE_SQL is None


def test_workers_let_go_of_what_other_tasks_kept(spark):
    """A worker that goes on with other tasks holds no encoder of a packing task; before, it held one for good."""
    import gc

    import pyarrow as pa

    from graphscc.llm import bpe, packing

    docs = spark.createDataFrame([(i, f"text {i}", "en") for i in range(3)], "doc_id long, text string, lang string").coalesce(1)

    def encoders(batches):
        for _ in batches:
            pass
        yield pa.RecordBatch.from_arrays([pa.array([sum(type(o).__name__ == "ByteBpe" for o in gc.get_objects())])], ["n"])

    packing.token_checks(docs, bpe.tokenizer_path("byte_bpe_50k.json"), 1, "doc_id", "text", 2048).collect()
    for _ in range(10):  # idle workers take turns
        quality.described(docs).collect()
    assert [docs.select("doc_id").mapInArrow(encoders, "n long").first()["n"] for _ in range(10)] == [0] * 10


def test_a_task_ends_with_its_own_things_only():
    made = []
    make = lambda: made.append(1) or made
    assert common.kept("a", "x", make) is common.kept("a", "x", make) and made == [1]
    assert list(common.lean(lambda batches: (b * 2 for b in batches), "a")(iter([1, 2]))) == [2, 4]
    assert ("a", "x") in common._kept
    assert list(common.lean(iter)(iter([3]))) == [3] and ("a", "x") not in common._kept


def test_quality_judges_each_row_by_itself():
    """Scores in runs of 1,024 rows are those of all rows at once, to the last bit."""
    rng = np.random.default_rng(3)
    rows = rng.random((2500, quality.WIDTH)).astype(np.float32)
    model = quality.PuModel(rng.random(quality.WIDTH), 1 + rng.random(quality.WIDTH), rng.standard_normal(quality.WIDTH), 0.1, 0.5)
    parts = np.concatenate([model.score(rows[at : at + 1024]) for at in range(0, len(rows), 1024)])
    assert (parts == model.score(rows)).all()
