"""Near and exact duplicates, tokenizing, packing: against brute force on small tables."""

import hashlib
import importlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from graphscc.llm import bpe, exact, jaccard, packing, simhash

SCHEMA = "doc_id long, text string, lang string, _digest string, score double"


def docs_of(spark, texts, ids=None):
    ids = list(range(len(texts))) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", "x", 1.0) for i, t in zip(ids, texts)], SCHEMA)


def prose(rng, n):
    return " ".join(rng.choice(["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta"]) + str(rng.randrange(60)) for _ in range(n))


def awkward(rng):
    base = [prose(rng, 80) for _ in range(12)]
    near = [b + " tail" for b in base[:4]] + [b.replace("alpha", "ALPHA") for b in base[4:7]]
    return base + near + [None, "", " \t\n", "one", "ONE", "one two three four", "É é", "x" * 30_000, " ".join(["long"] * 9000), base[0], base[0]]


def plain_fingerprint(text, width):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_components(ids, fps, budget):
    root = list(range(len(fps)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(fps)):
        for j in range(i):
            if bin(fps[i] ^ fps[j]).count("1") <= budget:
                root[find(i)] = find(j)
    least = {}
    for i, d in enumerate(ids):
        least[find(i)] = min(least.get(find(i), d), d)
    return [least[find(i)] for i in range(len(fps))]


def test_simhash_equals_brute_force(spark):
    texts = awkward(random.Random(1))
    got = {r["doc_id"]: r for r in simhash.near_groups(docs_of(spark, texts)).collect()}
    fps = [plain_fingerprint(t, 4) for t in texts]
    assert len(got) == len(texts)
    assert [got[i]["fingerprint"] for i in range(len(texts))] == [f"{f:016x}" for f in fps]
    assert [got[i]["component_id"] for i in range(len(texts))] == plain_components(range(len(texts)), fps, 4)


def test_simhash_keeps_all_columns_and_one_of_each(spark):
    texts = ["a b c d e f g", "a b c d e f g", None, "", "z y x w v u t"]
    kept = simhash.keep_near(docs_of(spark, texts))
    assert kept.columns == ["doc_id", "text", "lang", "_digest", "score"]
    assert sorted(r["doc_id"] for r in kept.collect()) == [0, 2, 4]
    assert simhash.near_groups(docs_of(spark, [])).count() == 0
    repeated = simhash.near_groups(docs_of(spark, ["p q", "p q"], [5, 5])).collect()
    assert [r["component_id"] for r in repeated] == [5, 5]


@pytest.mark.parametrize("keep", [simhash.keep_near, jaccard.keep_alike])
def test_repeated_key_loses_only_the_copy(spark, keep):
    texts = ["a b c d e f g", "A b c d e f g", "z y x w v u t"]
    kept = keep(docs_of(spark, texts, [1, 5, 5])).collect()
    assert sorted((r["doc_id"], r["text"]) for r in kept) == [(1, texts[0]), (5, texts[2])]


def plain_shingles(text, width=5):
    words = (text or "").lower().split()
    return {tuple(words[i : i + width]) for i in range(max(1, len(words) - width + 1))} if words else set()


@pytest.mark.parametrize("size", [0, 1, 90, 6000])
def test_sketches_never_overstate_the_difference(size):
    rng = np.random.default_rng(size)
    ours = np.unique(rng.integers(0, 2**64, size, dtype=np.uint64))
    for shared in (0, size // 2, size * 9 // 10, size):
        others = np.unique(np.concatenate((ours[:shared], rng.integers(0, 2**64, size - shared, dtype=np.uint64))))
        x, y = jaccard.sketch(ours), jaccard.sketch(others)
        least = int(np.bitwise_count((x ^ y).view(np.uint64)).sum())
        assert len(x) * 64 == jaccard.PARITIES and least <= len(np.setxor1d(ours, others))
        if size == 90 and shared == 45:
            assert 9 * least > len(ours) + len(others)  # seen to be too different without the sets


@pytest.mark.parametrize("few", [jaccard.FEW, 0])
def test_near_stage_equals_brute_force_in_each_band(spark, monkeypatch, few):
    pipeline = importlib.import_module("corpus_pipeline")
    monkeypatch.setattr(jaccard, "FEW", few)  # 0: rounds of stars until a round stalls
    rng = random.Random(7)
    texts = [None, "", "one", "ONE", "a b c", "c b a", "a b c d e f"]
    for n in range(60):
        base = [f"w{rng.randrange(5000)}" for _ in range(rng.randrange(40, 200))]
        texts.append(" ".join(base))
        for _ in range(20 if n == 0 else 1):
            edited = list(base)
            for i in rng.sample(range(len(base)), rng.randrange(1, 2 + len(base) // 40)):
                edited[i] = "X" + str(rng.randrange(5000))
            texts.append(" ".join(edited))
    sets = [plain_shingles(t) for t in texts]
    root = list(range(len(texts)))
    bands = {}
    for i in range(len(texts)):
        for j in range(i):
            whole = len(sets[i] | sets[j])
            alike = len(sets[i] & sets[j]) / whole if whole else 1.0
            if alike >= 0.8:
                bands.setdefault(min(int(alike * 20 + 1e-9), 19), []).append((i, j))
                a, b = root[i], root[j]
                root = [min(a, b) if r in (a, b) else r for r in root]
    assert {16, 17, 18} <= set(bands)
    got = {r["doc_id"]: r["component_id"] for r in jaccard.near_sets(docs_of(spark, texts)).collect()}
    for band, pairs in bands.items():
        assert all(got[i] == got[j] for i, j in pairs), band / 20
    assert [got[i] for i in range(len(texts))] == root
    if few:
        kept = pipeline.drop_near_copies(spark, docs_of(spark, texts), "")
        assert sorted(r["doc_id"] for r in kept.collect()) == sorted(set(root))


def test_near_stage_links_by_the_trie_join(spark, monkeypatch):
    """With no band at all, sets within the trie's bits are linked, if their whole sets are alike."""
    rng = random.Random(3)
    base = [f"w{rng.randrange(5000)}" for _ in range(400)]
    texts = [" ".join(base), " ".join(base[:-1] + ["x"]), " ".join(base[1:]), " ".join(f"v{i}" for i in range(300))]
    prints = [jaccard.majority(jaccard.shingles(t.encode(), 5)) & (2**64 - 1) for t in texts]
    assert all((prints[0] ^ p).bit_count() <= jaccard.BUDGET for p in prints[1:3])
    assert jaccard.majority(jaccard.shingles(b"", 5)) == 0
    met = []
    monkeypatch.setattr(jaccard, "linked", lambda fps, budget: met.append(budget) or simhash.linked(fps, budget))
    monkeypatch.setattr(jaccard, "band_keys", lambda found: [])
    got = {r["doc_id"]: r["component_id"] for r in jaccard.near_sets(docs_of(spark, texts)).collect()}
    assert got == {0: 0, 1: 0, 2: 0, 3: 3} and met == [jaccard.BUDGET]


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from([1, 3, 4, 6]))
def test_trie_join_equals_all_pairs(seed, budget):
    rng = random.Random(seed)
    centres = [rng.getrandbits(64) for _ in range(6)]
    fps = {c ^ sum(1 << b for b in rng.sample(range(64), rng.randrange(0, 9))) for c in centres for _ in range(12)}
    ordered = sorted(fps)
    labels = simhash.trie_links(np.array(ordered, dtype=np.uint64), np.array([0]), np.array([len(ordered)]), budget)
    assert labels.tolist() == plain_components(range(len(ordered)), ordered, budget)


@pytest.mark.parametrize("limit, spare", [(1_000, 1), (20, 1), (5, 2)])
def test_deals_lose_no_link(spark, limit, spare):
    """Small limits force hot buckets to be cut into parts."""
    rng = random.Random(7)
    centre = rng.getrandbits(64)
    fps = {centre ^ sum(1 << b for b in rng.sample(range(64), rng.randrange(0, 7))) for _ in range(120)} | {rng.getrandbits(64) for _ in range(60)}
    ordered = sorted(fps)
    table = spark.createDataFrame([(int(np.uint64(f).astype(np.int64)),) for f in ordered], "fp long")
    edges = simhash.linked(table, 4, limit, spare).collect()
    root = {f: f for f in ordered}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for e in edges:
        a, b = (int(np.int64(x).astype(np.uint64)) for x in (e["a"], e["b"]))
        root[find(a)] = find(b)
    want = plain_components(range(len(ordered)), ordered, 4)
    groups = {}
    for f, w in zip(ordered, want):
        groups.setdefault(find(f), set()).add(w)
    assert all(len(g) == 1 for g in groups.values()) and len(groups) == len(set(want))


def test_exact_groups(spark):
    texts = awkward(random.Random(2))
    rows = exact.exact_groups(docs_of(spark, texts)).collect()
    norm = [re.sub("[A-Z]", lambda m: m[0].lower(), t or "") for t in texts]
    assert len(rows) == len(texts)
    for r in rows:
        same = [i for i, t in enumerate(norm) if t == norm[r["doc_id"]]]
        assert r["keep_id"] == max(same) and r["group_size"] == len(same) and r["kept"] == (r["doc_id"] == max(same))
        assert r["text_sha256"] == hashlib.sha256(norm[r["doc_id"]].encode()).hexdigest()
    assert exact.exact_groups(docs_of(spark, [])).count() == 0


def test_exact_ties_nulls_and_hot_groups(spark):
    ids = [4, 4, 9, 9, None, None, 7] + list(range(100, 400))
    texts = ["s", "s", "s", "S", "s", "n", None] + ["hot"] * 300
    rows = exact.exact_groups(docs_of(spark, texts, ids)).collect()
    kept = [r for r in rows if r["kept"]]
    assert sorted((r["text_sha256"][:4], r["keep_id"]) for r in kept) == sorted(
        (hashlib.sha256(t.encode()).hexdigest()[:4], k) for t, k in (("s", 9), ("n", None), ("", 7), ("hot", 399))
    )
    assert {r["group_size"] for r in rows if r["keep_id"] == 399} == {300}
    whole = exact.keep_exact(docs_of(spark, texts, ids))
    assert whole.columns == ["doc_id", "text", "lang", "_digest", "score"]
    assert sorted((r["text"] or "").lower() for r in whole.collect()) == ["", "hot", "n", "s"]


def test_exact_carries_any_column(spark):
    names = "doc_id long, text string, key string, row long, digest string, digest_ string, winner long, copies long, _copies long, _n long, one long"
    rows = [(i % 7, "t%d" % (i % 5), "k", i, "d", "e", 1, 2, 3, 4, 5) for i in range(40)] + [(9, None, None, None, None, None, None, None, None, None, None)] * 3
    docs = spark.createDataFrame(rows, names)
    kept = exact.keep_exact(docs)
    assert kept.columns == docs.columns
    got = kept.collect()
    assert sorted((r["doc_id"], r["text"]) for r in got if r["text"]) == [(6, f"t{i}") for i in range(5)]
    assert [r["key"] for r in got if r["text"] is None] == [None]
    assert all(tuple(r) in rows for r in got)
    marks = exact.exact_groups(docs).collect()
    assert len(marks) == 43 and sum(r["kept"] for r in marks) == 6


@pytest.mark.parametrize("heavy", [1, 256])
def test_exact_does_not_depend_on_what_is_heavy(spark, monkeypatch, heavy):
    monkeypatch.setattr(exact.heavy_winners, "__defaults__", (heavy, 4096))
    texts = ["a"] * 30 + ["b"] * 20 + ["c", None]
    rows = exact.exact_groups(docs_of(spark, texts)).collect()
    assert sorted((r["doc_id"], r["group_size"]) for r in rows if r["kept"]) == [(29, 30), (49, 20), (50, 1), (51, 1)]


def test_hot_fingerprints_are_joined_by_broadcast(spark, monkeypatch):
    monkeypatch.setattr(simhash, "HOT", 3)
    texts = [None] * 40 + ["a b c d e f"] * 10 + awkward(random.Random(4))
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_groups(docs_of(spark, texts)).collect()}
    fps = [plain_fingerprint(t, 4) for t in texts]
    assert [got[i] for i in range(len(texts))] == plain_components(range(len(texts)), fps, 4)


def test_bpe_equals_the_library(spark):
    from tokenizers import Tokenizer

    path = bpe.tokenizer_path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    texts = awkward(random.Random(3)) + ["it's 12 <|endoftext|> Straße ΣΑΣ", "中文 и кириллица", "a" * 5000, "́x", "𝕏 ՘"]
    rows = {r["doc_id"]: r for r in bpe.encode_digests(docs_of(spark, texts), path).collect()}
    for i, text in enumerate(texts):
        want = library.encode(text or "", add_special_tokens=False).ids
        assert rows[i]["n_tokens"] == len(want)
        assert rows[i]["ids_sha256"] == hashlib.sha256(np.array(want, dtype="<u4").tobytes()).hexdigest()
        said = library.decode(want, skip_special_tokens=False)
        assert rows[i]["decoded_sha256"] == hashlib.sha256(said.encode()).hexdigest()
    ids = bpe.encoded(docs_of(spark, texts), path)
    back = {r["doc_id"]: r["text"] for r in bpe.decoded(ids, path).collect()}
    assert back[0] == library.decode(library.encode(texts[0], add_special_tokens=False).ids, skip_special_tokens=False)
    assert bpe.encode_digests(docs_of(spark, []), path).count() == 0


@settings(max_examples=60, deadline=None)
@given(st.text(max_size=40))
def test_bpe_on_any_text(text):
    from tokenizers import Tokenizer

    own = bpe.loaded(bpe.tokenizer_path("word_bpe_49k.json"))
    library = own.library
    assert isinstance(library, Tokenizer)
    assert own.encode(text) == library.encode(text, add_special_tokens=False).ids


@settings(max_examples=60, deadline=None)
@given(st.text(max_size=40))
def test_byte_bpe_on_any_text(text):
    own = packing.loaded(bpe.tokenizer_path("byte_bpe_50k.json"))
    want = own.library.encode(text, add_special_tokens=False).ids
    assert np.frombuffer(own.encode(text), dtype="<u4").tolist() == want


def test_byte_bpe_on_every_common_letter():
    own = packing.loaded(bpe.tokenizer_path("byte_bpe_50k.json"))
    for point in range(bpe.SURE):
        for text in (chr(point), f"a{chr(point)}b", f" {chr(point)}{chr(point)} 1"):
            assert np.frombuffer(own.encode(text), dtype="<u4").tolist() == own.library.encode(text, add_special_tokens=False).ids


def test_packing_is_whole_and_tight(spark):
    rng = random.Random(5)
    texts = [prose(rng, rng.randrange(1, 400)) for _ in range(150)] + [None, "", "x", " ".join(["word"] * 6000)]
    path = bpe.tokenizer_path("byte_bpe_50k.json")
    rows = packing.pack(docs_of(spark, texts), path).collect()
    library = packing.loaded(path).library
    by_doc, by_sequence = {}, {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
        by_sequence.setdefault(r["sequence_id"], []).append(r)
    assert set(by_doc) == set(range(len(texts)))
    for i, text in enumerate(texts):
        ids = np.array([*library.encode(text or "", add_special_tokens=False).ids, 1], dtype="<u4").tobytes()
        at = 0
        for r in sorted(by_doc[i], key=lambda r: r["start"]):
            assert r["start"] == at and r["doc_tokens"] == len(ids) // 4
            assert r["ids_crc32"] == zlib.crc32(ids[4 * at : 4 * (at + r["length"])])
            at += r["length"]
        assert at == len(ids) // 4
    for pieces in by_sequence.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 2048
    assert sorted(by_sequence) == list(range(len(by_sequence)))
    tokens = sum(r["length"] for r in rows)
    assert len(by_sequence) <= tokens / 2048 * 1.03 + 1
    assert packing.pack(docs_of(spark, []), path).count() == 0
    with pytest.raises(ValueError):
        packing.pack(docs_of(spark, texts), path, window=0)


@pytest.mark.parametrize("text", [" " * 1_200_000, "\n" * 1_200_000, "a" * 1_200_000, " \t" * 5000 + "x"])
def test_byte_bpe_on_long_runs(text):
    own = packing.loaded(bpe.tokenizer_path("byte_bpe_50k.json"))
    want = own.library.encode(text, add_special_tokens=False).ids
    assert np.frombuffer(own.encode(text), dtype="<u4").tolist() == want


def test_packing_of_repeated_rows_and_null_keys(spark):
    texts, ids = ["one two three", "one two three", "one two three", None, "\n" * 1_100_000], [4, 4, None, 6, 7]
    rows = packing.pack(docs_of(spark, texts, ids), bpe.tokenizer_path("byte_bpe_50k.json")).collect()
    assert sorted((str(r["doc_id"]), r["length"]) for r in rows if r["doc_id"] != 7) == [("4", 4), ("4", 4), ("6", 1), ("None", 4)]
    slots = sorted((r["sequence_id"], r["offset"], r["length"]) for r in rows)
    assert all(a[0] != b[0] or a[1] + a[2] == b[1] for a, b in zip(slots, slots[1:]))


def test_bpe_repeats_repeated_rows(spark):
    path = bpe.tokenizer_path("word_bpe_49k.json")
    rows = bpe.encode_digests(docs_of(spark, ["a b", "a b", "a b"], [3, 3, None]), path).collect()
    assert len(rows) == 3 and len({(r["n_tokens"], r["ids_sha256"]) for r in rows}) == 1


@settings(max_examples=25, deadline=None)
@given(st.lists(st.integers(0, 30), min_size=17, max_size=17))
def test_rounded_patterns_cover_demand(counts):
    demand = np.array([0] + counts[1:], dtype=np.int64)
    chosen = packing.rounded(demand, 16)
    total = sum((p * n for p, n in chosen), np.zeros(17, dtype=np.int64))
    assert (total == demand).all()
    assert all((p * np.arange(17)).sum() <= 16 for p, _ in chosen)


def test_knapsack_and_program_against_brute_force():
    worth, counts = packing.best_pattern(np.array([0, 1.0, 2.1, 3.5, 0]), 4)
    assert worth == pytest.approx(4.5) and counts.tolist() == [0, 1, 0, 1, 0]
    demand = np.array([0, 0, 0, 6, 0, 6, 0, 0, 0, 0, 0])
    assert sum(n for _, n in packing.rounded(demand, 10)) == 5  # 3+3+3 twice, 5+5 thrice
