"""Toxicity scorer: FTRL-proximal logistic regression over hashed word n-grams and skip-grams."""

from __future__ import annotations

import pickle
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.llm.common import bounded_sample, held_out, table

LABELLED = 10_000  # labelled rows that training reads, at most
SPACE = 1 << 20  # hashed features
ALPHA, BETA, L1, L2 = 1.5, 1.0, 8.0, 1.0
TOXIC = 2.0  # weight of a row labelled 1; rows labelled 0 weigh one
PASSES = 8
STEMS = (3, 4, 5, 6)  # letters of the stems that a word is cut to
WORDS = re.compile(r"\w+")
CACHE = 300_000
PAIR, SKIP = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)

_known: dict[str, tuple[int, ...]] = {}


def checksum(word: str) -> int:
    return zlib.crc32(word.encode("utf-8", "replace"))


def word_codes(text: str | None) -> np.ndarray:
    """A row of hashes for each word, lower-cased, in order: of the word, then of its stems.

    A stem is the word cut at so many letters; a word that is shorter is its own stem.
    """
    words = WORDS.findall((text or "").lower())
    if len(_known) > CACHE:
        _known.clear()
    get, out = _known.get, []
    for word in words:
        code = get(word)
        if code is None:
            stems = (checksum(f"#{n}{word[:n]}") if len(word) >= n else -1 for n in STEMS)
            own = checksum(word)
            code = _known[word] = (own, *(own << 32 if s < 0 else s for s in stems))
        out.append(code)
    return np.array(out, dtype=np.uint64).reshape(-1, 1 + len(STEMS))


def slots(rows: np.ndarray) -> np.ndarray:
    """Feature numbers of words, stems, neighbours and pairs with one word between, repeats included."""
    shift = np.uint64(64 - 20)
    codes = rows[:, 0]
    mixed = codes * PAIR
    cut = rows[:, 1:].ravel()
    whole = cut >> np.uint64(32)  # a word in place of a stem that it is too short for
    parts = [mixed >> shift, np.where(whole > 0, whole * PAIR, cut * SKIP) >> shift]
    for gap, salt in ((1, PAIR), (2, SKIP)):
        if len(codes) > gap:
            parts.append(((mixed[:-gap] ^ (codes[gap:] * SKIP)) * salt) >> shift)
    return np.concatenate(parts).astype(np.int64)


@dataclass
class Sparse:
    """Compact weights: sorted feature numbers that are not zero, their weights and the bias."""

    index: np.ndarray
    weight: np.ndarray
    bias: float

    def dense(self) -> np.ndarray:
        out = np.zeros(SPACE)
        out[self.index] = self.weight
        return out


def ftrl(rows: list[np.ndarray], labels: np.ndarray, passes: int = PASSES) -> Sparse:
    """Per-coordinate FTRL-proximal over rows of different feature numbers.

    A weight is zero until the sum of its gradients passes L1, so only features with evidence
    survive. The bias is a coordinate without L1. Gradients of rows labelled 1 count TOXIC times.
    """
    z, n = np.zeros(SPACE), np.zeros(SPACE)
    bz = bn = 0.0

    def weights(i: np.ndarray) -> np.ndarray:
        zi = z[i]
        shrunk = np.sign(zi) * np.maximum(np.abs(zi) - L1, 0)
        return -shrunk / ((BETA + np.sqrt(n[i])) / ALPHA + L2)

    order = np.random.default_rng(3)
    for _ in range(passes):
        for r in order.permutation(len(rows)):
            i = rows[r]
            w = weights(i)
            b = -bz / ((BETA + np.sqrt(bn)) / ALPHA)
            g = 1 / (1 + np.exp(-np.clip(w.sum() + b, -35, 35))) - labels[r]
            g *= TOXIC if labels[r] else 1.0
            step = (np.sqrt(n[i] + g * g) - np.sqrt(n[i])) / ALPHA
            z[i] += g - step * w
            n[i] += g * g
            bz += g - (np.sqrt(bn + g * g) - np.sqrt(bn)) / ALPHA * b
            bn += g * g
    index = np.flatnonzero(np.abs(z) > L1)
    return Sparse(index, weights(index), float(-bz / ((BETA + np.sqrt(bn)) / ALPHA)))


def score(text: str | None, dense: np.ndarray, bias: float) -> float:
    """Probability of label 1: each different feature counts once, wherever it stands in the whole text."""
    found = slots(word_codes(text))
    found = np.unique(found[dense[found] != 0]) if len(found) else found
    return float(1 / (1 + np.exp(-np.clip(dense[found].sum() + bias, -35, 35))))


def fit(docs: DataFrame, labels: DataFrame, rows: int = LABELLED) -> Sparse:
    """Train on at most `rows` labelled rows, a uniform sample by hash, none of them held out.

    Features are made where the texts are; one task gathers the bounded sample, sorts it, so
    that a repeated task trains alike, and returns the compact weights only.
    """
    marked = labels.where(F.col("toxic").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", "toxic")
    chosen = bounded_sample(marked, "doc_id", rows)  # bounded, so it may be broadcast
    texts = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").groupBy("doc_id")
    texts = texts.agg(F.min_by(F.struct("toxic", "text"), F.xxhash64("toxic", "text")).alias("one"))
    texts = texts.select(F.xxhash64("doc_id").alias("mark"), "one.toxic", "one.text")

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [np.unique(slots(word_codes(t.as_py()))).astype(np.int32) for t in batch.column(2)]
            columns = [batch.column(0), batch.column(1).cast(pa.int32()), pa.array(found, pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays(columns, ["mark", "toxic", "row"])

    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[int, int, np.ndarray]] = []
        for batch in batches:
            values, cuts = batch.column(2).flatten().to_numpy(), batch.column(2).offsets.to_numpy()
            cuts = cuts - cuts[0]
            found = [values[i:j].copy() for i, j in zip(cuts, cuts[1:])]
            held += zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), found)
        held.sort(key=lambda r: (r[0], r[1], len(r[2])))
        if held:
            model = ftrl([r[2] for r in held], np.array([r[1] for r in held], dtype=float))
            index, weight = np.append(model.index, -1), np.append(model.weight, model.bias)
            yield pa.RecordBatch.from_arrays([pa.array(index), pa.array(weight)], ["index", "weight"])

    forms = texts.mapInArrow(describe, "mark long, toxic int, row array<int>")
    got = forms.repartition(1).mapInArrow(learn, "index long, weight double").toPandas()
    if not len(got):
        return Sparse(np.zeros(0, np.int64), np.zeros(0), 0.0)
    bias = got["index"] < 0
    return Sparse(got["index"][~bias].to_numpy(), got["weight"][~bias].to_numpy(), float(got["weight"][bias].iloc[0]))


def scored(docs: DataFrame, model: Sparse, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, score) of each whole text; null and empty texts get the bias's probability.

    Rows that repeat, and null keys, are scored each; other columns are not carried. An empty table
    gives an empty result.
    """
    kind = docs.schema[key].dataType.simpleString()
    held = docs.sparkSession.sparkContext.broadcast(pickle.dumps(model))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = pickle.loads(held.value)
        dense = fitted.dense()
        for batch in batches:
            scores = [score(t.as_py(), dense, fitted.bias) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], [key, "score"])

    return docs.select(F.col(key), F.col(text).alias("_text")).mapInArrow(run, f"`{key}` {kind}, score double")


def op10_toxicity(spark, sf_dir: str) -> DataFrame:
    """Scores of all documents; null and empty texts get the bias's probability, repeated rows repeat, no rows give none."""
    docs = table(spark, sf_dir, "documents")
    rows = scored(docs, fit(docs, table(spark, sf_dir, "labels")))
    return rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
