"""Quality classifier by positive-unlabelled learning with the non-negative risk estimate.

A text is described by the form of its characters and words, not by its vocabulary: shares of
character-class trigrams, word-shape n-grams and measures of repetition. A linear scorer with
a sigmoid loss is trained on trusted positives and unlabelled web text. A bounded sample gives the
first weights; scaling, class prior and the risk that is then minimised come from all unlabelled
rows, as sums of whole numbers, which are the same however rows are dealt. The class prior: no
event can be more frequent among all texts than prior times its frequency among positives allows.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.llm.common import bounded_sample, held_out, lean, pinned, table

POSITIVES = 3000  # labelled rows that training reads, at most
START = 5000  # unlabelled rows that the first weights are fitted on, at most; all of them follow
PASSES = 4  # steps of descent on the risk over all unlabelled rows
UNIT = float(1 << 24)  # a sum's terms are rounded to this part of one
CLIP = 8.0  # standardised features are cut here, in training and in scoring
CUT = 0.3
CLASSES = 8
DENSE = 12
WIDTH = CLASSES**3 + DENSE


def class_table() -> np.ndarray:
    """Form class of each byte: end, upper, lower, digit, blank, line, common mark, other mark."""
    kinds = np.full(256, 2, dtype=np.int64)  # bytes of non-ASCII letters count as lower case
    for b in range(128):
        c = chr(b)
        if c.isupper():
            kinds[b] = 1
        elif c.isdigit():
            kinds[b] = 3
        elif c in "\n\r":
            kinds[b] = 5
        elif c.isspace():
            kinds[b] = 4
        elif c in ".,;:'\"()-?":
            kinds[b] = 6
        elif not c.islower():
            kinds[b] = 7
    return kinds


KINDS = class_table()


def features(text: bytes | None) -> np.ndarray:
    """WIDTH numbers about a whole text: trigram shares of form classes, then repetition measures."""
    raw = text or b""
    out = np.zeros(WIDTH, dtype=np.float32)
    if not raw:
        return out
    kinds = KINDS[np.frombuffer(raw, dtype=np.uint8)]
    coded = np.concatenate(([0], kinds, [0]))
    grams = (coded[:-2] * CLASSES + coded[1:-1]) * CLASSES + coded[2:]
    counts = np.bincount(grams, minlength=CLASSES**3)
    out[: CLASSES**3] = np.sqrt(counts / len(raw))
    words = raw.lower().split()
    n = max(1, len(words))
    lines = [line for line in raw.split(b"\n") if line]
    repeats = sum(a == b for a, b in zip(words, words[1:]))
    pairs = len(set(zip(words, words[1:])))
    forms = kinds[kinds != 4]
    share = np.bincount(forms, minlength=CLASSES) / max(1, len(forms))
    out[CLASSES**3 :] = [
        1.0, np.log1p(len(raw)) / 10, len(set(words)) / n, repeats / n, np.sqrt(repeats / n), pairs / n,
        min(1.0, len(raw) / n / 20), len(set(lines)) / max(1, len(lines)), share[1], share[7],
        np.sqrt(share[7]), np.sqrt(share[1]),
    ]
    return out


def features_of(texts: list[bytes | None]) -> np.ndarray:
    return np.stack([features(t) for t in texts]) if texts else np.zeros((0, WIDTH), dtype=np.float32)


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


@dataclass
class PuModel:
    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    bias: float
    prior: float

    def standard(self, rows: np.ndarray) -> np.ndarray:
        return np.clip((rows.astype(np.float64) - self.mean) / self.scale, -CLIP, CLIP)

    def score(self, rows: np.ndarray) -> np.ndarray:
        """Probabilities of rows; each is computed by itself, so it does not depend on its neighbours."""
        return sigmoid((self.standard(rows) * self.weights).sum(-1) + self.bias)


class Adam:
    """Descent with moments, from zero."""

    def __init__(self, size: int):
        self.theta, self.m, self.v, self.step = np.zeros(size), np.zeros(size), np.zeros(size), 0

    def move(self, g: np.ndarray, rate: float) -> None:
        self.step += 1
        self.m, self.v = 0.9 * self.m + 0.1 * g, 0.999 * self.v + 0.001 * g * g
        far = np.sqrt(self.v / (1 - 0.999**self.step)) + 1e-8
        self.theta = self.theta - rate * (self.m / (1 - 0.9**self.step)) / far


def whole(terms: np.ndarray) -> np.ndarray:
    """Column sums of terms rounded to whole units: exact, so their order does not matter."""
    return np.rint(terms * UNIT).astype(np.int64).sum(axis=0)


def with_one(rows: np.ndarray) -> np.ndarray:
    return np.hstack([rows, np.ones((len(rows), 1))])


Sums = Callable[[Callable[[np.ndarray], np.ndarray]], np.ndarray]


def scaling(sums: Sums) -> tuple[np.ndarray, np.ndarray]:
    """Mean and deviation of each feature over all unlabelled rows."""
    total = sums(lambda x: whole(np.hstack([np.ones((len(x), 1)), x, x.astype(np.float64) ** 2])))
    n = max(1.0, total[0] / UNIT)
    mean, square = total[1 : WIDTH + 1] / UNIT / n, total[WIDTH + 1 :] / UNIT / n
    spread = np.sqrt(np.maximum(square - mean**2, 0))
    return mean, np.where(spread > 1e-4, spread, 1.0)


def class_prior(pos: np.ndarray, unl: np.ndarray, above: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> float:
    """Share of positives among unlabelled rows.

    A scorer of positive against unlabelled is trained on one half of the positives; of the
    others, and of all unlabelled rows, the shares above a threshold are compared: that of
    unlabelled rows is at least prior times that of positives. The least such ratio, over
    thresholds with enough positives, bounds the prior from above. above(theta, cuts) gives the
    shares of all unlabelled rows.
    """
    p, u = pos[::2], unl
    x = with_one(np.vstack([p, u]))
    y = np.r_[np.ones(len(p)), np.zeros(len(u))]
    w = np.r_[np.full(len(p), 0.5 / len(p)), np.full(len(u), 0.5 / len(u))]
    found = Adam(x.shape[1])
    for _ in range(250):
        found.move(x.T @ (w * (sigmoid(x @ found.theta) - y)) + 1e-4 * found.theta, 0.03)
    rest = np.sort(with_one(pos[1::2]) @ found.theta)
    if not len(rest):
        return 0.5
    cuts = np.quantile(rest, 1 - np.linspace(0.3, 0.99, 70))
    above_p = 1 - np.searchsorted(rest, cuts) / len(rest)
    return float(np.clip((above(found.theta, cuts) / np.maximum(above_p, 1e-9)).min(), 0.02, 0.98))


def pu_risk(theta: np.ndarray, x_p: np.ndarray, x_u: np.ndarray, prior: float) -> tuple[float, float]:
    """(positive part, negative part) of the risk: prior * R+(pos) and R-(unl) - prior * R-(pos)."""
    s_p, s_u = sigmoid(x_p @ theta), sigmoid(x_u @ theta)
    return prior * float((1 - s_p).mean()), float(s_u.mean()) - prior * float(s_p.mean())


def pu_gradient(theta: np.ndarray, x_p: np.ndarray, prior: float, mean_u: float, slope_u: np.ndarray) -> np.ndarray:
    """Step direction of the non-negative risk, without decay.

    mean_u is the mean score of unlabelled rows, slope_u its gradient. The loss of a row with
    score s is 1 - s as a positive and s as a negative one. Where the negative part falls below
    zero, the step climbs on it instead, so that nothing is gained by driving it down.
    """
    s = sigmoid(x_p @ theta)
    slope_p = x_p.T @ (s * (1 - s)) / len(x_p)
    negative = slope_u - prior * slope_p
    return negative - prior * slope_p if mean_u - prior * float(s.mean()) >= 0 else -negative


def train(
    pos: np.ndarray, start: np.ndarray, sums: Sums | None = None, steps: int = 500, passes: int = PASSES, rate: float = 0.02, decay: float = 3e-3
) -> PuModel:
    """Minimise prior * R+(pos) + max(0, R-(unl) - prior * R-(pos)) with the sigmoid loss.

    Mini-batches of `start` give the first weights; `passes` further steps follow the risk over
    all unlabelled rows, which only sums(f) sees: the sum of f over blocks of them. Without any
    unlabelled row, or without positives, the score is one half throughout.
    """
    if not len(pos) or not len(start):
        return PuModel(np.zeros(WIDTH), np.ones(WIDTH), np.zeros(WIDTH), 0.0, 0.5)
    sums = sums or (lambda f: f(start))
    model = PuModel(*scaling(sums), np.zeros(WIDTH), 0.0, 0.5)
    x_p, x_u = with_one(model.standard(pos)), with_one(model.standard(start))

    def above(theta: np.ndarray, cuts: np.ndarray) -> np.ndarray:
        def count(rows: np.ndarray) -> np.ndarray:
            marks = (with_one(model.standard(rows)) * theta).sum(1)
            return np.r_[len(rows), (marks[:, None] >= cuts).sum(0)].astype(np.int64)

        total = sums(count)
        return total[1:] / max(1, total[0])

    model.prior = prior = class_prior(x_p[:, :-1], x_u[:, :-1], above)
    rng, found = np.random.default_rng(5), Adam(WIDTH + 1)
    for _ in range(steps):
        a, b = x_p[rng.integers(0, len(x_p), 512)], x_u[rng.integers(0, len(x_u), 1024)]
        s = sigmoid(b @ found.theta)
        g = pu_gradient(found.theta, a, prior, float(s.mean()), b.T @ (s * (1 - s)) / len(b))
        found.move(g + decay * np.r_[found.theta[:-1], 0], rate)
    for _ in range(passes):
        theta = found.theta

        def slopes(rows: np.ndarray, theta: np.ndarray = theta) -> np.ndarray:
            x = with_one(model.standard(rows))
            s = sigmoid((x * theta).sum(1))
            return whole(np.hstack([np.ones((len(x), 1)), s[:, None], (s * (1 - s))[:, None] * x]))

        total = sums(slopes) / UNIT
        g = pu_gradient(theta, x_p, prior, total[1] / total[0], total[2:] / total[0])
        found.move(g + decay * np.r_[theta[:-1], 0], rate / 4)
    model.weights, model.bias = found.theta[:-1], float(found.theta[-1])
    return model


def described(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, mark, form): features of each whole text as bytes; mark tells the rows of a key apart by text."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            forms = pa.array([features(t.as_py()).tobytes() for t in batch.column(2)], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), forms], [key, "mark", "form"])

    slim = docs.select(F.col(key), F.xxhash64(text).alias("mark"), F.col(text).cast("binary").alias("_text"))
    return slim.mapInArrow(lean(run), f"`{key}` {kind}, mark long, form binary")


def unpacked(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.float32).reshape(-1, WIDTH)


def summed(forms: DataFrame) -> Sums:
    """Sums of f over all rows of `forms`: each task adds up its blocks, the partial sums are added in the JVM."""

    def sums(f: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = None
            for batch in batches:
                for at in range(0, batch.num_rows, 1024):
                    part = f(unpacked(batch.column(0).slice(at, 1024)))
                    total = part if total is None else total + part
            if total is not None:
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total))), pa.array(total)], ["at", "part"])

        got = forms.select("form").mapInArrow(lean(run), "at long, part long").groupBy("at").agg(F.sum("part").alias("total")).toPandas()
        out = np.zeros(len(got))
        out[got["at"].to_numpy()] = got["total"].to_numpy()
        return out

    return sums


def fit(forms: DataFrame, labels: DataFrame, positives: int = POSITIVES, start: int = START, passes: int = PASSES) -> PuModel:
    """Train on at most `positives` rows labelled 1 and on all unlabelled rows of `forms`, see `described`.

    Positives, and the `start` rows for the first weights, are uniform samples by hash, sorted, so
    the model does not depend on how rows are dealt. Rows whose crc32 of doc_id is divisible by 5,
    and rows without doc_id, are never read. Labels of 0 are not used at all: their rows are
    unlabelled text like any other. Of rows that repeat a doc_id one may be a positive.
    """
    marked = labels.where((F.col("quality") == 1) & ~held_out(F.col("doc_id"))).select("doc_id")
    chosen = bounded_sample(marked, "doc_id", positives)  # bounded, so it may be broadcast
    seen = forms.where(~held_out(F.col("doc_id")))

    def gathered(rows: DataFrame) -> np.ndarray:
        one = rows.groupBy("doc_id").agg(F.min_by(F.struct("mark", "form"), F.struct("mark", "form")).alias("one"))
        got = one.select(F.xxhash64("doc_id").alias("order"), "one.mark", "one.form").toPandas()
        got = got.sort_values(["order", "mark"])["form"]
        return np.stack([np.frombuffer(f, dtype=np.float32) for f in got]) if len(got) else np.zeros((0, WIDTH), dtype=np.float32)

    pos = gathered(seen.join(F.broadcast(chosen), "doc_id"))
    first = gathered(bounded_sample(seen, "doc_id", start, salt=8))
    return train(pos, first, summed(seen), passes=passes)


def scored(docs: DataFrame, model: PuModel, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, score): the model's score of each whole text; null counts as empty.

    Rows that repeat, and null keys, are scored each; other columns are not carried. An empty table
    gives an empty result.
    """
    return scores_of(described(docs, key, text), model, key)


def scores_of(forms: DataFrame, model: PuModel, key: str = "doc_id") -> DataFrame:
    """(key, score) of described texts."""
    kind = forms.schema[key].dataType.simpleString()
    held = forms.sparkSession.sparkContext.broadcast(pickle.dumps(model))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = pickle.loads(held.value)
        for batch in batches:
            scores = fitted.score(unpacked(batch.column(1)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], [key, "score"])

    return forms.select(key, "form").mapInArrow(lean(run), f"`{key}` {kind}, score double")


def op3_quality(spark, sf_dir: str) -> DataFrame:
    """Scores of all documents; null and empty texts are scored as the model says, repeated rows repeat, no rows give none."""
    forms = pinned(described(table(spark, sf_dir, "documents")), "forms")
    rows = scores_of(forms, fit(forms, table(spark, sf_dir, "labels")))
    return rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))


def keep_quality(docs: DataFrame, model: PuModel, cut: float = CUT) -> DataFrame:
    """Rows of `docs`, all columns, that score at least `cut`; texts without words are rejected as the model says.

    Rows that repeat are judged each; any extra column is carried as it is, and no rows give none.
    """
    held = docs.sparkSession.sparkContext.broadcast(pickle.dumps(model))
    schema, at = docs.schema, docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = pickle.loads(held.value)
        for batch in batches:
            raw = [t.as_py() for t in batch.column(at).cast(pa.binary())]
            good = [fitted.score(features_of(raw[at : at + 1024])) >= cut for at in range(0, len(raw), 1024)]
            yield batch.filter(pa.array(np.concatenate([np.zeros(0, dtype=bool), *good]), pa.bool_()))

    return docs.mapInArrow(lean(run), schema)
