"""Language identification by a linear-chain conditional random field over words.

Every word gets a label; emissions are sums of hashed affix, character n-gram and lexicon
weights, transitions are learned, and forward-backward gives each word's label probabilities
in its context, so code-switched passages are told apart. A document's language is the one
with the largest share of its letters.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.llm.common import bounded_sample, held_out, lean, pinned, table

TRAINED = 3000  # documents that training reads, at most
LEARNT = 900_000  # words after which training takes no further document
SPACE = 1 << 16  # hashed n-grams
LEXICON = 1 << 14  # hashed words
ORDERS = (1, 2, 3, 4)
CHAIN = 64  # words in a training chain
STRETCH = 64  # words that forward-backward walks in one vectorised pass
CACHE = 200_000
UNKNOWN = "und"
WORDS = regex.compile(r"\p{L}[\p{L}\p{M}]*")


def words_of(text: str | None) -> list[str]:
    """Lower-cased runs of letters of the whole text."""
    return WORDS.findall((text or "").lower())


def word_features(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(feature numbers, first index of each word): n-grams, affixes as those at a word's edges, lexicon.

    Words are laid side by side between edge marks; grams that cross a mark are left out.
    """
    joined = "\x02" + "\x02".join(words) + "\x02"
    chars = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), dtype="<u4").astype(np.uint64)
    marks = chars == 2
    owner = np.cumsum(marks) - 1  # a gram belongs to the word after its first mark
    seen = np.cumsum(marks)
    found, whose = [], []
    code = np.zeros(len(chars), dtype=np.uint64)
    for n in range(1, max(ORDERS) + 1):
        last = len(chars) - n + 1
        if last <= 0:
            break
        code = code[:last] * np.uint64(0x100000001B3) + chars[n - 1 : n - 1 + last] + np.uint64(n)
        inner = seen[n - 1 : n - 1 + last] - seen[:last] + marks[:last]  # marks in the gram
        starts, ends = marks[:last], marks[n - 1 : n - 1 + last]
        whole = (inner == 0) | ((inner == 1) & (starts | ends) & (n > 1)) | ((inner == 2) & starts & ends & (n > 2))
        at = np.flatnonzero(whole)
        mixed = (code[at] ^ (code[at] >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        found.append((mixed >> np.uint64(48)).astype(np.int64))
        whose.append(owner[at])
    powers = np.uint64(31) ** np.arange(40, dtype=np.uint64)
    heads = np.flatnonzero(marks)[:-1] + 1
    place = np.arange(len(chars)) - np.concatenate(([0], heads))[np.minimum(owner + 1, len(heads))]
    weighted = np.where(marks, 0, (chars + np.uint64(7)) * powers[np.clip(place, 0, 39)])
    word_code = np.add.reduceat(weighted, heads) if len(heads) else np.zeros(0, np.uint64)
    mixed = word_code * np.uint64(0x94D049BB133111EB)
    found.append(SPACE + (mixed >> np.uint64(50)).astype(np.int64))
    whose.append(np.arange(len(words)))
    ids, by = np.concatenate(found), np.concatenate(whose)
    order = np.argsort(by, kind="stable")
    return ids[order], np.searchsorted(by[order], np.arange(len(words)))


@dataclass
class Crf:
    labels: list[str]
    weights: np.ndarray  # (SPACE + LEXICON, labels)
    moves: np.ndarray  # transition scores
    first: np.ndarray  # scores of the first label
    seen: dict[str, int] = field(default_factory=dict)
    rows: np.ndarray | None = None

    def emissions(self, words: list[str]) -> np.ndarray:
        """Emission scores of different words."""
        if not words:
            return np.zeros((0, len(self.labels)))
        out = []
        for at in range(0, len(words), 20_000):
            ids, heads = word_features(words[at : at + 20_000])
            out.append(np.add.reduceat(self.weights[ids], heads, axis=0))
        return np.concatenate(out)

    def looked_up(self, words: list[str]) -> np.ndarray:
        """Emission scores of all words in order; those of known words come from the cache."""
        if len(self.seen) > CACHE:
            self.seen, self.rows = {}, None
        fresh = list({w for w in words if w not in self.seen})
        if fresh:
            base = len(self.seen)
            new = self.emissions(fresh)
            self.rows = new if self.rows is None else np.concatenate([self.rows, new])
            self.seen.update((w, base + i) for i, w in enumerate(fresh))
        return self.rows[np.fromiter(map(self.seen.__getitem__, words), dtype=np.int64, count=len(words))]


def posteriors(
    scores: np.ndarray, heads: np.ndarray, moves: np.ndarray, first: np.ndarray, pairs: bool = False
) -> np.ndarray | tuple[np.ndarray, np.ndarray]:
    """Label probabilities of all words of many chains by scaled forward-backward.

    With `pairs` also those of each word's label together with that of the word before it, as
    (words, label before, label); they are zero where a chain begins.

    `heads` are the positions where chains begin. The whole sequence is cut into stretches:
    products of step matrices are formed for all stretches at once, a short scan joins the
    stretches, and a second vectorised pass fills in the words.
    """
    n, k = scores.shape
    wide = -(-n // STRETCH)
    emit = np.ones((wide * STRETCH, k))
    emit[:n] = np.exp(scores - scores.max(1, keepdims=True))
    begins = np.zeros(wide * STRETCH, dtype=bool)
    begins[heads] = True
    begins[n:] = True
    emit = emit.reshape(wide, STRETCH, k).transpose(1, 0, 2).copy()
    begins = begins.reshape(wide, STRETCH).T
    step, start = np.exp(moves - moves.max()), np.exp(first - first.max())

    def scaled(x: np.ndarray) -> np.ndarray:
        return x / np.maximum(x.sum(-1, keepdims=True), 1e-300)

    def forward(x: np.ndarray, t: int) -> np.ndarray:
        """x: (wide, ..., k) state before step t, as rows of a measure over labels."""
        went = x @ step
        fresh = x.sum(-1, keepdims=True) * start
        b = begins[t].reshape(-1, *[1] * (x.ndim - 1))
        return np.where(b, fresh, went) * emit[t].reshape(wide, *[1] * (x.ndim - 2), k)

    def backward(y: np.ndarray, t: int) -> np.ndarray:
        """y: (wide, ..., k) value after step t; gives the value before it."""
        seen = y * emit[t].reshape(wide, *[1] * (y.ndim - 2), k)
        went = seen @ step.T
        fresh = np.broadcast_to((seen @ start)[..., None], seen.shape)
        b = begins[t].reshape(-1, *[1] * (y.ndim - 1))
        return np.where(b, fresh, went)

    through = np.broadcast_to(np.eye(k), (wide, k, k)).copy()
    for t in range(STRETCH):
        through = forward(through, t)
        through /= np.maximum(through.sum((1, 2), keepdims=True), 1e-300)
    enter, leave = np.empty((wide, k)), np.empty((wide, k))
    state = np.full(k, 1 / k)
    for w in range(wide):
        enter[w] = state
        state = state @ through[w]
        state = state / max(state.sum(), 1e-300)
    value = np.full(k, 1 / k)
    for w in range(wide - 1, -1, -1):
        leave[w] = value
        value = through[w] @ value
        value = value / max(value.sum(), 1e-300)
    alphas, betas = np.empty((STRETCH, wide, k)), np.empty((STRETCH if pairs else 0, wide, k))
    for t in range(STRETCH):
        enter = scaled(forward(enter, t))
        alphas[t] = enter
    ahead = alphas.copy() if pairs else alphas
    for t in range(STRETCH - 1, -1, -1):
        if pairs:
            betas[t] = leave
        alphas[t] = scaled(alphas[t] * leave)
        leave = scaled(backward(leave, t))

    def flat(x: np.ndarray) -> np.ndarray:
        return x.transpose(1, 0, 2).reshape(-1, k)[:n]

    if not pairs:
        return flat(alphas)
    both = np.zeros((n, k, k))
    both[1:] = flat(ahead)[:-1, :, None] * step * flat(emit * betas)[1:, None, :]
    both[heads] = 0
    both /= np.maximum(both.sum((1, 2), keepdims=True), 1e-300)
    return flat(alphas), both


def train(texts: list[list[str]], langs: list[str], epochs: int = 4, rate: float = 0.3, seed: int = 9) -> Crf:
    """Fit by stochastic gradient on chains that switch between the languages of their parts.

    Only document languages are known, so each word of a document carries its language. Chains
    of CHAIN words are spliced from stretches of different documents, which makes transitions
    between languages learnable; gradients are observed minus expected counts.
    """
    labels = sorted(set(langs))
    k = len(labels)
    crf = Crf(labels, np.zeros((SPACE + LEXICON, k)), np.zeros((k, k)), np.zeros(k))
    if k < 2:
        return crf
    rng = np.random.default_rng(seed)
    pool: list[tuple[list[str], int]] = []
    for words, lang in zip(texts, langs):
        at = 0
        while at < len(words):
            size = int(rng.integers(6, 40))
            pool.append((words[at : at + size], labels.index(lang)))
            at += size
    squares = np.full(crf.weights.shape, 1e-3)
    for epoch in range(epochs):
        order = rng.permutation(len(pool))
        at = 0
        while at < len(order):
            words, truth, heads, size = [], [], [], 0
            while at < len(order) and size < 40 * CHAIN:
                part, lang = pool[order[at]]
                if not heads or size - heads[-1] >= CHAIN:
                    heads.append(size)
                words += part
                truth += [lang] * len(part)
                size += len(part)
                at += 1
            if not words:
                break
            different = sorted(set(words))
            place = {w: i for i, w in enumerate(different)}
            ids, firsts = word_features(different)
            index = np.fromiter(map(place.__getitem__, words), dtype=np.int64, count=len(words))
            emit = np.add.reduceat(crf.weights[ids], firsts, axis=0)[index]
            y, h = np.array(truth), np.array(heads)
            gamma, pair = posteriors(emit, h, crf.moves, crf.first, pairs=True)
            gap = -gamma
            gap[np.arange(len(y)), y] += 1
            per_word = np.zeros((len(different), k))
            np.add.at(per_word, index, gap)
            lengths = np.diff(np.append(firsts, len(ids)))
            g = np.zeros_like(crf.weights)
            np.add.at(g, ids, np.repeat(per_word, lengths, axis=0))
            g /= len(h)
            squares += g * g
            crf.weights += rate * g / np.sqrt(squares) - 1e-5 * crf.weights
            inside = np.setdiff1d(np.arange(1, len(y)), h)
            seen = np.zeros((k, k))
            np.add.at(seen, (y[inside - 1], y[inside]), 1)
            crf.moves += 0.5 * (seen - pair.sum(0)) / max(1, len(inside))
            starts = np.bincount(y[h], minlength=k) - gamma[h].sum(0)
            crf.first += 0.1 * starts / len(h)
    return crf


def fit(docs: DataFrame, rows: int = TRAINED, key: str = "doc_id", most: int = LEARNT) -> Crf:
    """Train on all words of at most `rows` documents with a language, none held out.

    Documents are taken in the order of a hash of their key until they have `most` words; the
    one that passes this number is still taken whole.
    """
    known = docs.where(F.col("lang").isNotNull() & ~held_out(F.col(key))).select(key, "text", "lang")
    chosen = bounded_sample(known, key, rows).select(F.xxhash64(F.lit(7), F.col(key)).alias("mark"), "text", "lang")

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            words = [words_of(t.as_py()) for t in batch.column(1)]
            columns = [batch.column(0), pa.array(map(len, words), pa.int64()), pa.array(map(" ".join, words), pa.string()), batch.column(2)]
            yield pa.RecordBatch.from_arrays(columns, ["mark", "n", "words", "lang"])

    told = pinned(chosen.mapInArrow(lean(split), "mark long, n long, words string, lang string"), "told")
    last, total = None, 0
    for row in told.select("mark", "n").orderBy("mark").collect():  # at most `rows`
        if total >= most:
            break
        last, total = row["mark"], total + row["n"]
    if last is None:
        return train([], [])
    got = told.where(F.col("mark") <= last).orderBy("mark").select("words", "lang").toPandas()
    return train([w.split() for w in got["words"]], list(got["lang"]))


def document_scores(crf: Crf, texts: list[str | None]) -> list[tuple[str, float]]:
    """(language, share of letters) of each text; `und` with 0 where there is nothing to judge."""
    per = [words_of(t) for t in texts]
    if not crf.labels:
        return [(UNKNOWN, 0.0)] * len(texts)
    every = [w for words in per for w in words]
    if not every:
        return [(UNKNOWN, 0.0)] * len(texts)
    sizes = np.array([len(words) for words in per])
    heads = (np.cumsum(sizes) - sizes)[sizes > 0]
    gamma = posteriors(crf.looked_up(every), heads, crf.moves, crf.first)
    letters = np.fromiter(map(len, every), dtype=float, count=len(every))
    totals = np.add.reduceat(gamma * letters[:, None], heads, axis=0)
    totals /= totals.sum(1, keepdims=True)
    best = iter(zip(totals.argmax(1), totals.max(1)))
    return [(crf.labels[(b := next(best))[0]], min(1.0, float(b[1]))) if n else (UNKNOWN, 0.0) for n in sizes]


def portions(texts: list[str | None], most: int = 2_000_000) -> Iterator[list[str | None]]:
    """Runs of texts of about `most` characters, so that memory does not follow the batch."""
    part, size = [], 0
    for text in texts:
        part.append(text)
        size += len(text or "")
        if size >= most:
            yield part
            part, size = [], 0
    if part:
        yield part


def predicted(docs: DataFrame, model: Crf, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, lang_pred, score) of each whole text.

    Null texts and texts without letters are `und` with score 0. Score is the share of the
    text's letters that the chosen language has, weighted by each word's probability. Rows that
    repeat are judged each, other columns are not carried, and no rows give none.
    """
    kind = docs.schema[key].dataType.simpleString()
    held = docs.sparkSession.sparkContext.broadcast(pickle.dumps(model))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        crf = pickle.loads(held.value)
        for batch in batches:
            found = [x for part in portions(batch.column(1).to_pylist()) for x in document_scores(crf, part)]
            columns = [batch.column(0), pa.array([a for a, _ in found], pa.string()), pa.array([b for _, b in found], pa.float64())]
            yield pa.RecordBatch.from_arrays(columns, [key, "lang_pred", "score"])

    schema = f"`{key}` {kind}, lang_pred string, score double"
    return docs.select(F.col(key), F.col(text).alias("_text")).mapInArrow(lean(run), schema)


def keep_language(docs: DataFrame, model: Crf, least: float = 0.35) -> DataFrame:
    """Rows of `docs`, all columns, whose language is known with at least `least` of the letters.

    Null texts and texts without letters go; rows that repeat are judged each; any extra column is
    carried as it is, and no rows give none.
    """
    held = docs.sparkSession.sparkContext.broadcast(pickle.dumps(model))
    schema, at = docs.schema, docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        crf = pickle.loads(held.value)
        for batch in batches:
            found = [x for part in portions(batch.column(at).to_pylist()) for x in document_scores(crf, part)]
            yield batch.filter(pa.array([lang != UNKNOWN and s >= least for lang, s in found], pa.bool_()))

    return docs.mapInArrow(lean(run), schema)


def op9_language_id(spark, sf_dir: str) -> DataFrame:
    """Language of every document; null texts and those without letters are `und`, repeated rows repeat, no rows give none."""
    docs = table(spark, sf_dir, "documents")
    rows = predicted(docs, fit(docs))
    return rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
