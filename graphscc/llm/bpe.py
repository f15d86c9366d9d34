"""BPE encoding and decoding: merges are picked by a segment tree over adjacent pair ranks."""

from __future__ import annotations

import hashlib
import json
import unicodedata
from array import array
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from graphscc.llm.common import table

NONE = 1 << 60  # rank of a pair that does not merge
SURE = 0x558  # below it, both libraries' Unicode tables agree on letters and digits (tested)
CACHE = 400_000  # words a worker remembers, twice


def byte_letters() -> list[str]:
    """The printable letter that byte-level vocabularies use for each byte.

    Printable Latin-1 bytes stand for themselves, all others take the next code points from 256.
    """
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    fresh = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(fresh)) for b in range(256)]


def merge_word(parts: list[int], ranks: dict[tuple[int, int], tuple[int, int]]) -> list[int]:
    """Ids of one word after all merges, each time the leftmost pair of the lowest rank.

    Leaf i of the segment tree holds (rank, i) of the pair that starts at part i as one number;
    the root is the minimum and so names the next merge. A merge joins its right part into the
    left one and updates the leaves of three pairs at most, each along one path to the root.
    """
    n = len(parts)
    if n < 2:
        return parts
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    tree = [NONE] * (2 * n)
    find = ranks.get
    for i in range(n - 1):
        hit = find((parts[i], parts[i + 1]))
        if hit:
            tree[n + i] = hit[0] * n + i
    for i in range(n - 1, 0, -1):
        x, y = tree[2 * i], tree[2 * i + 1]
        tree[i] = x if x < y else y

    while tree[1] < NONE:
        i = tree[1] % n
        j = after[i]
        parts[i] = find((parts[i], parts[j]))[1]
        parts[j] = -1
        k = after[i] = after[j]
        changed = [(i, NONE), (j, NONE)]
        if k < n:
            before[k] = i
            hit = find((parts[i], parts[k]))
            if hit:
                changed[0] = (i, hit[0] * n + i)
        h = before[i]
        if h >= 0:
            hit = find((parts[h], parts[i]))
            changed.append((h, hit[0] * n + h if hit else NONE))
        for leaf, value in changed:
            at = n + leaf
            if tree[at] == value:
                continue
            tree[at] = value
            at >>= 1
            while at:
                x, y = tree[2 * at], tree[2 * at + 1]
                least = x if x < y else y
                if tree[at] == least:
                    break
                tree[at] = least
                at >>= 1
    return [p for p in parts if p >= 0]


class WordBpe:
    """Encoder and decoder of a word-level BPE file: NFC, lower case, white space dropped.

    Special tokens that stand in a text become their own id, as the library does by default.
    """

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix = model["end_of_word_suffix"] or ""
        self.ranks = {}
        for rank, (a, b) in enumerate(model["merges"]):
            self.ranks[self.vocab[a], self.vocab[b]] = rank, self.vocab[a + b]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.tokens = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        self.letters = byte_letters()
        self.values = {letter: b for b, letter in enumerate(self.letters)}
        split = next(p for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.words = regex.compile(split["pattern"]["Regex"])
        self.rare = regex.compile(f"[{chr(SURE)}-{chr(0x10FFFF)}]")
        self.library = Tokenizer.from_file(path)
        self.cut = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.young: dict[str, tuple[bytes, str, int]] = {}
        self.old: dict[str, tuple[bytes, str, int]] = {}

    def word(self, word: str) -> tuple[bytes, str, int]:
        """Ids as little-endian 32-bit bytes, decoded tokens and number of ids of one word."""
        hit = self.old.get(word)
        if hit is None:
            letters = [self.letters[b] for b in word.encode("utf-8", "replace")]
            letters[-1] += self.suffix
            ids = merge_word([self.vocab[x] for x in letters], self.ranks)
            hit = array("I", ids).tobytes(), " ".join([self.tokens[i] for i in ids]), len(ids)
        if len(word) <= 64:  # long words are rare and would fill the memory
            if len(self.young) >= CACHE:
                self.old, self.young = self.young, {}
            self.young[word] = hit
        return hit

    def pieces(self, text: str) -> list[tuple[bytes, str, int]]:
        """Encoded words of a text, in order."""
        out: list[tuple[bytes, str, int]] = []
        for part in self.cut.split(text) if self.cut and "<|" in text else (text,):
            if part in self.special:
                i = self.special[part]
                out.append((array("I", [i]).tobytes(), part, 1))
                continue
            # words never hold white space, so only case and composition of the text matter
            if part.isascii():
                words = self.words.findall(part.lower())
            elif self.rare.search(part):
                plain = self.library.normalizer.normalize_str(part)
                cut = self.library.pre_tokenizer.pre_tokenize_str(plain)
                words = [bytes(map(self.values.__getitem__, w)).decode("utf-8") for w, _ in cut]
            else:
                words = self.words.findall(lower_each(unicodedata.normalize("NFC", part)))
            found = list(map(self.young.get, words))
            if None in found:
                for at, hit in enumerate(found):
                    if hit is None:
                        found[at] = self.word(words[at])
            out += found
        return out

    def encode(self, text: str | None) -> list[int]:
        joined = array("I")
        joined.frombytes(b"".join([ids for ids, _, _ in self.pieces(text or "")]))
        return joined.tolist()

    def decode(self, ids: list[int]) -> str:
        """Tokens joined by blanks, special ones included; unknown ids give nothing."""
        return " ".join(self.tokens[i] for i in ids if i in self.tokens)


def lower_each(text: str) -> str:
    """Lower case letter by letter: no rule depends on neighbours."""
    return "".join([c.lower() for c in text]) if "Σ" in text else text.lower()


@lru_cache(maxsize=4)
def loaded(path: str) -> WordBpe:
    """One encoder for each worker and file, with its cache of words."""
    return WordBpe(path)


def encode_digests(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_tokens, ids_sha256, decoded_sha256) of every whole text.

    A null text counts as empty and has no tokens; repeated rows give repeated results.
    """
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in batches:
            counts, ids_sha, text_sha = [], [], []
            for value in batch.column(1):
                found = bpe.pieces(value.as_py() or "")
                counts.append(sum([n for _, _, n in found]))
                ids_sha.append(hashlib.sha256(b"".join([b for b, _, _ in found])).hexdigest())
                text_sha.append(hashlib.sha256(" ".join([t for _, t, _ in found]).encode("utf-8")).hexdigest())
            columns = [batch.column(0), pa.array(counts, pa.int64()), pa.array(ids_sha, pa.string()), pa.array(text_sha, pa.string())]
            yield pa.RecordBatch.from_arrays(columns, [key, "n_tokens", "ids_sha256", "decoded_sha256"])

    schema = f"`{key}` {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string"
    return docs.select(F.col(key), F.col(text).alias("_text")).mapInArrow(run, schema)


def encoded(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, ids): token ids of every whole text; null texts have an empty array."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in batches:
            ids = pa.array([bpe.encode(t.as_py()) for t in batch.column(1)], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([batch.column(0), ids], [key, "ids"])

    return docs.select(F.col(key), F.col(text).alias("_text")).mapInArrow(run, f"`{key}` {kind}, ids array<int>")


def decoded(tokens: DataFrame, path: str, key: str = "doc_id", ids: str = "ids") -> DataFrame:
    """(key, text): token arrays back to text; a null array gives an empty text."""
    kind = tokens.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in batches:
            texts = pa.array([bpe.decode(t.as_py() or []) for t in batch.column(1)], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), texts], [key, "text"])

    return tokens.select(key, ids).mapInArrow(run, f"`{key}` {kind}, text string")


def tokenizer_path(name: str) -> str:
    from graphscc import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op2_bpe(spark, sf_dir: str) -> DataFrame:
    """Digests of every whole text; a null or empty one has no tokens, repeated rows repeat, no rows give none."""
    return encode_digests(table(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))
