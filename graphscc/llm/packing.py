"""Packing by cutting-stock column generation.

Documents become pieces of at most a window of tokens. The histogram of piece lengths, in
classes of GRAIN tokens, is bounded whatever the corpus. A linear program over packing patterns
is solved on the driver: a revised simplex holds the patterns in use, and a knapsack over the
shadow prices finds the next pattern. Rounded patterns are then dealt to pieces by arithmetic
on each piece's rank in its length class.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from graphscc.llm.bpe import SURE, byte_letters, tokenizer_path
from graphscc.llm.common import globally_ranked, kept, lean, pinned, table

LENGTH = 2048
GRAIN = 8  # tokens in one length class
WINDOW = 2048  # longest piece: documents are cut at its multiples, whatever the corpus
BLANKS = 4096  # white space in a row that goes to the library
CLOSE = 5e-4  # gap to the volume bound at which the program stops
STEPS = 6000
# Fixed value: how byte-level files with this pre-tokenizer cut a text.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


class ByteBpe:
    """Ids of a byte-level tokenizers file.

    The file's vocabulary is handed to the faster tiktoken encoder, whose ids are the same: the
    file's merges are in the order of its ids. Texts with letters on which Unicode tables may
    differ, or with a special token, which becomes its own id, go to the library itself. So do
    texts with a long run of white space, on which the fast encoder's pattern runs out of stack.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        import tiktoken
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        values = {letter: b for b, letter in enumerate(byte_letters())}
        plain = self.library.get_vocab(with_added_tokens=False)
        ranks = {bytes(map(values.__getitem__, token)): i for token, i in plain.items()}
        self.fast = tiktoken.Encoding("file", pat_str=PIECES, mergeable_ranks=ranks, special_tokens={})
        self.rare = regex.compile(f"[{chr(SURE)}-{chr(0x10FFFF)}]|<\\|")
        self.blank = regex.compile(rf"\s{{{BLANKS}}}")

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        if self.rare.search(text) or (len(text) > BLANKS and self.blank.search(text)):
            ids = self.library.encode(text, add_special_tokens=False).ids
        else:
            ids = self.fast.encode_ordinary(text)
        return np.array(ids, dtype="<u4").tobytes()


def loaded(path: str) -> ByteBpe:
    return kept("packing", path, lambda: ByteBpe(path))


def token_checks(docs: DataFrame, path: str, end: int, key: str, text: str, window: int) -> DataFrame:
    """(key, doc_tokens, checks): length and checksums of all pieces of each document."""
    kind = docs.schema[key].dataType.simpleString()
    last = np.array([end], dtype="<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for batch in batches:
            counts, checks = [], []
            for value in batch.column(1):
                ids = bpe.encode(value.as_py() or "") + last
                counts.append(len(ids) // 4)
                view = memoryview(ids)
                checks.append([zlib.crc32(view[at : at + 4 * window]) for at in range(0, len(ids), 4 * window)])
            columns = [batch.column(0), pa.array(counts, pa.int64()), pa.array(checks, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, [key, "doc_tokens", "checks"])

    slim = docs.select(F.col(key), F.col(text).alias("_text"))
    return slim.mapInArrow(lean(run, "packing"), f"`{key}` {kind}, doc_tokens long, checks array<long>")


def pieces_of(tokens: DataFrame, window: int, key: str) -> DataFrame:
    """(key, start, length, ids_crc32, doc_tokens, kind): pieces of at most `window` ids."""
    cut = tokens.select(key, "doc_tokens", F.posexplode("checks").alias("_n", "ids_crc32"))
    start = F.col("_n").cast("long") * window
    size = F.least(F.lit(window).cast("long"), F.col("doc_tokens") - start)
    cut = cut.select(key, start.alias("start"), size.alias("length"), "ids_crc32", "doc_tokens")
    return cut.withColumn("kind", F.ceil(F.col("length") / GRAIN).cast("int"))


def best_pattern(prices: np.ndarray, room: int) -> tuple[float, np.ndarray]:
    """Unbounded knapsack: the multiset of classes 1..room that fits `room` at the highest price."""
    value = np.zeros(room + 1)
    pick = np.zeros(room + 1, dtype=np.int64)
    for size in range(1, room + 1):
        options = value[size - 1 :: -1][:size] + prices[1 : size + 1]
        at = int(options.argmax())
        value[size] = value[size - 1]
        if options[at] > value[size]:
            value[size], pick[size] = options[at], at + 1
    counts = np.zeros(room + 1, dtype=np.int64)
    left = room
    while left > 0:
        if pick[left]:
            counts[pick[left]] += 1
            left -= pick[left]
        else:
            left -= 1
    return float(value[room]), counts


def solve(demand: np.ndarray, room: int) -> tuple[np.ndarray, np.ndarray]:
    """(patterns, uses): a near-optimal fractional solution of the cutting-stock program.

    demand[c] is the number of pieces of class c (index 0 unused). Starts from one pattern for
    each class that occurs; every step prices one new pattern and exchanges it for the one
    that runs out first. Ends when no pattern pays or the volume bound is reached.
    """
    rows = np.flatnonzero(demand)
    m = len(rows)
    patterns = np.zeros((m, room + 1), dtype=np.int64)
    patterns[np.arange(m), rows] = room // rows
    inverse = np.diag(1.0 / (room // rows))
    uses = inverse @ demand[rows].astype(float)
    bound = float((demand * np.arange(room + 1)).sum()) / room
    for _ in range(STEPS):
        if uses.sum() <= bound * (1 + CLOSE):
            break
        prices = np.zeros(room + 1)
        prices[rows] = inverse.sum(axis=0)
        worth, found = best_pattern(prices, room)
        if worth <= 1 + 1e-7:
            break
        entering = inverse @ found[rows]
        able = entering > 1e-9
        if not able.any():
            break
        ratios = np.full(m, np.inf)
        ratios[able] = uses[able] / entering[able]
        out = int(ratios.argmin())
        step = max(0.0, ratios[out])
        uses = np.maximum(uses - step * entering, 0)
        uses[out] = step
        inverse[out] /= entering[out]
        others = np.arange(m) != out
        inverse[others] -= np.outer(entering[others], inverse[out])
        patterns[out] = found
    return patterns, uses


def rounded(demand: np.ndarray, room: int) -> list[tuple[np.ndarray, int]]:
    """Patterns with whole numbers of uses that cover `demand` exactly.

    Each use is rounded down; what is left, a number of pieces that depends on the number of
    classes and not on the corpus, is packed best-fit from the longest down.
    """
    left = demand.copy()
    chosen: list[tuple[np.ndarray, int]] = []
    if demand.any():
        for pattern, uses in zip(*solve(demand, room)):
            whole = int(uses + 1e-9)
            held = pattern > 0
            whole = min([whole, *(left[held] // pattern[held])]) if held.any() else 0
            if whole > 0:
                chosen.append((pattern, whole))
                left = left - whole * pattern
    bins: list[list[np.ndarray]] = [[] for _ in range(room + 1)]  # by free room
    for size in range(room, 0, -1):
        for _ in range(int(left[size])):
            free = next((f for f in range(size, room + 1) if bins[f]), None)
            held = bins[free].pop() if free is not None else np.zeros(room + 1, dtype=np.int64)
            held[size] += 1
            bins[(room if free is None else free) - size].append(held)
    same: dict[bytes, int] = {}
    for free in bins:
        for held in free:
            same[held.tobytes()] = same.get(held.tobytes(), 0) + 1
    return chosen + [(np.frombuffer(k, dtype=np.int64), n) for k, n in same.items()]


@dataclass
class Plan:
    """For each class, sorted rank intervals with their first sequence, copies and first slot."""

    first_rank: dict[int, np.ndarray]
    columns: dict[int, np.ndarray]
    sequences: int

    @classmethod
    def of(cls, chosen: list[tuple[np.ndarray, int]]) -> Plan:
        ranks: dict[int, int] = {}
        rows: dict[int, list[tuple[int, int, int, int]]] = {}
        sequence = 0
        for pattern, uses in chosen:
            slot = 0
            for kind in map(int, np.flatnonzero(pattern)[::-1]):
                copies = int(pattern[kind])
                rows.setdefault(kind, []).append((ranks.get(kind, 0), sequence, copies, slot))
                ranks[kind] = ranks.get(kind, 0) + copies * uses
                slot += copies
            sequence += uses
        tables = {k: np.array(v, dtype=np.int64) for k, v in rows.items()}
        return cls({k: t[:, 0] for k, t in tables.items()}, tables, sequence)

    def place(self, kinds: np.ndarray, ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sequence and slot of pieces given by class and rank in the class."""
        sequence, slot = np.empty(len(kinds), np.int64), np.empty(len(kinds), np.int64)
        for kind in np.unique(kinds):
            own = kinds == kind
            row = self.columns[int(kind)][np.searchsorted(self.first_rank[int(kind)], ranks[own], side="right") - 1]
            past = ranks[own] - row[:, 0]
            sequence[own] = row[:, 1] + past // row[:, 2]
            slot[own] = row[:, 3] + past % row[:, 2]
        return sequence, slot


def pack(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text", end: int = 1, window: int = WINDOW) -> DataFrame:
    """Pieces of all documents with sequence_id and offset.

    Every document, null and empty texts too, ends in the id `end` and so has a piece. Pieces
    of one sequence lie side by side from offset 0 and never exceed 2048 ids. Documents are
    cut at multiples of `window`, at every size of the corpus. Rows that repeat are packed each,
    a null key like any other, and columns beside key and text are not carried. An empty table
    gives an empty result.
    """
    if not 0 < window <= LENGTH:
        raise ValueError(f"a window must lie in 1..{LENGTH}")
    tokens = pinned(token_checks(docs, path, end, key, text, window), "tokens")
    room = LENGTH // GRAIN
    counts = pieces_of(tokens, window, key).groupBy("kind").count().collect()  # one row a class
    demand = np.zeros(room + 1, dtype=np.int64)
    for row in counts:
        demand[row["kind"]] = row["count"]
    plan = Plan.of(rounded(demand, room))
    ranked = globally_ranked(pieces_of(tokens, window, key), ["kind", key, "start", "ids_crc32"], "_rank")
    firsts, at = {}, 0
    for kind in range(1, room + 1):
        firsts[kind] = at
        at += int(demand[kind])
    names = ranked.columns
    more = [StructField("sequence_id", LongType()), StructField("_slot", LongType())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        base = np.array([firsts.get(k, 0) for k in range(room + 1)])
        for batch in batches:
            kinds = np.asarray(batch.column(names.index("kind")))
            ranks = np.asarray(batch.column(names.index("_rank"))) - base[kinds]
            sequence, slot = plan.place(kinds, ranks)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(sequence), pa.array(slot)], [*names, "sequence_id", "_slot"])

    placed = ranked.mapInArrow(run, StructType([*ranked.schema.fields, *more]))
    before = Window.partitionBy("sequence_id").orderBy("_slot").rowsBetween(Window.unboundedPreceding, -1)
    offset = F.coalesce(F.sum("length").over(before), F.lit(0)).alias("offset")
    return placed.select(key, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", offset)


def op7_packing(spark, sf_dir: str) -> DataFrame:
    """All pieces of all documents; null and empty texts are one piece of one id, and repeated rows repeat theirs."""
    return pack(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))
