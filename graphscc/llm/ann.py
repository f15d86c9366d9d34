"""Approximate nearest neighbours: a hierarchical k-means tree searched best bin first.

The tree is fitted on a bounded sample and broadcast; its size follows the sample, not the
corpus. Every row is indexed in one leaf. A query opens leaves in the order in which a priority
queue over all unopened branches yields them; how many is calibrated on the sample against
brute force. Equal vectors are one entry of the index, so a vector that a third of all rows
share costs no more than any other. Leaves are cut into blocks of bounded size, and a task
multiplies the queries of a leaf with one block.
"""

from __future__ import annotations

import heapq
import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphscc.llm.common import bounded_sample, pinned, table

SAMPLE = 20_000  # vectors the tree is fitted on, at most
BRANCH = 8
LEAF = 64  # vectors of the sample in a leaf, at most
BLOCK = 4096  # different vectors in one block of a leaf
RECALL = 0.985  # calibrated on the sample; measured recall over all rows is what tests hold to 0.9
TRIALS = 300
DEPTH = 24


class Tree:
    """Inner nodes hold their children's unit centres; leaves are numbered."""

    def __init__(self, unit: np.ndarray, seed: int = 11):
        self.children: list[list[int]] = []
        self.centres: list[np.ndarray | None] = []
        self.leaf: list[int] = []
        self.leaves = 0
        self._grow(unit, np.random.default_rng(seed), 0)

    def _grow(self, unit: np.ndarray, rng: np.random.Generator, depth: int) -> int:
        at = len(self.children)
        self.children.append([])
        self.centres.append(None)
        self.leaf.append(-1)
        parts = self._split(unit, rng) if len(unit) > LEAF and depth < DEPTH else []
        if len(parts) < 2:
            self.leaf[at] = self.leaves
            self.leaves += 1
            return at
        self.centres[at] = np.stack([c for c, _ in parts])
        self.children[at] = [self._grow(rows, rng, depth + 1) for _, rows in parts]
        return at

    @staticmethod
    def _split(unit: np.ndarray, rng: np.random.Generator) -> list[tuple[np.ndarray, np.ndarray]]:
        centres = unit[rng.choice(len(unit), min(BRANCH, len(unit)), replace=False)]
        for _ in range(12):
            own = (unit @ centres.T).argmax(1)
            sums = np.zeros_like(centres)
            np.add.at(sums, own, unit)
            sizes = np.linalg.norm(sums, axis=1)
            moved = np.where(sizes[:, None] > 1e-12, sums / np.maximum(sizes, 1e-12)[:, None], centres)
            if np.allclose(moved, centres, atol=1e-6):
                break
            centres = moved
        own = (unit @ centres.T).argmax(1)
        return [(centres[k], unit[own == k]) for k in range(len(centres)) if (own == k).any()]

    def assign(self, unit: np.ndarray) -> np.ndarray:
        """Leaf of each vector: the nearest child all the way down."""
        found = np.zeros(len(unit), dtype=np.int64)
        work = [(0, np.arange(len(unit)))]
        while work:
            node, rows = work.pop()
            if self.leaf[node] >= 0:
                found[rows] = self.leaf[node]
                continue
            own = (unit[rows] @ self.centres[node].T).argmax(1)
            work += [(child, rows[own == k]) for k, child in enumerate(self.children[node]) if (own == k).any()]
        return found

    def visit(self, query: np.ndarray, leaves: int) -> list[int]:
        """The first `leaves` leaves best bin first."""
        queue, found = [(0.0, 0)], []
        while queue and len(found) < leaves:
            _, node = heapq.heappop(queue)
            if self.leaf[node] >= 0:
                found.append(self.leaf[node])
                continue
            near = self.centres[node] @ query
            for k, child in enumerate(self.children[node]):
                heapq.heappush(queue, (-float(near[k]), child))
        return found


def calibrated(tree: Tree, unit: np.ndarray, k: int, recall: float = RECALL) -> int:
    """Fewest leaves, grown by half at a time, that reach `recall` on queries of the sample."""
    if tree.leaves <= 1 or len(unit) < 2:
        return tree.leaves
    trials = np.linspace(0, len(unit) - 1, min(TRIALS, len(unit))).astype(int)
    own = tree.assign(unit)
    scores = unit[trials] @ unit.T
    scores[np.arange(len(trials)), trials] = -2
    k = min(k, len(unit) - 1)
    best = np.argpartition(-scores, k - 1, axis=1)[:, :k]
    order = [tree.visit(unit[t], tree.leaves) for t in trials]
    rank = np.empty(tree.leaves, dtype=int)
    needed = []
    for row, leaves in enumerate(order):
        rank[leaves] = np.arange(len(leaves))
        needed.append(rank[own[best[row]]])
    flat = np.sort(np.concatenate(needed))
    leaves = 1
    while leaves < tree.leaves and (flat < leaves).mean() < recall:
        leaves = max(leaves + 1, leaves * 3 // 2)
    return min(leaves, tree.leaves)


def matrix(column: pa.Array, width: int) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return flat.reshape(-1, width)


def units(rows: np.ndarray) -> np.ndarray:
    return rows / np.linalg.norm(rows, axis=1, keepdims=True)


def usable(vectors: DataFrame, key: str, vector: str) -> DataFrame:
    """(key, v, h): rows that take part; v as doubles, h a hash of it.

    Null keys, null or empty vectors, null or non-finite parts and zero vectors take no part.
    """
    v = F.transform(F.col(vector), lambda x: x.cast("double") + F.lit(0.0)).alias("v")
    top = F.lit(1.7e308)
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < top)) & F.exists("v", lambda x: x != 0)
    return vectors.select(key, v).where(F.col(key).isNotNull() & F.col("v").isNotNull() & fine).withColumn("h", F.xxhash64("v"))


def distinct_vectors(rows: DataFrame, key: str, copies: int) -> DataFrame:
    """(h, v, ids): each different vector with its `copies` least keys, ascending.

    The rank filter is pushed below the exchange, so a hot vector sends few rows a task.
    """
    first = Window.partitionBy("h", "v").orderBy(key)
    least = rows.withColumn("_n", F.row_number().over(first)).where(F.col("_n") <= copies)
    return least.groupBy("h", "v").agg(F.sort_array(F.collect_list(key)).alias("ids"))


def nearest(
    vectors: DataFrame, queries: DataFrame, k: int = 5, key: str = "vec_id", vector: str = "embedding",
    sample: int = SAMPLE, block: int = BLOCK, recall: float = RECALL,
) -> DataFrame:
    """(query_id, rank, vec_id, score): each query row's k nearest other rows by cosine.

    Queries are rows of the same table (same vectors under the same keys). Scores are cosines
    in double precision on the original vectors; ties go to the smaller key. Rows that repeat
    a key with another vector are answered each, and a key never answers itself. Vectors of
    another width than the most common one of the sample take no part. With fewer candidates
    than k, all are returned.
    """
    rows = usable(vectors, key, vector)
    learnt = bounded_sample(rows, key, sample).select("v").toPandas()["v"]
    schema = "query_id long, rank int, vec_id long, score double"
    if not len(learnt):
        return vectors.sparkSession.createDataFrame([], schema)
    width = int(learnt.map(len).mode()[0])
    unit = units(np.stack([np.asarray(v) for v in learnt if len(v) == width]))
    tree = Tree(unit)
    visits = calibrated(tree, unit, k, recall)
    shared = vectors.sparkSession.sparkContext.broadcast(pickle.dumps(tree))

    rows = rows.where(F.size("v") == width)
    index = distinct_vectors(rows, key, k + 1)
    asked = usable(queries, key, vector).where(F.size("v") == width)

    def index_leaf(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = pickle.loads(shared.value)
        for batch in batches:
            if batch.num_rows:
                leaf = fitted.assign(units(matrix(batch.column(1), width)))
                yield pa.RecordBatch.from_arrays([pa.array(leaf), *batch.columns], ["leaf", "h", "v", "ids"])

    def query_leaves(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fitted = pickle.loads(shared.value)
        for batch in batches:
            if batch.num_rows:
                ways = [fitted.visit(q, visits) for q in units(matrix(batch.column(1), width))]
                yield pa.RecordBatch.from_arrays([pa.array(ways, pa.list_(pa.int64())), *batch.columns], ["leaves", "qh", "qv", "qid"])

    placed = index.mapInArrow(index_leaf, "leaf long, h long, v array<double>, ids array<long>")
    placed = pinned(placed, "leaves")
    sizes = placed.groupBy("leaf").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))  # bounded by the tree
    sizes = F.broadcast(pinned(sizes, "leaf-sizes"))
    blocks = placed.join(sizes, "leaf").withColumn("block", F.pmod("h", F.col("blocks").cast("long")))
    asked = asked.withColumnsRenamed({"h": "qh", "v": "qv"})
    different = pinned(asked.groupBy("qh", "qv").agg(F.min(key).cast("long").alias("qid")), "queries")
    ways = different.mapInArrow(query_leaves, "leaves array<long>, qh long, qv array<double>, qid long")
    ways = ways.select(F.explode("leaves").alias("leaf"), "qh", "qv", "qid").join(sizes, "leaf")
    ways = ways.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks").cast("long") - 1))).drop("blocks")

    def search(group: pd.DataFrame, bucket: pd.DataFrame) -> pd.DataFrame:
        out: list[tuple] = []
        if len(group) and len(bucket):
            stored = np.stack(bucket["v"].to_list())
            length = np.sqrt((stored * stored).sum(1))
            ids, take = bucket["ids"].to_list(), min(k + 1, len(bucket))
            for at in range(0, len(group), 512):
                part = group.iloc[at : at + 512]
                asked_rows = np.stack(part["qv"].to_list())
                norms = np.sqrt((asked_rows * asked_rows).sum(1))
                cos = (asked_rows @ stored.T) / (norms[:, None] * length)
                edge = np.partition(cos, cos.shape[1] - take, axis=1)[:, cos.shape[1] - take]
                for r, (qh, qid) in enumerate(zip(part["qh"], part["qid"])):
                    near = np.flatnonzero(cos[r] >= edge[r] - 1e-9)  # rounding of the product can't hide one
                    exact = (stored[near] * asked_rows[r]).sum(1) / (norms[r] * length[near])
                    best = sorted((-float(s), int(v)) for i, s in zip(near, exact) for v in ids[i])
                    out += [(qh, qid, v, -s) for s, v in best[: k + 1]]
        return pd.DataFrame(out, columns=["qh", "qid", "vec_id", "score"])

    pairs = ways.groupBy("leaf", "block").cogroup(blocks.groupBy("leaf", "block"))
    found = pairs.applyInPandas(search, "qh long, qid long, vec_id long, score double")
    best = Window.partitionBy("qh", "qid").orderBy(F.desc("score"), "vec_id")
    found = found.withColumn("_n", F.row_number().over(best)).where(F.col("_n") <= k + 1)
    packed = F.struct(F.col("_n").alias("n"), "vec_id", "score")
    answers = found.groupBy("qh", "qid").agg(F.sort_array(F.collect_list(packed)).alias("near"))
    answers = answers.join(different, ["qh", "qid"]).drop("qid")
    own = asked.select(F.col(key).alias("query_id"), "qh", "qv")
    per = own.join(answers, ["qh", "qv"]).withColumn("near", F.slice(F.filter("near", lambda x: x["vec_id"] != F.col("query_id")), 1, k))
    per = per.select("query_id", F.posexplode("near").alias("p", "x"))
    return per.select("query_id", (F.col("p") + 1).alias("rank"), F.col("x.vec_id").alias("vec_id"), F.col("x.score").alias("score"))


def op8_nearest_neighbours(spark, sf_dir: str) -> DataFrame:
    """Five nearest of every row whose vec_id 50 divides, against all rows; unusable vectors take no part, no rows give none."""
    rows = table(spark, sf_dir, "embeddings")
    return nearest(rows, rows.where("vec_id % 50 = 0"), 5)
