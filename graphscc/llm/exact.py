"""Exact duplicates: heavy digests are settled on the map side, all others by one shuffle.

A Misra-Gries style frequent-items summary is built per task and merged (Spark's approx_top_k
aggregate), so a digest that more than about 1/TRACKED of all rows share cannot be missed. The
candidates are then counted exactly; those that really are frequent form a table of at most
HEAVY rows, which is broadcast. Their losing rows are removed where they are read. What
remains is dealt by digest, and its groups are aggregated before they travel. Everything runs in
the JVM.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphscc.llm.common import pinned, table

HEAVY = 256  # most digests that are broadcast
TRACKED = 4096  # counters of one summary, a power of two
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def normalised(text: Column) -> Column:
    """`text` with A-Z in lower case and null as empty; other letters stay as they are."""
    whole = F.coalesce(text, F.lit(""))
    plain = F.octet_length(whole) == F.char_length(whole)  # pure ASCII: the faster lower() agrees
    return F.when(plain, F.lower(whole)).otherwise(F.translate(whole, UPPER, UPPER.lower()))


def digest_of(text: Column) -> Column:
    return F.unhex(F.sha2(normalised(text), 256))


def unused(docs: DataFrame, name: str) -> str:
    """`name`, with as many underscores after it as it takes to clash with no column of `docs`."""
    while name.lower() in {c.lower() for c in docs.columns}:
        name += "_"
    return name


def heavy_winners(keyed: DataFrame, heavy: int = HEAVY, tracked: int = TRACKED) -> DataFrame:
    """(digest, winner, copies) of verified frequent digests, `heavy` rows at most.

    A digest counts as frequent from two rows on; which ones are found depends on the data's
    skew, but the result of the operators below does not depend on it.
    """
    found = keyed.agg(F.expr(f"approx_top_k(base64(digest), {heavy}, {tracked})").alias("top"))
    likely = found.select(F.explode("top.item").alias("item")).select(F.unbase64("item").alias("digest"))
    return groups_of(keyed.join(F.broadcast(likely), "digest")).where("copies > 1")


def groups_of(keyed: DataFrame) -> DataFrame:
    """(digest, winner, copies): of each digest the row with the largest key, the last of those that tie.

    `winner` is (key, row). Aggregates combine before the exchange, so no group lies in one task.
    """
    return keyed.groupBy("digest").agg(F.max(F.struct("key", "row")).alias("winner"), F.count(F.lit(1)).alias("copies"))


def judged(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(key, row, digest, winner, copies) of every row of `docs`: heavy digests by broadcast, the others by a join."""
    slim = docs.select(F.col(key).alias("key"), digest_of(F.col(text)).alias("digest"))
    keyed = pinned(slim.withColumn("row", F.monotonically_increasing_id()), "digests")
    winners = F.broadcast(pinned(heavy_winners(keyed), "winners"))
    rest = keyed.join(winners.select("digest"), "digest", "left_anti")
    return keyed.join(winners, "digest").unionByName(rest.join(groups_of(rest), "digest"))


def exact_groups(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document with keep_id, group_size, kept and text_sha256.

    Texts are equal if identical after lower-casing A-Z; null counts as empty. The row with the
    largest key stays; of rows that repeat both key and text exactly one has kept = true. Null
    keys lose against any other; a group with null keys only keeps one of its rows with keep_id
    null. An empty table gives an empty result; columns beside key and text are not carried.
    """
    return judged(docs, key, text).select(
        F.col("key").alias(key), F.col("winner.key").alias("keep_id"), F.col("copies").alias("group_size"),
        (F.col("row") == F.col("winner.row")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"),
    )


def keep_exact(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of `docs`, all columns, that `exact_groups` keeps: one for each different text.

    Helper columns get names that `docs` does not have, so any extra columns are safe. Rows that
    lose are named by key and digest, which no two of them need share, and are taken out by an
    anti-join: heavy groups don't meet in one task, and texts travel only if the losers are too
    many to be broadcast. Of rows that repeat both key and text any one stays.
    """
    names, mark = docs.columns, unused(docs, "digest")
    held = pinned(judged(docs, key, text), "judged")
    gone = held.where(~F.col("key").eqNullSafe(F.col("winner.key"))).select("key", "digest").distinct()
    ties = held.where(F.col("key").eqNullSafe(F.col("winner.key"))).groupBy("key", "digest").agg(F.count(F.lit(1)).alias("n"))
    ties = pinned(ties.where("n > 1").select("key", "digest"), "ties")
    marked = docs.withColumn(mark, digest_of(docs[text]))

    def among(rows: DataFrame, named: DataFrame, how: str) -> DataFrame:
        return rows.join(named, rows[key].eqNullSafe(named["key"]) & (rows[mark] == named["digest"]), how)

    alive = among(marked, gone, "left_anti")
    if not ties.take(1):
        return alive.select(*[alive[n] for n in names])
    again = among(alive, ties, "left_semi")
    one = again.groupBy(again[key], again[mark]).agg(F.first(F.struct(*[again[n] for n in names])).alias("one"))
    alone = among(alive, ties, "left_anti")
    return alone.select(*[alone[n] for n in names]).unionByName(one.select("one.*"))


def op5_exact_dedup(spark, sf_dir: str) -> DataFrame:
    """One row per document, dropped ones too; null texts are empty ones, and repeated rows keep one of them."""
    return exact_groups(table(spark, sf_dir, "documents"))


SQL = """
WITH d AS (
  SELECT doc_id, sha256(translate(coalesce(text, ''),
    'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS text_sha256
  FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
  row_number() OVER (PARTITION BY text_sha256 ORDER BY doc_id DESC NULLS LAST) = 1 AS kept,
  text_sha256
FROM d WINDOW w AS (PARTITION BY text_sha256)
"""
