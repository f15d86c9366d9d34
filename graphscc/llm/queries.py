"""Queries of the training-data operators, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from graphscc.llm import ann, bpe, exact, langid, packing, quality, sharding, simhash, toxicity, warc

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_simhash_near_dedup": simhash.op1_simhash_near_dedup,
    "op2_bpe": bpe.op2_bpe,
    "op3_quality": quality.op3_quality,
    "op4_sharding": sharding.op4_sharding,
    "op5_exact_dedup": exact.op5_exact_dedup,
    "op6_warc": warc.op6_warc,
    "op7_packing": packing.op7_packing,
    "op8_nearest_neighbours": ann.op8_nearest_neighbours,
    "op9_language_id": langid.op9_language_id,
    "op10_toxicity": toxicity.op10_toxicity,
}

SQL: dict[str, str] = {"op5_exact_dedup": exact.SQL, "op6_warc": warc.SQL}
