"""Sharding by jump consistent hashing: a key's shard follows from key and shard count alone."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphscc.llm.common import globally_ranked, table

STEP = np.uint64(2862933555777941757)  # multiplier of the published jump hash's generator


def jump(keys: np.ndarray, shards: int) -> np.ndarray:
    """Shard 0..shards-1 of each 64-bit key, for all keys at once.

    A key jumps forward through ever larger shard counts until it would jump past the last;
    with one more shard it either stays or moves into the new shard.
    """
    if shards < 1:
        raise ValueError("at least one shard is needed")
    state = np.ascontiguousarray(keys).astype(np.int64).view(np.uint64).copy()
    at = np.zeros(len(state), dtype=np.int64)
    alive = np.arange(len(state))
    while len(alive):
        state[alive] = state[alive] * STEP + np.uint64(1)
        draw = (state[alive] >> np.uint64(33)).astype(np.float64) + 1.0
        ahead = np.floor((at[alive] + 1) * (float(1 << 31) / draw)).astype(np.int64)
        stays = ahead < shards
        alive = alive[stays]
        at[alive] = ahead[stays]
    return at.astype(np.int32)


def shard_of(shards: int):
    @F.pandas_udf("int")
    def by_jump(key: pd.Series) -> pd.Series:
        return pd.Series(jump(key.to_numpy(dtype=np.int64), shards))

    return by_jump


def assign_shards(docs: DataFrame, shards: int = 24, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: size, text_crc32, law 'key', shard, slot and grown_shard.

    The key is mixed by XXH64 before it jumps, so dense ids spread evenly; a null key has one
    defined shard. Rows that repeat a key share its shard and get different slots. Null texts
    have size 8 and the checksum of no bytes. slot counts from 0 in key order inside a shard.
    grown_shard is the shard under one shard more: a row stays, or moves into the new one.
    """
    raw = F.coalesce(F.col(text), F.lit("")).cast("binary")
    mixed = F.xxhash64(F.col(key).cast("string"))
    slim = docs.select(
        F.col(key),
        (F.octet_length(raw) + F.lit(8)).cast("long").alias("size"),
        F.crc32(raw).alias("text_crc32"),
        shard_of(shards)(mixed).alias("shard"),
        shard_of(shards + 1)(mixed).alias("grown_shard"),
    )
    ranked = globally_ranked(slim, ["shard", key, "text_crc32"], "_rank")
    starts = ranked.groupBy("shard").agg(F.min("_rank").alias("_first"))  # one row a shard
    placed = ranked.join(F.broadcast(starts), "shard")
    return placed.select(
        key, "size", "text_crc32", F.lit("key").alias("law"), "shard",
        (F.col("_rank") - F.col("_first")).alias("slot"), "grown_shard",
    )


def op4_sharding(spark, sf_dir: str) -> DataFrame:
    """All documents in 24 shards by law `key`; null texts have size 8, repeated rows get a slot each, no rows give none."""
    return assign_shards(table(spark, sf_dir, "documents"), 24)
