"""A corpus pipeline of five operators: quality, language, exact and near duplicates, packing.

Every stage works on all rows its predecessor kept. Models are fitted on bounded samples of the
stage's own input. All stages but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from graphscc.llm import exact, jaccard, langid, packing, quality
from graphscc.llm.bpe import tokenizer_path
from graphscc.llm.common import pinned, table


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the positive-unlabelled classifier scores below its threshold go."""
    forms = pinned(quality.described(docs), "forms")
    return quality.keep_quality(docs, quality.fit(forms, table(spark, sf_dir, "labels")))


def drop_unknown_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without letters, and those whose letters no language has a clear share of, go."""
    return langid.keep_language(docs, langid.fit(docs))


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the largest doc_id stays."""
    return exact.keep_exact(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of texts linked by a Jaccard similarity of five-word shingles of 0.8 or more the least doc_id stays."""
    return jaccard.keep_alike(docs, width=5)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the remaining documents in sequences of at most 2048 ids."""
    return packing.pack(docs, tokenizer_path("byte_bpe_50k.json"))


STAGES = [
    ("quality", drop_low_quality),
    ("language", drop_unknown_language),
    ("exact_dedup", drop_exact_copies),
    ("near_dedup", drop_near_copies),
    ("packing", pack_sequences),
]

ORACLE_SQL = None  # trained models, fingerprints and packing can't be expressed in SQL


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of `sf_dir`; each result is written and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = pinned(stage(spark, docs, sf_dir), name)
    return docs
