"""A corpus from documents to packed sequences in five stages.

Each stage takes (spark, docs, sf_dir) and works on all rows that the stage before kept. All but the last return
the columns of the documents table.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from skewjoin.llm import mixing, packing, secrets, shingle_dedup, toxicity
from skewjoin.llm.common import Scratch, table

#: One pass over each leaf, four fifths of all tokens, shared out by the default weights.
MIX = mixing.Mix(epochs=1, share_percent=80)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents predicted to be toxic go; the grammar learns from the labels outside the held-out fold."""
    return toxicity.reject(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the one with the smallest id stays. Fingerprints at most four bits apart and bands
    of min-hashes name candidates; five-word shingles with a similarity of 0.8 or more decide."""
    return shingle_dedup.keep_one(spark, docs, radius=4)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents stay; secrets in their texts become marks."""
    return secrets.redact(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each leaf's seeded token prefix up to its share stays."""
    return mixing.keep(docs, MIX)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row for each piece of at most 1024 tokens, with its sequence and offset."""
    return packing.pack(spark, docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("secrets", mask_secrets),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written and read again."""
    scratch = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = scratch.save(stage(spark, docs, sf_dir))
    return docs
