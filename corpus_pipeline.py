"""Corpus pipeline: quality rules, near-dedup, decontamination, mixing, sharding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; a stage's rows are written as Parquet and read again
as the next stage's docs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from wideappeal.llm import decontaminate, kdshard, minhash, mixing, quality
from wideappeal.llm.common import stash, table


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the rules, or come from a rejected source, go. Null, empty and wordless texts fail; null sources
    are one source; repeated rows are judged alike; an empty table stays empty; all columns stay, whatever they are called."""
    return quality.drop_rejected(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays (five-word shingles, similarity 0.8).

    Documents without words are linked with nothing and stay; repeated rows stay once; rows without doc_id are documents
    by text and stay unless a group has them; an empty table stays empty; all columns stay, whatever they are called.
    """
    return minhash.drop_near_duplicates(docs, shingle=5, least=80)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item within its edit budget go. Null and empty texts hold none; an empty table stays
    empty; repeated rows go or stay alike; all columns stay, whatever they are called."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated or left out so that the sources reach their target weights. Wordless texts get no copies; null
    sources are one source, last in order; an empty table stays empty; all columns stay, whatever they are called."""
    return mixing.mix(docs)


def sharding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows with their shard (of 16) and slot; columns of these names are replaced, all others stay. Nulls sort first;
    equal rows share a shard and differ in slot; an empty table stays empty."""
    return kdshard.shard_rows(docs, 16)


STAGES = [
    ("quality", quality_rules),
    ("near_dedup", near_dedup),
    ("decontaminate", decontamination),
    ("mix", mixing_sources),
    ("shard", sharding),
]

#: The mixture is random and near-dedup needs a closure: tested against brute force in tests/llm instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stash(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
