"""Queries of this subpackage for __spark_entry__.py: one per operator, and the corpus pipeline."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from wideappeal.llm import decontaminate, html, kdshard, langid, minhash, mixing, pitmanyor, quality, repeats, urls
from wideappeal.llm.common import table
from wideappeal.session import ship


def op1_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_report(table(spark, sf_dir, "documents"))


def op2_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(ship(spark), sf_dir, "documents").select("doc_id", "text", "lang")
    out = langid.held_out(F.col("doc_id"), 3, 1)
    model = langid.fit(docs, ~out)
    return langid.predict(docs.select("doc_id", "text", out.alias("held_out")), model).select("doc_id", "held_out", "lang_pred", "score")


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document: whether it holds a benchmark item within a fifth of its words as edits, which, and how far."""
    docs = table(ship(spark), sf_dir, "documents").select("doc_id", "text")
    got = decontaminate.contamination(docs, table(spark, sf_dir, "benchmark"))
    n = F.size("item_ids")
    return got.select("doc_id", (n > 0).alias("contaminated"), (n == 0).alias("kept"), n.alias("n_items"), "item_ids", F.array_min("distances").alias("least_distance"))


def op4_pitmanyor(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pitmanyor.score_documents(table(ship(spark), sf_dir, "documents").select("doc_id", "text"), 7, 2)


def op5_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(table(ship(spark), sf_dir, "documents").select("doc_id", "text"), shingle=2, least=80)


def op6_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extract(table(ship(spark), sf_dir, "pages"))


def op7_kdtree(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = kdshard.kd_shards(table(spark, sf_dir, "documents"), 16)
    return got.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int"), "slot", F.lit(None).cast("int").alias("grown_shard"))


def op8_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.remove_repeats(table(ship(spark), sf_dir, "documents").select("doc_id", "text"), 50)


def op9_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.judge(table(spark, sf_dir, "pages").select("page_id", "url"), table(spark, sf_dir, "labels"))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(ship(spark), sf_dir, "documents").select("doc_id", "text", "source"), ["doc_id"])


def queries() -> dict:
    import corpus_pipeline

    named = (op1_mix, op2_langid, op3_decontaminate, op4_pitmanyor, op5_minhash, op6_html, op7_kdtree, op8_repeats, op9_urls, op10_quality)
    return {f.__name__: f for f in named} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    return {"op5_minhash": minhash.near_duplicates_sql(), "op8_repeats": repeats.remove_repeats_sql(), "op9_urls": urls.judge_sql(), "op10_quality": quality.judge_sql()}
