"""The queries of the training-data operators and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, contextmix, curriculum, jaccard, packing, quality, repeats, toolcalls, vectors


def _read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def _word_vocab() -> str:
    from fragcost import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_additive_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.nearest(_read(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.repeat_digest(_read(spark, sf_dir, "documents"), 100)


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_report(_read(spark, sf_dir, "documents"), _read(spark, sf_dir, "labels"))


def op4_multi_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_duplicates(_read(spark, sf_dir, "embeddings"), least=0.95)


def op5_tool_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toolcalls.link_calls(_read(spark, sf_dir, "conversations"))


def op6_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The plan of the mix in training order. The SQL gives the columns before ``positions``; those come from the schedules alone."""
    plan = curriculum.in_order(curriculum.mix_plan(_read(spark, sf_dir, "documents")))
    return plan.select("doc_id", "size", "source_size", F.round("target", 3).alias("target"), "taken", "positions")


def op7_context_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contextmix.score(_read(spark, sf_dir, "documents"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.token_counts(_read(spark, sf_dir, "documents"), _word_vocab(), 2048)


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.jaccard_classes(_read(spark, sf_dir, "documents"), k=4, num=85, den=100)


def op10_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_read(spark, sf_dir, "documents"), _word_vocab(), 2048)


QUERIES = {f.__name__: f for f in (op1_additive_search, op2_suffix_dedup, op3_quality, op4_multi_index, op5_tool_calls, op6_mix_sources, op7_context_mixing, op8_token_counts, op9_jaccard_join, op10_pack)}

ORACLE_SQL = {"op4_multi_index": vectors.OP4_SQL, "op6_mix_sources": curriculum.OP6_SQL}
