"""The registered queries of the operators, and the SQL that must give the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import oracles
from .audio import audio_digests
from .common import table
from .fingerprints import edited_fingerprints
from .mixing import mixed_sizes
from .near_dedup import near_duplicates
from .packing import pack
from .quality import quality_scores
from .sharding import shard_documents
from .substring_dedup import drop_repeated_windows
from .token_counts import context_totals
from .url_filter import judge_urls


def op1_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_documents(table(spark, sf_dir, "documents"), shards=40)


def op2_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), words=4, percent=80)


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drop_repeated_windows(table(spark, sf_dir, "documents"), length=20)


def op4_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed_sizes(table(spark, sf_dir, "documents"))


def op5_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return audio_digests(table(spark, sf_dir, "documents"))


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return context_totals(table(spark, sf_dir, "documents"))


def op7_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edited_fingerprints(table(spark, sf_dir, "documents"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tables hold no outcomes of pages; the quality label of the document of the same number stands for one."""
    labels = table(spark, sf_dir, "labels")
    return judge_urls(table(spark, sf_dir, "pages"), labels.select(labels["doc_id"].alias("page_id"), labels["quality"].alias("good")))


def queries() -> dict:
    return {f.__name__: f for f in (op1_shard, op2_near_dedup, op3_substring_dedup, op4_mix, op5_audio, op6_token_counts, op7_fingerprint, op8_quality, op9_pack, op10_url_filter)}


def oracle_sql() -> dict[str, str]:
    return {"op2_near_dedup": oracles.near_duplicates(), "op3_substring_dedup": oracles.repeated_windows(), "op10_url_filter": oracles.url_filter()}
