"""Registered queries of the ten corpus operators and of the pipeline."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .byte_bpe import bpe_digests
from .byte_shards import balanced_shards
from .kneser_ney import judge_quality
from .language_crf import identify
from .near_dedup import near_duplicates
from .oracles import OP3, OP6, OP8, OP10, op4_sql
from .phrase_index import contamination
from .token_files import token_report
from .progressive_jpeg import media_report
from .substring_dedup import dedup_report
from .url_trust import LINK, REDIRECT, UNIT, judge_urls, rounds_for


def tokenizer_file(name: str) -> str:
    """The installed file of a public tokenizer."""
    from fragmentgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op2_kneser_ney(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_quality(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


#: Fixed values of the rule list.
RULES = [("net/", "block"), ("example.net/en/", "allow"), ("example.com/de/", "block"), ("org/fr/", "allow")]


def op1_language_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(_table(spark, sf_dir, "documents"))


def op4_url_trust(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_urls(_table(spark, sf_dir, "pages"), RULES)


def op5_progressive_jpeg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_report(_table(spark, sf_dir, "documents"))


def op6_byte_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return balanced_shards(_table(spark, sf_dir, "documents"), 24)


def op7_token_files(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return token_report(_table(spark, sf_dir, "documents"), path or tokenizer_file("word_bpe_49k.json"))


def op8_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(_table(spark, sf_dir, "documents"), size=2)


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"), size=10)


def op9_bpe(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return bpe_digests(_table(spark, sf_dir, "documents"), path or tokenizer_file("byte_bpe_50k.json"))


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_report(_table(spark, sf_dir, "documents"), size=35)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_language_crf": op1_language_crf,
        "op2_kneser_ney": op2_kneser_ney,
        "op3_decontamination": op3_decontamination,
        "op4_url_trust": op4_url_trust,
        "op5_progressive_jpeg": op5_progressive_jpeg,
        "op6_byte_shards": op6_byte_shards,
        "op7_token_files": op7_token_files,
        "op8_near_dedup": op8_near_dedup,
        "op9_bpe": op9_bpe,
        "op10_substring_dedup": op10_substring_dedup,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    op4 = op4_sql(RULES, LINK, REDIRECT, 50, rounds_for(50), UNIT, 50)
    return {"op3_decontamination": OP3, "op4_url_trust": op4, "op6_byte_shards": OP6, "op8_near_dedup": OP8, "op10_substring_dedup": OP10}
