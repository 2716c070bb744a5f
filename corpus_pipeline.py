"""A corpus pipeline: quality, near duplicates, repeated passages, benchmark passages, token ids.

Each stage takes ``(spark, docs, sf_dir)`` and gives a DataFrame, which is
written and read again before the next one.  All but the last keep the columns
of ``documents``; the last gives a row of token ids for each text that is left.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from fragmentgraph.llm.byte_bpe import encode_documents
from fragmentgraph.llm.kneser_ney import keep_quality
from fragmentgraph.llm.near_dedup import drop_near_duplicates
from fragmentgraph.llm.phrase_index import drop_contaminated
from fragmentgraph.llm.queries import tokenizer_file
from fragmentgraph.llm.substring_dedup import strip_repeats
from fragmentgraph.storage import stash

#: Words of a passage that must not repeat, and of a benchmark passage.
PASSAGE, BENCHMARK = 50, 10


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop texts whose perplexity leaves the range of their language."""
    return keep_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document of each group of near copies (5-word shingles, similarity 0.8)."""
    return drop_near_duplicates(docs, size=5)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cut passages that occur more than once out of the texts."""
    out = strip_repeats(docs, size=PASSAGE)
    return out.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in out.columns else out


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold a benchmark passage."""
    return drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), size=BENCHMARK)


def bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """``doc_id, n_tokens, token_ids`` of each text."""
    out = encode_documents(docs, tokenizer_file("byte_bpe_50k.json"))
    return out.select(F.col("key").alias("doc_id"), F.size("token_ids").cast("long").alias("n_tokens"), "token_ids")


STAGES = [
    ("quality classifier", quality),
    ("MinHash near-dedup", near_dedup),
    ("substring dedup", substring_dedup),
    ("benchmark decontamination", decontamination),
    ("BPE encoding", bpe),
]

#: Perplexity, near duplicates and token ids are beyond SQL; tests/llm holds run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stash(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
