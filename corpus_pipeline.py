"""A corpus pipeline in five stages, each one of the training-data operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from simreuse.llm import bpe, mixing, neardup, quality, suffix
from simreuse.llm.queries import pattern, tokenizer, trusted
from simreuse.session import work_folder

#: Near copies of the second stage: five words, 0.8 or more. 36 bands of 5 rows miss a pair at 0.8 with probability
#: 6e-7; the screen follows from the threshold.
NEAR = neardup.Plan(percent=80, bands=36, rows=5)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules reject go."""
    return quality.judge(docs, trusted(spark, sf_dir)).where("kept").select(*docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (Jaccard similarity 0.8 or more) stays."""
    return neardup.keep_first(docs, NEAR)


def suffix_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Byte strings that repeat an earlier one go out of the texts."""
    return suffix.without_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the mix of sources takes it."""
    return mixing.repeat_rows(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of what is left, encoded and decoded again."""
    return bpe.round_trip(docs, tokenizer("byte_bpe_50k.tiktoken"), pattern())


STAGES = [
    ("quality_rules", quality_rules),
    ("near_dedup", near_dedup),
    ("suffix_dedup", suffix_dedup),
    ("mix_sources", mix_sources),
    ("byte_bpe", encode),
]

#: SQL cannot express the hashed scores of the first stage, the seeded draw of the fourth or the merges of the last.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``; each is written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = work_folder(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
