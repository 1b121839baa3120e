"""Corpus pipeline: quality rules, near duplicates, benchmark decontamination, mixing, token files.

Each stage takes the rows its predecessor kept and, but for the last, returns them with the columns of `documents`, other
columns and their order included. In every stage a null text is an empty one, null ids, languages and sources are values
like any other, an empty table gives an empty one, and texts are read whole, however long.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from matplan.llm import decontaminate, mixing, near_copies, quality, token_files
from matplan.llm.common import materialize


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents within the adaptive thresholds of their language and source. Null, empty and very short texts go; repeated
    rows stay or go alike."""
    return quality.filter_documents(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of near copies (five-word shingles, similarity at least 0.8): the least id, nulls last,
    then the least text hash. Texts decide, so different texts of one id, or of no id, all stay; repeated rows leave one."""
    return near_copies.drop_near_copies(docs)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of any benchmark item. Texts without words stay; an empty benchmark removes nothing."""
    return decontaminate.remove_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the target weights of their sources say, up to twice; equal rows are interchangeable, and reruns
    draw alike. A null source is one of its own."""
    return mixing.mixed_documents(docs)


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What the token files hold of each document of the mix: id, start, number of ids, their checksum. A null or empty text has
    its end id alone; repeats each have their place; null ids come first."""
    return token_files.tokenize_round_trip(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("benchmark_decontamination", benchmark_decontamination),
    ("source_mixing", source_mixing),
    ("token_output", token_output),
]

#: Rounding draws and token ids have no SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialize(docs, name)
    return docs
