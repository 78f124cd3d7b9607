"""The corpus pipeline: stages that clean the documents and pack what is left.

Each stage takes (spark, docs, sf_dir); what it returns is written as Parquet and read again
as the next one's docs. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from condchain.llm.common import written
from condchain.llm.decontaminate import Index
from condchain.llm.decontaminate import decontaminate as remove_passages
from condchain.llm.encoding import vocabulary
from condchain.llm.line_dedup import dedup_lines
from condchain.llm.near_dup import drop_near_duplicates
from condchain.llm.packing import pack
from condchain.llm.quality import QualityModel


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the classifier doesn't reject; it learns from labelled documents of its input."""
    return QualityModel.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")).keep(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, without the lines that repeat an earlier line or nearly do; all documents stay, some with an empty text."""
    return dedup_lines(docs, least_words=1)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity 0.8 or more."""
    return drop_near_duplicates(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Benchmark passages are cut out; a document that is mostly such passages goes."""
    return remove_passages(docs, Index(spark.read.parquet(f"{sf_dir}/benchmark.parquet")))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents, null texts as empty ones, in sequences of at most 4096 tokens."""
    return pack(docs, vocabulary("word_bpe_49k.json"))


STAGES = [("quality", quality), ("line_dedup", lines), ("near_duplicates", near_duplicates), ("decontaminate", decontaminate), ("packing", packing)]

ORACLE_SQL = None  # classifier, SimHash and tokens can't be expressed


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
