"""The experiment tables, built from the given ones. Each has a row_id and a binary target, last."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condchain.functions.rng import row_id, u01
from condchain.sources.schema import ColumnSpec, TableSpec


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; timestamps without a zone are read as UTC ones."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*(F.col(f.name).cast("timestamp").alias(f.name) if f.dataType.typeName() == "timestamp_ntz" else F.col(f.name) for f in df.schema))


def _words(text):
    return F.size(F.split(text, " ")).cast("double")


def _doc(spark, sf_dir, label):
    d, y = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    t = F.col("text")
    n = F.greatest(F.length(t), F.lit(1)).cast("double")
    letters = F.length(F.regexp_replace(t, "[^A-Za-z]", "")).cast("double")
    digits = F.length(F.regexp_replace(t, "[^0-9]", "")).cast("double")
    return d.join(y, "doc_id").select(
        F.col("doc_id").alias("row_id"), "lang", "source", F.col("n_chars").cast("double").alias("n_chars"), _words(t).alias("n_words"),
        F.size(F.split(t, "\n")).cast("double").alias("n_lines"), F.round(F.size(F.array_distinct(F.split(t, " "))) / _words(t), 6).alias("distinct_ratio"),
        F.round(letters / n, 6).alias("letter_ratio"), F.round(digits / n, 6).alias("digit_ratio"), F.col(label).cast("int").alias(label))


def doc_quality(spark, sf_dir):
    return _doc(spark, sf_dir, "quality")


def doc_toxic(spark, sf_dir):
    return _doc(spark, sf_dir, "toxic")


LINE_KEY = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate", "l_extendedprice")


def line_revenue(spark, sf_dir):
    d = table(spark, sf_dir, "lineitem")
    key = F.md5(F.concat_ws(":", *(F.col(k).cast("string") for k in LINE_KEY[:4]), F.unix_micros("l_shipdate").cast("string"), F.round(F.col("l_extendedprice") * 100).cast("long").cast("string")))
    return d.select(
        key.alias("row_id"), "l_returnflag", "l_linestatus", F.col("l_discount").cast("double").alias("l_discount"), F.col("l_tax").cast("double").alias("l_tax"),
        F.col("l_quantity").cast("double").alias("l_quantity"), F.col("l_extendedprice").cast("double").alias("l_extendedprice"),
        F.year("l_shipdate").alias("ship_year"), F.month("l_shipdate").alias("ship_month"), (F.col("l_extendedprice") * (1 - F.col("l_discount")) >= 50000).cast("int").alias("hi_rev"))


def order_value(spark, sf_dir):
    o, c, n = (table(spark, sf_dir, t) for t in ("orders", "customer", "nation"))
    full = o.join(c, o.o_custkey == c.c_custkey).join(n, F.col("c_nationkey") == n.n_nationkey)
    high = F.col("o_totalprice") + 80000 * (3 - F.substring("o_orderpriority", 1, 1).cast("int")) >= 250000
    return full.select(F.col("o_orderkey").alias("row_id"), "o_orderstatus", "o_orderpriority", F.year("o_orderdate").alias("o_year"), "o_totalprice", "c_mktsegment", "c_acctbal", "n_regionkey", high.cast("int").alias("hi_val"))


def part_price(spark, sf_dir):
    name = F.split("p_name", " ")
    return table(spark, sf_dir, "part").select(
        F.col("p_partkey").alias("row_id"), (F.col("p_partkey") % 1000).cast("double").alias("key_mod"), F.col("p_size").cast("double").alias("p_size"), "p_brand", "p_type",
        F.coalesce(F.try_element_at(name, F.lit(1)), F.lit("")).alias("word1"), F.coalesce(F.try_element_at(name, F.lit(2)), F.lit("")).alias("word2"), (F.col("p_retailprice") >= 950).cast("int").alias("dear"))


EVENT_TYPES = ("click", "view", "error", "signup", "purchase")


def user_spend(spark, sf_dir):
    each = [F.count(F.when(F.col("event_type") == t, 1)).cast("double").alias(f"n_{t}") for t in EVENT_TYPES]
    k = F.get_json_object("props", "$.k").cast("double")
    return table(spark, sf_dir, "events").groupBy("user_id").agg(
        F.count("*").cast("double").alias("n_events"), *each, F.round(F.avg(F.hour("ts")), 6).alias("mean_hour"), F.round(F.avg(k), 6).alias("mean_k"),
        (F.round(F.sum("value"), 6) >= 3000).cast("int").alias("big")).withColumnRenamed("user_id", "row_id")


def turn_role(spark, sf_dir):
    t = F.col("text")
    return table(spark, sf_dir, "conversations").select(
        (F.col("conv_id") * 100 + F.col("turn")).alias("row_id"), "turn", (F.col("turn") % 2).alias("parity"), F.length(t).cast("double").alias("n_chars"), _words(t).alias("n_words"),
        F.size(F.split(t, "\n")).cast("double").alias("n_lines"), (F.col("role") == "assistant").cast("int").alias("is_assistant"))


def embed_null(spark, sf_dir):
    e = [F.col("embedding")[i].cast("double").alias(f"e{i}") for i in range(8)]
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), *e, (F.col("label") < 5).cast("int").alias("low"))


TASKS: dict[str, tuple[Callable, str, str]] = {  # builder, target, discrete columns besides the target
    "doc_quality": (doc_quality, "quality", "lang source"),
    "doc_toxic": (doc_toxic, "toxic", "lang source"),
    "line_revenue": (line_revenue, "hi_rev", "l_returnflag l_linestatus l_discount l_tax ship_year ship_month"),
    "order_value": (order_value, "hi_val", "o_orderstatus o_orderpriority o_year c_mktsegment n_regionkey"),
    "part_price": (part_price, "dear", "p_brand p_type word1 word2"),
    "user_spend": (user_spend, "big", ""),
    "turn_role": (turn_role, "is_assistant", "turn parity"),
    "embed_null": (embed_null, "low", ""),
}


def spec_of(df: DataFrame, task: str) -> TableSpec:
    _, target, discrete = TASKS[task]
    return spec_for(df, target, discrete.split())


def spec_for(df: DataFrame, target: str, discrete: list[str]) -> TableSpec:
    """A spec from known kinds, without a job; row_id is left out."""
    return TableSpec(tuple(ColumnSpec(f.name, "discrete" if f.name in [*discrete, target] else "continuous", f.dataType.simpleString()) for f in df.schema if f.name != "row_id"), target)


def holdout(df: DataFrame, share: float = 0.2, seed: int = 7, ident: str = "row_id") -> tuple[DataFrame, DataFrame]:
    """(training rows, held-out rows), by a hash of the row's id."""
    marked = df.withColumn("_u", u01(ident, seed, "holdout"))
    return marked.where(F.col("_u") < 1 - share).drop("_u"), marked.where(F.col("_u") >= 1 - share).drop("_u")


__all__ = ["TASKS", "holdout", "row_id", "spec_for", "spec_of", "table"]
