"""Steps written to the shared folder, and tables in other formats."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame


def written(df: DataFrame) -> DataFrame:
    """``df`` written as Parquet under spark.checkpoint.dir and read again: its plan is then one scan, and a lost executor costs a read.

    Only where that setting is unset (tests on one machine) is a local temporary folder used.
    """
    spark = df.sparkSession
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        base = "file://" + tempfile.mkdtemp(prefix="condchain-")
        spark.conf.set("spark.checkpoint.dir", base)
    path = f"{base.rstrip('/')}/condchain-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def round_trip(df: DataFrame, fmt: str, partition_by: list[str] = ()) -> DataFrame:
    """The table written in a format (parquet, orc, csv, json) and read with its own schema."""
    spark = df.sparkSession
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None) or "file://" + tempfile.mkdtemp(prefix="condchain-")
    path = f"{base.rstrip('/')}/condchain-{uuid.uuid4().hex}"
    df.write.format(fmt).partitionBy(*partition_by).save(path)
    names = [f for f in df.schema if f.name not in partition_by]
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in [*names, *(df.schema[c] for c in partition_by)])
    return spark.read.format(fmt).schema(schema).load(path)
