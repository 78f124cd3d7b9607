"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def asof(left: DataFrame, right: DataFrame, key: str, ts: str, carry: str, seconds: int = 86_400) -> DataFrame:
    """Each row of ``left`` with ``carry`` of the last row of ``right`` that has its key and isn't later; null if there is none.

    Both sides are shuffled once by key and stretch of ``seconds``, so a key with a large share of the rows is many
    groups; what a stretch ends with is carried to the later ones over a table of one row for each key and stretch. Of rows of ``right``
    with the same key and time the largest ``carry`` counts; nulls in these three columns of ``right`` are left out. Rows of ``left`` without a key or time stay, with null.
    """
    names = left.columns
    whole = left.select(F.col(key).alias("_k"), F.col(ts).cast("timestamp").alias("_t"), F.struct(*names).alias("_row"))
    known = right.select(F.col(key).alias("_k"), F.col(ts).cast("timestamp").alias("_t"), F.col(carry).alias("_c")).dropna().groupBy("_k", "_t").agg(F.max("_c").alias("_c"))
    usable = F.col("_k").isNotNull() & F.col("_t").isNotNull()
    both = known.withColumn("_side", F.lit(0)).unionByName(whole.where(usable).withColumn("_side", F.lit(1)), allowMissingColumns=True)
    both = both.withColumn("_b", F.floor(F.unix_micros("_t") / F.lit(seconds * 1_000_000)))
    stretch = Window.partitionBy("_k", "_b").orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    earlier = Window.partitionBy("_k").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    ends = both.groupBy("_k", "_b").agg(F.max_by("_c", F.when(F.col("_side") == 0, F.col("_t"))).alias("_end"))
    ends = ends.select("_k", "_b", F.last("_end", ignorenulls=True).over(earlier).alias("_before"))
    here = both.withColumn("_here", F.last("_c", ignorenulls=True).over(stretch)).where("_side = 1")
    found = here.join(ends, ["_k", "_b"]).select("_row.*", F.coalesce("_here", "_before").alias(carry))
    return found.unionByName(whole.where(~usable).select("_row.*", F.lit(None).cast(right.schema[carry].dataType).alias(carry)))
