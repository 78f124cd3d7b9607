"""The library's functions under names that SQL can call."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.LongType())
def draw(shares: pd.Series, u: pd.Series) -> pd.Series:
    """The place in an array of shares that a uniform falls into, in half-open steps; null for an empty or null array or uniform."""

    def place(p, x):
        if p is None or len(p) == 0 or pd.isna(x):
            return None
        steps = np.cumsum(np.asarray(p, float))
        return min(int(np.searchsorted(steps, x * steps[-1], side="right")), len(p) - 1)

    return pd.Series([place(p, x) for p, x in zip(shares, u)], dtype="Int64")


@F.pandas_udf(T.DoubleType())
def ks_gap(value: pd.Series, synthetic: pd.Series) -> float:
    """The largest gap between the distributions of a group's real and synthetic values; null if a side is empty. A group must fit a task; ``metrics`` has the distributed form."""
    flag = synthetic.astype(bool)
    real, made = (np.sort(value[m].dropna().to_numpy(float)) for m in (~flag, flag))
    if not len(real) or not len(made):
        return float("nan")
    at = np.concatenate([real, made])
    return float(np.abs(np.searchsorted(real, at, "right") / len(real) - np.searchsorted(made, at, "right") / len(made)).max())


def register(spark: SparkSession) -> None:
    """``u01`` as a SQL function, which the optimiser inlines, and ``draw`` and ``ks_gap`` as Arrow functions."""
    spark.sql(
        "create or replace temporary function u01(ident string, seed int, name string) returns double "
        "return cast(conv(substring(md5(concat_ws(':', ident, cast(seed as string), name)), 1, 8), 16, 10) as bigint) / 4294967296.0D"
    )
    spark.udf.register("draw", draw)
    spark.udf.register("ks_gap", ks_gap)
