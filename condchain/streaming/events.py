"""Event tables and streams: windows, sessions, interval joins, reservoirs, synthesis by micro-batch.

Each function takes a batch table or a stream. Over a stream a watermark bounds the state; a batch table has none.
Rows without a time are in no window. Times are zone-less or with a zone; a stream's are cast, as watermarks need a zone.
"""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from condchain.operators.chain import generate
from condchain.sources.schema import TableSpec


def timed(df: DataFrame, ts: str = "ts", late: str = "10 minutes") -> DataFrame:
    """``df`` with its time as a timestamp; of a stream, rows later than ``late`` may be dropped."""
    df = df.withColumn(ts, F.col(ts).cast("timestamp"))
    return df.withWatermark(ts, late) if df.isStreaming else df


def counts(df: DataFrame, by: str, length: str = "1 hour", slide: str | None = None, ts: str = "ts") -> DataFrame:
    """(window, value of ``by``, n) in tumbling windows, or in sliding ones where ``slide`` is given."""
    return timed(df, ts).groupBy(F.window(ts, length, slide), by).agg(F.count("*").alias("n"))


def drift(df: DataFrame, reference: DataFrame, by: str, length: str = "1 hour", ts: str = "ts") -> DataFrame:
    """(window, n, gap): half the sum of the differences between the classes' shares in a window and in the reference.

    One level of aggregation, so that a stream can take it in append mode: the reference has one row for each
    class, and its shares (a literal of at most 10,000 classes, else an error) are compared with a map of the window's counts.
    """
    shares = reference.groupBy(by).agg(F.count("*").alias("n")).limit(10_001).collect()  # bounded by the limit, which is checked
    if len(shares) > 10_000:
        raise ValueError(f"{by} has more than 10,000 classes")
    total = sum(r["n"] for r in shares) or 1
    known = [(r[by], r["n"] / total) for r in shares if r[by] is not None]
    parts = [F.sum(F.when(F.col(by) == value, 1).otherwise(0)).alias(f"c{i}") for i, (value, _) in enumerate(known)]
    made = timed(df, ts).groupBy(F.window(ts, length)).agg(F.count("*").alias("n"), *parts)
    seen = sum((F.col(f"c{i}") for i in range(len(known))), F.lit(0))
    gaps = sum((F.abs(F.col(f"c{i}") / F.col("n") - share) for i, (_, share) in enumerate(known)), F.lit(0.0))
    missing = abs(1 - sum(share for _, share in known))
    return made.select("window", "n", ((gaps + F.abs((F.col("n") - seen) / F.col("n") - missing)) / 2).alias("gap"))


def sessions(df: DataFrame, key: str, gap: str = "30 minutes", ts: str = "ts") -> DataFrame:
    """(session, key, n): a key's rows that follow one another within ``gap``."""
    return timed(df, ts).groupBy(F.session_window(ts, gap).alias("session"), key).agg(F.count("*").alias("n"))


def followed(first: DataFrame, then: DataFrame, key: str, within: str = "1 hour", ts: str = "ts") -> DataFrame:
    """The rows of ``then`` at most ``within`` after a row of ``first`` with the same key, once for each: columns of ``first`` get the prefix ``first_``."""
    a, b = timed(first, ts), timed(then, ts)
    a = a.select(*(F.col(c).alias(f"first_{c}") for c in a.columns))
    return a.join(b, F.expr(f"{key} = first_{key} and {ts} >= first_{ts} and {ts} <= first_{ts} + interval {within}"))


def distinct_events(df: DataFrame, keys: list[str], ts: str = "ts") -> DataFrame:
    """One row for each value of the keys; over a stream, copies within the watermark's delay are dropped."""
    df = timed(df, ts)
    return df.dropDuplicatesWithinWatermark(keys) if df.isStreaming else df.dropDuplicates(keys)


def looked_up(df: DataFrame, cells: DataFrame, keys: list[str]) -> DataFrame:
    """Rows with what a static table of cells says of their keys; rows in no cell stay. Spark chooses the join."""
    return df.join(cells, keys, "left")


def _order(ident: str, seed: int):
    return F.md5(F.concat_ws(":", F.col(ident).cast("string"), F.lit(str(seed))))


def reservoir(df: DataFrame, by: str, ident: str, size: int = 50, seed: int = 42) -> DataFrame:
    """(by, ident, mark): a uniform sample of ``size`` ids of each class, those with the smallest hash.

    Over a stream a class keeps its ``size`` best as state and sends the sample anew whenever it changes (update mode). An id
    counts once. Rows without a class or an id are left out.
    """
    marked = df.where(F.col(by).isNotNull() & F.col(ident).isNotNull()).select(F.col(by).cast("string").alias(by), F.col(ident).cast("long").alias(ident), _order(ident, seed).alias("mark"))
    if not df.isStreaming:
        # The rank is cut in every task before the shuffle, so a class of any size sends few rows.
        order = Window.partitionBy(by).orderBy("mark", ident)
        return marked.distinct().withColumn("_rank", F.row_number().over(order)).where(F.col("_rank") <= size).drop("_rank")

    def update(key, batches, state):
        best = dict(zip(*state.get)) if state.exists else {}
        before = set(best)
        for batch in batches:
            best |= dict(zip(batch[ident].tolist(), batch["mark"].tolist()))
            best = dict(heapq.nsmallest(size, best.items(), key=lambda x: (x[1], x[0])))
        state.update((list(best), list(best.values())))
        if set(best) != before:
            yield pd.DataFrame({by: [key[0]] * len(best), ident: list(best), "mark": list(best.values())})

    out = T.StructType([T.StructField(by, T.StringType()), T.StructField(ident, T.LongType()), T.StructField("mark", T.StringType())])
    kept = T.StructType([T.StructField("ids", T.ArrayType(T.LongType())), T.StructField("marks", T.ArrayType(T.StringType()))])
    return marked.groupBy(by).applyInPandasWithState(update, out, kept, "update", "NoTimeout")


def synthesise_batches(spec: TableSpec, folder: str, **options):
    """A function for ``foreachBatch`` of a stream with a ``row_id``: each micro-batch is its own context, and its synthetic rows replace those of an earlier try of the same batch."""

    def each(batch: DataFrame, number: int) -> None:
        if not batch.isEmpty():
            generate(batch, spec, **options).write.mode("overwrite").parquet(f"{folder}/batch={number}")

    return each
