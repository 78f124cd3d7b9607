"""Smaller contexts: even random batches, and coresets."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from condchain.functions.rng import u01
from condchain.plans.order import Coreset
from condchain.sources.schema import TableSpec


def assign_batches(df: DataFrame, batches: int, seed: int = 42, exact: bool = True) -> DataFrame:
    """Adds batch_id, 0 to batches - 1. ``exact``: sizes differ by one at most; else by the root of a size or so.

    Exact ranks come from a range partitioning on the hash and the partitions' sizes, so
    no task holds all rows.
    """
    u = u01("row_id", seed, "batch")
    if not exact:
        return df.withColumn("batch_id", F.floor(u * batches).cast("int"))
    return ranked(df.withColumn("_u", u), ["_u", "row_id"], "_rank").withColumn("batch_id", (F.col("_rank") % batches).cast("int")).drop("_u", "_rank")


def ranked(df: DataFrame, order: list[str], name: str, slices: int = 4096) -> DataFrame:
    """Adds the row's place, from 0, in the order; its first column is uniform in [0, 1).

    Rows are ranked inside slices of that column, and slices are counted: the only window over all
    is on the counts, of which there are ``slices``.
    """
    cut = df.withColumn("_slice", F.floor(F.col(order[0]) * slices).cast("int"))
    sizes = cut.groupBy("_slice").agg(F.count("*").alias("_n"))
    before = sizes.select("_slice", (F.sum("_n").over(W.orderBy("_slice")) - F.col("_n")).alias("_before"))
    inside = F.row_number().over(W.partitionBy("_slice").orderBy(*order)) - 1
    return cut.withColumn("_inside", inside).join(F.broadcast(before), "_slice").withColumn(name, F.col("_before") + F.col("_inside")).drop("_slice", "_inside", "_before")


def coreset(real: DataFrame, spec: TableSpec, how: Coreset, seed: int = 42, iterations: int = 10, bucket_rows: int = 3000) -> DataFrame:
    """One row in ``ratio``, with row_id. ``uniform``: a random sample; ``stratified``: one within each class of the target;
    ``kmeans``: centroids, decoded to means and majority classes; ``medoid``: the real rows nearest to them."""
    u = u01("row_id", seed, "coreset")
    if how.method == "uniform":
        return ranked(real.withColumn("_u", u), ["_u", "row_id"], "_r").where(F.col("_r") % how.ratio == 0).drop("_u", "_r")
    if how.method == "stratified":
        return stratified(real, spec.target, how.ratio, seed)
    return bucketed_kmeans(real, spec, how.ratio, seed, iterations, bucket_rows, how.method == "medoid")


def stratified(real: DataFrame, target: str, ratio: int, seed: int = 42) -> DataFrame:
    """Of each class one row in ``ratio``, rounded up, those of smallest hash. Classes are cut into slices, so a large one is many tasks' work."""
    marked = real.withColumn("_u", u01("row_id", seed, "coreset")).withColumn("_slice", F.floor(F.col("_u") * 1024))
    sizes = marked.groupBy(target, "_slice").agg(F.count("*").alias("_n"))
    over = W.partitionBy(target).orderBy("_slice")
    sizes = sizes.select(target, "_slice", (F.sum("_n").over(over) - F.col("_n")).alias("_before"), F.sum("_n").over(W.partitionBy(target)).alias("_all"))
    inside = F.row_number().over(W.partitionBy(target, "_slice").orderBy("_u", "row_id"))
    rank = marked.withColumn("_i", inside).join(sizes, [target, "_slice"])
    return rank.where(F.col("_before") + F.col("_i") <= F.ceil(F.col("_all") / ratio)).select(real.columns)


def bucketed_kmeans(real, spec, ratio, seed=42, iterations=10, bucket_rows=3000, medoid=False) -> DataFrame:
    """K-means inside random buckets of a bounded size, each a task's own work: the number of clusters grows with the
    rows, so clustering all of them at once would take time with their square."""
    n = max(1, -(-real.count() // bucket_rows))
    names, discrete = spec.names, [c.name for c in spec.columns if c.discrete]
    whole = [f.name for f in real.schema if f.name in names and f.dataType.typeName() in ("byte", "short", "integer", "long")]
    schema ="row_id string, " + ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in real.schema if f.name in names)

    def run(frame):
        points = _encoded(frame, names, discrete)
        k = -(-len(frame) // ratio)
        label, centres = _lloyd(points, k, iterations)
        if medoid:
            own = ((points - centres[label]) ** 2).sum(axis=1)
            nearest = frame.assign(_l=label, _d=own).sort_values(["_d", "row_id"]).drop_duplicates("_l")
            return nearest[["row_id", *names]].astype({"row_id": str})
        _, first, label = np.unique(label, return_index=True, return_inverse=True)
        groups = frame.groupby(label)
        out = {"row_id": frame["row_id"].to_numpy()[first].astype(str)}  # rows are in the order of their ids
        for c in names:
            out[c] = _majority(frame[c], label, len(first)) if c in discrete else groups[c].mean()
        import pandas as pd

        made = pd.DataFrame(out)
        for f in whole:  # by the Spark type: a column of integers with nulls comes as floats
            made[f] = made[f].astype("float64").round().astype("Int64")
        return made

    kept = real.select(F.col("row_id").cast("string").alias("row_id"), *names)
    return kept.withColumn("_bucket", F.floor(u01("row_id", seed, "bucket") * n)).groupBy("_bucket").applyInPandas(lambda f: run(f.drop(columns="_bucket").sort_values("row_id").reset_index(drop=True)), schema)


def _encoded(frame, names, discrete) -> np.ndarray:
    """Standard scores of numbers and 0/1 columns of classes, these at 1/sqrt(2)."""
    parts = []
    for c in names:
        if c in discrete:
            codes, values = frame[c].astype(str).factorize(sort=True)
            parts.append(np.eye(len(values))[codes] / 2**0.5)
        else:
            x = frame[c].astype(float)
            x = x.fillna(x.mean()).fillna(0.0)
            parts.append(((x - x.mean()) / (x.std(ddof=0) or 1.0)).to_numpy()[:, None])
    return np.concatenate(parts, axis=1)


def _majority(column, label: np.ndarray, groups: int):
    """Of each group the value that is there most often, of several the smallest; null where all are."""
    codes, values = column.factorize(sort=True)
    there = codes >= 0
    if not len(values):
        return np.full(groups, None, object)
    key, n = np.unique(label[there] * len(values) + codes[there], return_counts=True)
    group, code = key // len(values), key % len(values)
    order = np.lexsort((code, -n, group))
    at = order[np.unique(group[order], return_index=True)[1]]
    out = np.full(groups, None, object)
    out[group[at]] = np.asarray(values, object)[code[at]]
    return out


def _lloyd(points: np.ndarray, k: int, iterations: int):
    centres = points[:: max(1, len(points) // k)][:k].copy()
    label = None
    for _ in range(iterations):
        half, across = (centres**2).sum(1) / 2, centres.T
        before, label = label, np.concatenate([(half - part @ across).argmin(axis=1) for part in np.array_split(points, -(-len(points) // 256))])
        if before is not None and (before == label).all():
            break  # centres would stay as they are, and so would all that follows
        order = label.argsort(kind="stable")
        used, start, n = np.unique(label[order], return_index=True, return_counts=True)
        centres[used] = np.add.reduceat(points[order], start) / n[:, None]
    return label, centres


def assign_nearest(points: DataFrame, centres: DataFrame, names: list[str]) -> DataFrame:
    """Each point's nearest centre: row_id, cid, d (squared distance). Centres are broadcast: a step of plain K-means
    with few of them. Ties go to the smaller cid."""
    c = F.broadcast(centres.select("cid", *(F.col(n).alias(f"_c_{n}") for n in names)))
    d = sum(((F.col(n) - F.col(f"_c_{n}")) ** 2 for n in names), F.lit(0.0))
    return points.crossJoin(c).select("row_id", F.struct(F.round(d, 9).alias("d"), "cid").alias("x")).groupBy("row_id").agg(F.min("x").alias("x")).select("row_id", "x.cid", "x.d")


def update_centres(points: DataFrame, labels: DataFrame, names: list[str]) -> DataFrame:
    return points.join(labels.select("row_id", "cid"), "row_id").groupBy("cid").agg(*(F.round(F.avg(n), 9).alias(n) for n in names))


def lloyd(points: DataFrame, k: int, names: list[str], iterations: int = 3, seed: int = 42) -> DataFrame:
    """Centres (cid and the columns) after some rounds, from the k points of smallest hash. For a number of centres that is fixed and small."""
    first = points.withColumn("_u", u01("row_id", seed, "centre")).orderBy("_u", "row_id").limit(k)
    centres = first.withColumn("cid", F.row_number().over(W.orderBy("_u", "row_id"))).select("cid", *names)
    for _ in range(iterations):
        centres = update_centres(points, assign_nearest(points, centres, names), names)
    return centres
