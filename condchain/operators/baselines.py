"""Generators to compare with: rank-correlated Gaussian, independent columns, uniform rows."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from condchain.functions.encode import NULL, draw_class, draw_quantile, level_list, numbers
from condchain.functions.normal import norm_cdf, norm_ppf
from condchain.functions.rng import normal, u01
from condchain.operators.chain import _restored, generate
from condchain.operators.predict import Marginal, class_table
from condchain.sources.schema import TableSpec


def normal_scores(real: DataFrame, names: list[str], slices: int = 0) -> DataFrame:
    """row_id and each column's normal score: the inverse normal of (rank - 1/2) / n, ties by row_id."""
    out = real.select("row_id", *names)
    n = F.count("*").over(W.partitionBy())
    for c in names:
        rank = F.row_number().over(W.orderBy(F.col(c), F.col("row_id")))
        out = out.withColumn(f"z_{c}", F.round(norm_ppf((rank - 0.5) / n), 6))
    return out.select("row_id", *(f"z_{c}" for c in names))


def _scored(real: DataFrame, spec: TableSpec, cuts: dict[str, list[float]], orders: dict[str, DataFrame]) -> DataFrame:
    """Normal scores from fixed-size summaries instead of ranks: a number's place among its quantiles,
    a class's middle in the running shares. No row needs a window over the table."""
    rows = real
    for c in spec.columns:
        if c.discrete:
            rows = rows.join(F.broadcast(orders[c.name]), F.coalesce(F.col(c.name).cast("string"), F.lit(NULL)) == F.col(f"_v_{c.name}"), "left")
            p = F.col(f"_m_{c.name}")
        else:
            q = cuts[c.name]
            p = (F.size(F.filter(numbers(q), lambda e: e <= F.col(c.name).cast("double"))) + 0.5) / (len(q) + 1)
        rows = rows.withColumn(f"z_{c.name}", norm_ppf(F.coalesce(p, F.lit(0.5))))
    return rows


def gaussian_dependence(real: DataFrame, spec: TableSpec, seed: int = 42, levels: int = 100) -> DataFrame:
    """Normal scores of all columns, their correlations (a small matrix, decomposed on the driver), correlated
    normals by row and the columns' inverse marginals. As many rows as the real table, with uid."""
    names = spec.names
    numeric = [c.name for c in spec.columns if not c.discrete]
    at = level_list(levels)
    row = real.agg(*(F.percentile(F.col(n).cast("double"), numbers(at)).alias(n) for n in numeric)).first() if numeric else {}
    cuts = {n: sorted(set(row[n])) for n in numeric}
    orders = {}
    for c in spec.columns:
        if c.discrete:  # a row for each class
            t = real.groupBy(F.coalesce(F.col(c.name).cast("string"), F.lit(NULL)).alias(f"_v_{c.name}")).agg(F.count("*").alias("_n"))
            upto = F.sum("_n").over(W.orderBy(f"_v_{c.name}"))
            orders[c.name] = t.select(f"_v_{c.name}", ((upto - F.col("_n") / 2) / F.sum("_n").over(W.partitionBy())).alias(f"_m_{c.name}"))
    scored = _scored(real, spec, cuts, orders)
    pairs = [(a, b) for i, a in enumerate(names) for b in names[:i]]
    corr = scored.agg(*(F.try_divide(F.covar_pop(f"z_{a}", f"z_{b}"), F.stddev_pop(f"z_{a}") * F.stddev_pop(f"z_{b}")).alias(f"{a}|{b}") for a, b in pairs)).first() if pairs else {}
    matrix = np.eye(len(names))
    for a, b in pairs:
        i, j = names.index(a), names.index(b)
        matrix[i, j] = matrix[j, i] = corr[f"{a}|{b}"] if corr[f"{a}|{b}"] is not None and np.isfinite(corr[f"{a}|{b}"]) else 0.0
    values, vectors = np.linalg.eigh(matrix)
    lower = np.linalg.cholesky(vectors @ np.diag(values.clip(1e-6)) @ vectors.T)
    rows = real.select(F.col("row_id").cast("string").alias("uid")).withColumns({f"g_{n}": normal("uid", seed, f"gauss/{n}") for n in names})
    for i, c in enumerate(spec.columns):
        z = sum((F.col(f"g_{names[j]}") * float(lower[i, j] / np.sqrt((lower[i] ** 2).sum())) for j in range(i + 1)), F.lit(0.0))
        rows = rows.withColumn(f"u_{c.name}", norm_cdf(z))
    for c in spec.columns:
        if c.discrete:
            rows = rows.crossJoin(F.broadcast(class_table(real, [], c.name).select(F.col("dist").alias("_d"))))
            rows = rows.withColumn(c.name, draw_class(F.col("_d.values"), F.col("_d.upto"), F.col(f"u_{c.name}"))).drop("_d")
        else:
            rows = rows.withColumn(c.name, F.round(draw_quantile(numbers(sorted(row[c.name])), F.col(f"u_{c.name}")), 6))
    return rows.select("uid", *(_restored(c) for c in spec.columns))


def independent(real: DataFrame, spec: TableSpec, **options) -> DataFrame:
    """Every column drawn from its own distribution alone."""
    return generate(real, spec, predictor=Marginal(), **options)


def uniform_rows(real: DataFrame, spec: TableSpec, rows: int, seed: int = 42) -> DataFrame:
    """Rows uniform over each column's classes or range."""
    out = real.sparkSession.range(rows).select(F.col("id").cast("string").alias("uid"))
    for c in spec.columns:
        u = u01("uid", seed, f"uniform/{c.name}")
        if c.discrete:
            classes = real.agg(F.array_sort(F.collect_set(F.coalesce(F.col(c.name).cast("string"), F.lit(NULL)))).alias("_c"))
            out = out.crossJoin(F.broadcast(classes)).withColumn(c.name, F.element_at("_c", F.floor(u * F.size("_c")).cast("int") + 1)).drop("_c")
        else:
            ends = real.agg(F.min(F.col(c.name).cast("double")).alias("_lo"), F.max(F.col(c.name).cast("double")).alias("_hi"))
            out = out.crossJoin(F.broadcast(ends)).withColumn(c.name, F.round(F.col("_lo") + u * (F.col("_hi") - F.col("_lo")), 6)).drop("_lo", "_hi")
    return out.select("uid", *(_restored(c) for c in spec.columns))


__all__ = ["gaussian_dependence", "independent", "normal_scores", "uniform_rows"]
