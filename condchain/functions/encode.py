"""Cells that columns are conditioned on, and draws from what a predictor says."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from condchain.sources.schema import ColumnSpec

def numbers(values: list[float]) -> Column:
    """A constant array of doubles."""
    return F.expr(f"array({', '.join(f'{float(v)!r}D' for v in values)})")


NULL = "∅"  # the class that a null is


def edges(df: DataFrame, columns: list[ColumnSpec], bins: int = 16, exact: bool = True) -> dict[str, list[float]]:
    """Inner quantiles of the continuous columns, one aggregate for all of them; a fixed number of values a column."""
    names = [c.name for c in columns if not c.discrete]
    if not names:
        return {}
    at = [k / bins for k in range(1, bins)]
    f = (lambda c: F.percentile(c, numbers(at))) if exact else (lambda c: F.percentile_approx(c, at, 10_000))
    row = df.agg(*(f(F.col(n).cast("double")).alias(n) for n in names)).first()
    return {n: sorted({round(x, 6) for x in row[n] or []}) for n in names}


def edge_table(df: DataFrame, columns: list[ColumnSpec], keys: list[str], bins: int = 16, exact: bool = True) -> DataFrame:
    """The same of each group of the keys by itself: a row for each, with an array ``<name>__e`` for each continuous column."""
    at = [k / bins for k in range(1, bins)]
    f = (lambda c: F.percentile(c, numbers(at))) if exact else (lambda c: F.percentile_approx(c, at, 10_000))
    return df.groupBy(*keys).agg(*(F.array_sort(F.array_distinct(F.transform(f(F.col(c.name).cast("double")), lambda e: F.round(e, 6)))).alias(f"{c.name}__e") for c in columns if not c.discrete))


def cell(column: Column, spec: ColumnSpec, cuts: list[float] | Column | None = None) -> Column:
    """The cell of a value as text: the class, or the number of cuts that are at most the value. Cuts: constants, or a column of arrays."""
    if spec.discrete:
        return F.coalesce(column.cast("string"), F.lit(NULL))
    if isinstance(cuts, list) and not cuts or cuts is None:
        return F.when(column.isNull(), NULL).otherwise("0")
    x = column.cast("double")
    n = F.size(F.filter(F.coalesce(cuts, F.array().cast("array<double>")) if isinstance(cuts, Column) else numbers(cuts), lambda e: e <= x))
    return F.coalesce(F.when(x.isNotNull(), n.cast("string")), F.lit(NULL))


def draw_class(values: Column, upto: Column, u: Column) -> Column:
    """The class whose share of [0, total) holds u * total; ``upto`` are running totals, the last one all."""
    at = F.element_at(upto, -1) * u
    return F.element_at(values, F.least(F.size(F.filter(upto, lambda c: c <= at)) + 1, F.size(values)))


def draw_quantile(grid: Column, u: Column) -> Column:
    """One of the grid's values, each as likely."""
    return F.element_at(grid, F.least(F.floor(u * F.size(grid)).cast("int") + 1, F.size(grid)))


def interpolated(grid: Column, u: Column) -> Column:
    """The value at level u, between the grid's neighbours; what drawing from ever finer grids approaches."""
    n = F.size(grid)
    at = u * (n - 1)
    i = F.least(F.floor(at).cast("int") + 1, n)
    low, high = F.element_at(grid, i), F.element_at(grid, F.least(i + 1, n))
    return low + (high - low) * (at - F.floor(at))


def level_list(levels: int, placement: str = "left") -> list[float]:
    return [(i + (0.5 if placement == "mid" else 0.0)) / levels for i in range(levels)]
