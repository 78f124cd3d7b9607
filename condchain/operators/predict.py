"""In-context predictors: the conditional distribution of a column, read off labelled context rows.

None is fitted or trained beforehand. They stand in for a pre-trained network, which can be
plugged in by ``Hosted``. Each adds to the query rows a column ``dist``: for a discrete
column a struct of values and running totals, for a continuous one the quantile grid and the share of nulls.

``parents`` pairs a context column with the query column it is compared to; both hold cells.
``keys`` (trial, batch_id) must be equal for context to count for a query row.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from typing import Protocol

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from condchain.functions.encode import NULL, numbers
from condchain.sources.schema import ColumnSpec

Parents = list[tuple[str, str]]
MOST_CELLS = 200_000  # rows of a table of cells that may be broadcast


class Predictor(Protocol):
    def predict(self, context: DataFrame, query: DataFrame, parents: Parents, y: ColumnSpec, keys: list[str], cells: dict[str, int], levels: list[float]) -> DataFrame: ...


def class_table(context: DataFrame, by: list[str], y: str) -> DataFrame:
    """For each cell: struct dist (values in order, running totals), and n."""
    counts = context.groupBy(*by, F.coalesce(F.col(y).cast("string"), F.lit(NULL)).alias("_v")).agg(F.count("*").alias("_n"))
    return _cumulated(counts, by, "_n")


def _cumulated(counts: DataFrame, by: list[str], n: str) -> DataFrame:
    running = F.sum(n).over(W.partitionBy(*by).orderBy("_v").rowsBetween(W.unboundedPreceding, 0))
    sorted_ = F.array_sort(F.collect_list(F.struct("_v", F.col("_c").cast("double").alias("_c"))))
    rows = counts.withColumn("_c", running).groupBy(*by).agg(sorted_.alias("_a"), F.sum(n).alias("n"))
    return rows.select(*by, F.struct(F.col("_a._v").alias("values"), F.col("_a._c").alias("upto")).alias("dist"), "n")


def quantile_table(context: DataFrame, by: list[str], y: str, levels: list[float], exact: bool = True) -> DataFrame:
    """For each cell: struct dist (quantile grid, share of nulls), and n. Not exact: by mergeable summaries of bounded size."""
    x, at = F.col(y).cast("double"), numbers(levels)
    grid = F.percentile(x, at) if exact else F.percentile_approx(x, at, 1000)
    rows = context.groupBy(*by).agg(grid.alias("_g"), F.count("*").alias("n"), F.count(x).alias("_m"))
    return rows.select(*by, F.struct(F.array_sort("_g").alias("grid"), ((F.col("n") - F.col("_m")) / F.col("n")).alias("nulls")).alias("dist"), "n")


def table_for(context, by, y: ColumnSpec, levels, exact=True) -> DataFrame:
    return class_table(context, by, y.name) if y.discrete else quantile_table(context, by, y.name, levels, exact)


def lookup(query: DataFrame, table: DataFrame, on: list[tuple[str, str]], small: bool) -> DataFrame:
    """Left join on pairs (table column, query column). The table is broadcast only if it is known to be small."""
    named = table.select(*(F.col(t).alias(f"_k{i}") for i, (t, _) in enumerate(on)), *[c for c in table.columns if c not in {t for t, _ in on}])
    if small:
        named = F.broadcast(named)
    if not on:
        return query.crossJoin(named)  # one row
    cond = [F.col(q) == F.col(f"_k{i}") for i, (_, q) in enumerate(on)]
    return query.join(named, cond, "left").drop(*(f"_k{i}" for i in range(len(on))))


@dataclass(frozen=True)
class Cells:
    """Distribution of the rows in the same cell of the parents. Where fewer than ``min_support`` context
    rows are in it, the last parent is left out, and so on down to no parent. ``depth``: parents used at most."""

    depth: int | None = 3
    min_support: int = 20
    exact: bool = True

    def predict(self, context, query, parents, y, keys, cells, levels):
        parents = parents[:self.depth] if self.depth is not None else parents
        stop = 0 if self.min_support > 1 else len(parents)
        found = []
        for d in range(len(parents), stop - 1, -1):
            table = table_for(context, [*keys, *(p for p, _ in parents[:d])], y, levels, self.exact)
            if d:
                table = table.where(F.col("n") >= self.min_support)
            table = table.select(*keys, *(p for p, _ in parents[:d]), F.col("dist").alias(f"_d{d}"))
            size = 1
            for p, _ in parents[:d]:
                size *= cells.get(p, MOST_CELLS + 1)
            query = lookup(query, table, [(k, k) for k in keys] + parents[:d], size <= MOST_CELLS)
            found.append(f"_d{d}")
        return query.withColumn("dist", F.coalesce(*found)).drop(*found)


@dataclass(frozen=True)
class Marginal:
    """Ignores the parents."""

    exact: bool = True

    def predict(self, context, query, parents, y, keys, cells, levels):
        return lookup(query, table_for(context, keys, y, levels, self.exact).select(*keys, "dist"), [(k, k) for k in keys], True)


@dataclass(frozen=True)
class Factor:
    """Log-additive: prior and smoothed likelihoods of all parents. A continuous column goes by its own cells
    (context column ``<name>__c``), each with its grid."""

    smooth: float = 1.0

    def scores(self, context, query, parents, label: str, keys):
        """query with ``dist``: values and running totals of the normalised class scores."""
        prior = context.groupBy(*keys, F.col(label).alias("_v")).agg(F.count("*").alias("_n"))
        base = prior.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("_v", "_n"))).alias("_classes"))
        query = lookup(query, base, [(k, k) for k in keys], True)
        total = F.transform("_classes", lambda c: F.log(c["_n"].cast("double")))
        for i, (p, q) in enumerate(parents):
            both = context.groupBy(*keys, F.col(p).alias("_b"), F.col(label).alias("_v")).agg(F.count("*").alias("_n"))
            bins = context.groupBy(*keys).agg(F.count_distinct(p).cast("double").alias(f"_w{i}"))
            likely = both.groupBy(*keys, "_b").agg(F.map_from_entries(F.collect_list(F.struct("_v", "_n"))).alias(f"_m{i}"))
            query = lookup(query, likely, [(k, k) for k in keys] + [("_b", q)], True)
            query = lookup(query, bins, [(k, k) for k in keys], True)
            total = F.zip_with(total, F.transform("_classes", self._likelihood(i)), lambda x, z: x + z)
        query = query.withColumn("_s", total).withColumn("_e", F.transform("_s", lambda s: F.exp(s - F.array_max("_s"))))
        upto = F.transform("_e", lambda _, i: F.aggregate(F.slice("_e", 1, i + 1), F.lit(0.0), lambda a, x: a + x))
        drop = ["_classes", "_s", "_e", *(f"_{k}{i}" for i in range(len(parents)) for k in "mw")]
        return query.withColumn("dist", F.struct(F.col("_classes._v").alias("values"), upto.alias("upto"))).drop(*drop)

    def _likelihood(self, i: int) -> Callable[[Column], Column]:
        def ratio(c):
            seen = F.coalesce(F.try_element_at(F.col(f"_m{i}"), c["_v"]), F.lit(0)) if i >= 0 else None
            return F.log((seen + self.smooth) / (c["_n"] + self.smooth * F.col(f"_w{i}")))

        return ratio

    def predict(self, context, query, parents, y, keys, cells, levels):
        label = f"{y.name}__c"
        query = self.scores(context, query, parents, label, keys)
        if y.discrete:
            return query
        grids = quantile_table(context, [*keys, label], y.name, levels).select(*keys, label, "dist.grid")
        grids = grids.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct(label, "grid"))).alias("_grids"))
        query = lookup(query, grids, [(k, k) for k in keys], True)
        total, n = F.element_at("dist.upto", -1), len(levels)

        def at(p):  # the value at level p of the mixture of cells
            k = F.least(F.size(F.filter("dist.upto", lambda c: c <= p * total)) + 1, F.size("dist.upto"))
            low = F.when(k > 1, F.element_at("dist.upto", F.greatest(k - 1, F.lit(1)))).otherwise(0.0)
            inside = (p * total - low) / (F.element_at("dist.upto", k) - low)
            return F.element_at(F.element_at("_grids", F.element_at("dist.values", k)), F.least(F.floor(inside * n).cast("int") + 1, F.lit(n)))

        grid = F.transform(numbers(levels), at)
        grid = F.array_sort(F.filter(grid, lambda x: x.isNotNull()))
        return query.withColumn("_grid", grid).withColumn("dist", F.struct(F.col("_grid").alias("grid"), F.lit(0.0).alias("nulls"))).drop("_grids", "_grid")


@dataclass(frozen=True)
class Kernel:
    """Attention-like: weights exp(-distance / tau) over the ``top_k`` nearest context rows; distance: the share of parents
    whose cells differ. Every query row meets every context row of its keys (and, with ``block`` parents, of its cell of those),
    so it is for contexts of at most ``limit_rows`` rows, which is checked."""

    tau: float = 0.1
    top_k: int = 64
    block: int = 0
    limit_rows: int = 20_000

    def predict(self, context, query, parents, y, keys, cells, levels):
        on = [(k, k) for k in keys] + parents[:self.block]
        by = [c for c, _ in on]
        largest = (context.groupBy(*by) if by else context.groupBy()).count().agg(F.max("count")).first()[0] or 0
        if largest > self.limit_rows:
            raise ValueError(f"a context of {largest} rows; use batches or blocks of at most {self.limit_rows}")
        value = F.coalesce(F.col(y.name).cast("string"), F.lit(NULL)) if y.discrete else F.col(y.name).cast("double")
        own = [f"_b{i}" for i in range(len(on))] or ["_b"]
        ctx = context.select(*([F.col(c).alias(o) for c, o in zip(by, own)] or [F.lit(0).alias("_b")]), *(F.col(p).alias(f"_p{i}") for i, (p, _) in enumerate(parents)), value.alias("_y"), F.col("row_id").cast("string").alias("_r"))
        # Rows with the same keys and cells have the same distribution, so it is worked out once for them.
        names = list(dict.fromkeys([*keys, *(q for _, q in parents)]))
        asked = query.select(*names).distinct()
        dealt = asked.select("*", *([F.col(q).alias(o) for (_, q), o in zip(on, own)] or [F.lit(0).alias("_b")]))
        kind = "struct<values:array<string>,upto:array<double>>" if y.discrete else "struct<grid:array<double>,nulls:double>"
        schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in asked.schema)
        weigh = self._weighing([q for _, q in parents], names, y.discrete, levels)
        dist = dealt.groupBy(*own).cogroup(ctx.groupBy(*own)).applyInPandas(weigh, f"{schema}, dist {kind}")
        if not names:
            return query.crossJoin(F.broadcast(dist))
        return query.join(dist, names, "left").select(*query.columns, "dist")

    def _weighing(self, cells: list[str], names: list[str], discrete: bool, levels: list[float]) -> Callable:
        tau, top_k = self.tau, self.top_k

        def weigh(asked, ctx):
            import numpy as np
            import pandas as pd

            out, at = [], []
            ctx = ctx.sort_values("_r")
            if discrete:
                kinds, code = np.unique(ctx["_y"].to_numpy(object).astype(str), return_inverse=True)
            else:
                value = ctx["_y"].to_numpy(float)
            step = max(1, 2_000_000 // max(1, len(ctx)))
            for lo in range(0, len(asked) if len(ctx) else 0, step):
                some = asked.iloc[lo:lo + step]
                far = np.zeros((len(some), len(ctx)))
                for i, c in enumerate(cells):
                    far += some[c].to_numpy(object)[:, None] != ctx[f"_p{i}"].to_numpy(object)[None]
                far = np.round(far / max(1, len(cells)), 9)
                near = far.argsort(axis=1, kind="stable")[:, :top_k]
                weights = np.exp(-np.take_along_axis(far, near, axis=1) / tau)
                for k, (rows, w) in enumerate(zip(near, weights)):
                    if discrete:
                        sums, seen = np.bincount(code[rows], w, len(kinds)), np.bincount(code[rows], minlength=len(kinds)) > 0
                        out.append({"values": kinds[seen].tolist(), "upto": sums[seen].cumsum().tolist()})
                    else:
                        v = value[rows]
                        order = np.lexsort((rows, v))[:np.count_nonzero(~np.isnan(v))]  # nulls are last
                        if not len(order):
                            continue
                        upto = w[order].cumsum()
                        place = np.minimum(np.searchsorted(upto, np.array(levels) * upto[-1], side="right"), len(order) - 1)
                        out.append({"grid": np.sort(v[order][place]).tolist(), "nulls": 0.0})
                    at.append(lo + k)
            return asked.iloc[at][names].assign(dist=pd.Series(out, asked.index[at], dtype=object))

        return weigh


@dataclass(frozen=True)
class Hosted:
    """A pre-trained network supplied by the user: ``model(context, query, y, levels)`` gets the context's and a
    batch's parent columns as pandas frames (the context's column is ``_y``) and returns, for a discrete column,
    a frame of class probabilities, or for a continuous one an array of quantiles by row. The context is
    shipped once to each task; it must have at most ``limit_rows`` rows, which is checked. With keys, each batch has a context of its own
    and is one call, so its rows should be few, too."""

    model: Callable
    limit_rows: int = 100_000

    def predict(self, context, query, parents, y, keys, cells, levels):
        kind = "struct<values:array<string>,upto:array<double>>" if y.discrete else "struct<grid:array<double>,nulls:double>"
        schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in query.schema) + f", dist {kind}"
        if keys:
            return self._by_keys(context, query, parents, y, keys, levels, schema)
        ctx = context.select(*(F.col(p).alias(f"p{i}") for i, (p, _) in enumerate(parents)), F.col(y.name).alias("_y")).limit(self.limit_rows + 1).toPandas()
        if len(ctx) > self.limit_rows:
            raise ValueError(f"the context has more than {self.limit_rows} rows; use batches")
        asked = self._asking(y, [q for _, q in parents], levels)

        def run(frames):
            for frame in frames:
                yield asked(ctx, frame)

        return query.mapInPandas(run, schema)

    def _by_keys(self, context, query, parents, y, keys, levels, schema):
        asked, most = self._asking(y, [q for _, q in parents], levels), self.limit_rows
        ctx = context.select(*(F.col(k).alias(f"_k{k}") for k in keys), *(F.col(p).alias(f"p{i}") for i, (p, _) in enumerate(parents)), F.col(y.name).alias("_y"))
        drop = [f"_k{k}" for k in keys]

        def run(frame, own):
            if len(own) > most:
                raise ValueError(f"a batch's context has more than {most} rows; use more batches")
            return asked(own.drop(columns=drop), frame)

        return query.groupBy(*keys).cogroup(ctx.groupBy(*drop)).applyInPandas(run, schema)

    def _asking(self, y, names: list[str], levels) -> Callable:
        model, discrete = self.model, y.discrete

        def asked(ctx, frame):
            if not len(frame):
                return frame.assign(dist=None)
            got = model(ctx, frame[names].set_axis([f"p{i}" for i in range(len(names))], axis=1), y, levels)
            if discrete:
                values, upto = [str(c) for c in got.columns], got.to_numpy().cumsum(axis=1)
                dist = [{"values": values, "upto": row.tolist()} for row in upto]
            else:
                dist = [{"grid": sorted(row), "nulls": 0.0} for row in got.tolist()]
            return frame.assign(dist=dist)

        return asked


def mutual_information(context: DataFrame, names: list[str]) -> dict[tuple[str, str], float]:
    """Of every pair of columns' cells, from one aggregate over the table; a row for each pair comes to the driver."""
    rows = pair_information(context, names).collect()
    return {k: r.mi for r in rows for k in ((r.a, r.b), (r.b, r.a))}


def pair_information(context: DataFrame, names: list[str]) -> DataFrame:
    pairs = [F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.col(f"{a}__c").alias("x"), F.col(f"{b}__c").alias("y")) for i, a in enumerate(names) for b in names[i + 1:]]
    if not pairs:
        return context.sparkSession.createDataFrame([], "a string, b string, mi double")
    counts = context.select(F.inline(F.array(*pairs))).groupBy("a", "b", "x", "y").agg(F.count("*").alias("n"))
    over = lambda *by: F.sum("n").over(W.partitionBy("a", "b", *by))
    shares = counts.select("a", "b", "n", over().alias("t"), over("x").alias("nx"), over("y").alias("ny"))
    mi = F.sum(F.col("n") / F.col("t") * F.log(F.col("n").cast("double") * F.col("t") / (F.col("nx").cast("double") * F.col("ny"))))
    return shares.groupBy("a", "b").agg(F.round(mi, 9).alias("mi"))
