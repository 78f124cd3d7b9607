"""Chain synthesis: one column after another, each drawn for all rows at once.

The plan is composed on the driver: a column is a lookup of the rows' cells in a table
of conditional distributions and a draw that is a function of (row, column, seed). The context is
written when a chain is made, and the rows after every few columns; the last columns are lazy.
Trials and batches are keys of the same plan, so they run as one job. Batches have cuts of their own;
which parents are the most informative is still judged over all rows, where a predictor takes only a few of them.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.functions.encode import NULL, cell, draw_class, draw_quantile, edge_table, edges, interpolated, level_list
from condchain.functions.rng import u01
from condchain.operators.predict import Cells, Marginal, mutual_information
from condchain.operators.scale import assign_batches, coreset
from condchain.plans.order import Coreset, Split, resolve
from condchain.sources.io import written
from condchain.sources.schema import ColumnSpec, TableSpec

START = "__s0"


class Chain:
    """A context with its cells, ready to generate from."""

    def __init__(self, real: DataFrame, spec: TableSpec, predictor=None, levels: int = 100, placement: str = "left", seed: int = 42, bins: int = 16, draw: str = "sample", keys: list[str] | None = None, exact: bool = True, stride: int = 3):
        """``stride``: after so many columns the rows are written, so that no plan gets deep."""
        self.stride = stride
        self.spec, self.predictor, self.seed, self.draw = spec, predictor or Cells(), seed, draw
        self.levels, self.keys = level_list(levels, placement), keys or []
        if not exact and isinstance(self.predictor, (Cells, Marginal)):
            self.predictor = replace(self.predictor, exact=False)
        self.exact, self.bounds = exact, None
        numeric = [c.name for c in spec.columns if not c.discrete]
        if self.keys and numeric:  # batches know nothing of one another, so each has cuts of its own
            self.bounds = written(edge_table(real, list(spec.columns), self.keys, bins, exact))
            self.cuts = {n: F.col(f"{n}__e") for n in numeric}
            real = real.join(self.bounds, self.keys)
        else:
            self.cuts = edges(real, list(spec.columns), bins, exact)
        # All steps read this: written once, its plan is a scan, and each step reads its own few columns.
        self.context = written(real.select("row_id", *self.keys, *spec.names, *(self.cell_of(c.name).alias(f"{c.name}__c") for c in spec.columns)))
        self.cells = {f"{c.name}__c": bins + 2 if not c.discrete else spec.classes.get(c.name, 64) + 1 for c in spec.columns}
        self._mi = None

    def cell_of(self, name: str):
        return cell(F.col(name), self.spec[name], self.cuts.get(name))

    def parents_of(self, name: str, before: list[str]) -> list[tuple[str, str]]:
        """Earlier columns, the most informative first; where all are used anyway, in their order."""
        depth = getattr(self.predictor, "depth", None)
        if depth is not None and len(before) > 1:
            if self._mi is None:
                self._mi = mutual_information(self.context, self.spec.names)
            before = sorted(before, key=lambda b: (-self._mi.get((b, name), 0.0), b))
        return [(f"{b}__c", f"{b}__c") for b in before]

    def drawn(self, query: DataFrame, parents, name: str, out: str) -> DataFrame:
        y = self.spec[name]
        rows = self.predictor.predict(self.context, query, parents, y, self.keys, self.cells, self.levels)
        u = F.col("_u")
        rows = rows.withColumn("_u", u01("uid", self.seed, out))
        if y.discrete:
            value = draw_class(F.col("dist.values"), F.col("dist.upto"), u)
            if self.draw == "mode":
                value = _likeliest()
        else:
            value = F.round((interpolated if self.draw == "interpolate" else draw_quantile)(F.col("dist.grid"), u), 6)
            value = F.when(u01("uid", self.seed, out + "/null") < F.col("dist.nulls"), F.lit(None)).otherwise(value)
        return rows.withColumn(out, value).drop("dist", "_u").withColumn(f"{out}__c", cell(F.col(out), y, self.cuts.get(name)))

    def starter(self, query: DataFrame, name: str) -> DataFrame:
        """The throw-away column: values of the first condition drawn from the real column alone."""
        with_marginal = Chain.__new__(Chain)
        with_marginal.__dict__ = {**self.__dict__, "predictor": Marginal(exact=self.exact)}
        return with_marginal.drawn(query, [], name, START)

    def run(self, query: DataFrame, order: list[str], start: str, given: list[str] = ()) -> DataFrame:
        """``query`` has uid and the keys, and the columns ``given``, which aren't drawn."""
        if self.bounds is not None:
            query = query.join(self.bounds, self.keys)
        for g in given:
            query = query.withColumn(f"{g}__c", self.cell_of(g))
        done = list(given)
        todo = [n for n in order if n not in given]
        for name in todo:
            if not done:
                query = self.starter(query, start)
                if name == start:  # the starter is the first column itself
                    query = query.withColumnsRenamed({START: name, f"{START}__c": f"{name}__c"})
                else:
                    query = self.drawn(query, [(f"{start}__c", f"{START}__c")], name, name).drop(START, f"{START}__c")
            else:
                query = self.drawn(query, self.parents_of(name, done), name, name)
            done.append(name)
            if len(done) % self.stride == 0 and name != todo[-1]:
                query = written(query)
        return query

    def finish(self, rows: DataFrame) -> DataFrame:
        """Columns in the real table's order and types."""
        return rows.select("uid", *self.keys, *(_restored(c) for c in self.spec.columns))


def _likeliest():
    shares = F.transform(F.col("dist.values"), lambda v, i: F.struct((F.element_at("dist.upto", i + 1) - F.when(i > 0, F.element_at("dist.upto", F.greatest(i, F.lit(1)))).otherwise(0.0)).alias("p"), (-i).alias("i"), v.alias("v")))
    return F.array_max(shares)["v"]


def _restored(c: ColumnSpec):
    x = F.col(c.name)
    if c.discrete:
        return F.when(x != NULL, x).cast(c.type).alias(c.name)
    if c.type in ("int", "bigint", "smallint", "tinyint"):
        x = F.round(x)
    return x.cast(c.type).alias(c.name)


def generate(real: DataFrame, spec: TableSpec, *, rows: int | None = None, order: str = "in_order", predictor=None, levels: int = 100, placement: str = "left", seed: int = 42, scale: Split | Coreset | None = None, trials: int = 1, trial: int = 0, start: str = "last", given: dict | None = None, draw: str = "sample", bins: int = 16, exact: bool = True) -> DataFrame:
    """A synthetic table of the real one's schema, with uid and, where asked for, trial and batch_id.

    ``real`` has a row_id. Without ``rows`` there are as many synthetic rows as real ones, in each
    batch and trial. ``start``: ``last`` starts the chain from the column that comes last, ``target`` from the
    target. ``given``: columns with fixed values, which then come first. Nulls are a class of discrete columns; of
    continuous ones a share is drawn null. An empty table gives no rows. With permuted orders each trial is a
    plan of its own, since its steps differ; else all trials are one.
    """
    options = {"rows": rows, "predictor": predictor, "levels": levels, "placement": placement, "seed": seed, "scale": scale, "start": start, "given": given, "draw": draw, "bins": bins, "exact": exact}
    if trials > 1 and order != "in_order":
        out = None
        for k in range(trials):
            one = generate(real, spec, order=order, trial=k, **options).withColumn("trial", F.lit(k))
            out = one if out is None else out.unionByName(one)
        return out
    keys, source = [], real
    if isinstance(scale, Coreset):
        source = coreset(real, spec, scale, seed)
    query_source = real
    if isinstance(scale, Split):
        source = query_source = assign_batches(real, scale.batches, seed, scale.exact)
        keys.append("batch_id")
    if rows is not None:
        query = real.sparkSession.range(rows).select(F.col("id").cast("string").alias("uid"))
        if keys:
            query = query.withColumn("batch_id", (F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), "uid")), 1, 8), 16, 10).cast("long") % scale.batches).cast("int"))
    else:
        query = query_source.select(F.col("row_id").cast("string").alias("uid"), *keys)
    for name, value in (given or {}).items():
        query = query.withColumn(name, F.lit(value))
    if trials > 1:
        query = query.withColumn("trial", F.explode(F.sequence(F.lit(0), F.lit(trials - 1)))).withColumn("uid", F.concat_ws(":", "trial", "uid"))
    elif trial:
        query = query.withColumn("uid", F.concat_ws(":", F.lit(trial), "uid"))
    chain = Chain(source, spec, predictor, levels, placement, seed, bins, draw, keys, exact)
    steps = resolve(spec.names, spec.target, order, seed, trial)
    first = spec.target if start == "target" else steps[-1]
    made = chain.run(query, steps, first, list(given or {}))
    if trials > 1:
        chain.keys = [*keys, "trial"]
    return chain.finish(made)


def label_rows(real: DataFrame, spec: TableSpec, features: DataFrame, seed: int = 42, **options) -> DataFrame:
    """Rows with uid and features from elsewhere, with the target drawn for each."""
    chain = Chain(real, spec, seed=seed, **options)
    names = [n for n in spec.names if n != spec.target]
    made = chain.run(features.select(F.col("uid").cast("string").alias("uid"), *names), [*names, spec.target], spec.target, names)
    return chain.finish(made)


def impute(df: DataFrame, spec: TableSpec, seed: int = 42, **options) -> DataFrame:
    """The table with nulls filled, column after column, each drawn given the columns before it; other values stay."""
    chain = Chain(df, spec, seed=seed, **options)
    rows = df.select(F.col("row_id").cast("string").alias("uid"), *spec.names, *(chain.cell_of(n).alias(f"{n}__c") for n in spec.names))
    done: list[str] = []
    full = chain.context
    for name in spec.names:
        chain.context = full.where(F.col(name).isNotNull())
        new = f"{name}__new"  # each column has draws of its own
        made = chain.drawn(rows, chain.parents_of(name, done), name, new)
        rows = made.withColumn(name, F.coalesce(F.col(name).cast("string") if spec[name].discrete else F.col(name).cast("double"), new)).withColumn(f"{name}__c", chain.cell_of(name)).drop(new, f"{new}__c")
        done.append(name)
    return chain.finish(rows)


def redraw(real: DataFrame, spec: TableSpec, accept, rounds: int = 100, seed: int = 42, **options) -> DataFrame:
    """As many rows as ``generate`` makes, all of which meet the condition ``accept`` (a column): those that don't are drawn anew
    until they do. Raises if rows are left after ``rounds`` times, since the condition may be one that no row can meet."""
    out = left = None
    for k in range(rounds):
        made = generate(real, spec, seed=seed + k, **options)
        made = written(made if left is None else made.join(left, "uid", "left_semi"))
        good, left = made.where(accept), made.where(~F.coalesce(accept, F.lit(False))).select("uid")
        out = good if out is None else out.unionByName(good)
        if left.isEmpty():
            return out
    raise ValueError(f"rows are left that don't meet the condition after {rounds} rounds")


def joint_from_chain(real: DataFrame, names: list[str]) -> DataFrame:
    """Of each combination of values its share, counted, and as the product of its columns' conditional shares."""
    from pyspark.sql import Window as W

    cells = real.groupBy(*names).agg(F.count("*").alias("n"))
    total, product = F.sum("n").over(W.partitionBy()), F.lit(1.0)
    for j in range(len(names)):
        whole = F.sum("n").over(W.partitionBy(*names[:j]))
        product = product * F.sum("n").over(W.partitionBy(*names[:j + 1])) / whole
    return cells.select(*names, F.round(F.col("n") / total, 9).alias("joint"), F.round(product, 9).alias("product"))


__all__ = ["Chain", "generate", "impute", "joint_from_chain", "label_rows", "redraw"]
