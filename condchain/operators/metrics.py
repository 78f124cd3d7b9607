"""Measures of synthetic tables: utility, shapes of columns, trends of pairs, privacy."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from condchain.sources.schema import TableSpec


def balanced_accuracy(rows: DataFrame, y: str, predicted: str, by: list[str] = ()) -> DataFrame:
    """Mean over the classes of the share of a class's rows that are predicted right."""
    recall = rows.groupBy(*by, y).agg(F.avg((F.col(y) == F.col(predicted)).cast("double")).alias("r"))
    return recall.groupBy(*by).agg(F.round(F.avg("r"), 9).alias("balanced_accuracy"))


def confusion(rows: DataFrame, y: str, predicted: str) -> DataFrame:
    counts = rows.groupBy(F.col(y).alias("actual"), F.col(predicted).alias("predicted")).agg(F.count("*").alias("n"))
    return counts.withColumn("share", F.round(F.col("n") / F.sum("n").over(W.partitionBy("actual")), 9))


def shape_numeric(real: DataFrame, syn: DataFrame, names: list[str]) -> DataFrame:
    """(column, score): one less the largest gap between the two distribution functions. All columns in one job."""
    def long(df, side):
        return df.select(F.inline(F.array(*(F.struct(F.lit(n).alias("column"), F.col(n).cast("double").alias("x")) for n in names)))).where("x is not null").select("column", "x", F.lit(side).alias("s"))

    steps = long(real, 1).unionAll(long(syn, 0)).groupBy("column", "x").agg(F.sum("s").alias("r"), F.sum(1 - F.col("s")).alias("q"))
    upto = W.partitionBy("column").orderBy("x").rowsBetween(W.unboundedPreceding, 0)
    whole = W.partitionBy("column")
    gap = F.abs(F.sum("r").over(upto) / F.sum("r").over(whole) - F.sum("q").over(upto) / F.sum("q").over(whole))
    return steps.withColumn("gap", gap).groupBy("column").agg(F.round(1 - F.max("gap"), 9).alias("score"))


def _shares(df: DataFrame, names: list[str], n: str, pairs=None) -> DataFrame:
    if pairs is None:
        items = [F.struct(F.lit(c).alias("column"), F.coalesce(F.col(c).cast("string"), F.lit("∅")).alias("v")) for c in names]
    else:
        items = [F.struct(F.lit(f"{a}|{b}").alias("column"), F.concat_ws("|", *(F.coalesce(F.col(c).cast("string"), F.lit("∅")) for c in (a, b))).alias("v")) for a, b in pairs]
    counts = df.select(F.inline(F.array(*items))).groupBy("column", "v").agg(F.count("*").alias(n))
    return counts.select("column", "v", (F.col(n) / F.sum(n).over(W.partitionBy("column"))).alias(n))


def shape_categorical(real: DataFrame, syn: DataFrame, names: list[str], pairs=None) -> DataFrame:
    """(column, score): one less half the summed differences of the classes' shares; with ``pairs``, of the pairs' of classes."""
    both = _shares(real, names, "p", pairs).join(_shares(syn, names, "q", pairs), ["column", "v"], "full")
    return both.groupBy("column").agg(F.round(1 - F.sum(F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("q", F.lit(0.0)))) / 2, 9).alias("score"))


def shape_score(real: DataFrame, syn: DataFrame, spec: TableSpec) -> DataFrame:
    """Scores of all columns; their mean is the table's."""
    discrete = [c.name for c in spec.columns if c.discrete]
    numeric = [c.name for c in spec.columns if not c.discrete]
    parts = ([shape_categorical(real, syn, discrete)] if discrete else []) + ([shape_numeric(real, syn, numeric)] if numeric else [])
    return reduce(DataFrame.unionAll, parts)


def pair_numeric(real: DataFrame, syn: DataFrame, pairs: list[tuple[str, str]]) -> DataFrame:
    """(column, score): one less half the difference of the correlations. One aggregate for each table."""
    def all_of(df, name):
        row = df.agg(*(F.corr(F.col(a).cast("double"), F.col(b).cast("double")).alias(f"{a}|{b}") for a, b in pairs))
        return row.select(F.inline(F.array(*(F.struct(F.lit(f"{a}|{b}").alias("column"), F.col(f"`{a}|{b}`").alias(name)) for a, b in pairs))))

    return all_of(real, "r").join(all_of(syn, "s"), "column").select("column", F.round(1 - F.abs(F.col("r") - F.col("s")) / 2, 9).alias("score"))


def binned(df: DataFrame, ranges: dict[str, tuple[float, float]], bins: int = 10) -> DataFrame:
    """Continuous columns as numbers of equal-width bins of the real range, 0 and bins + 1 beyond it."""
    def place(n, lo, hi):
        width = (hi - lo) / bins or 1.0
        k = F.floor((F.col(n).cast("double") - lo) / width).cast("int") + 1
        return F.least(F.greatest(F.when(F.col(n) == hi, bins).otherwise(k), F.lit(0)), F.lit(bins + 1))

    return df.select(*(place(c, *ranges[c]).alias(c) if c in ranges else F.col(c) for c in df.columns))


def ranges_of(real: DataFrame, names: list[str]) -> dict[str, tuple[float, float]]:
    if not names:
        return {}
    row = real.agg(*(f(F.col(n).cast("double")).alias(f"{k}{n}") for n in names for k, f in (("<", F.min), (">", F.max)))).first()
    return {n: (row[f"<{n}"], row[f">{n}"]) for n in names}


def pair_score(real: DataFrame, syn: DataFrame, spec: TableSpec, bins: int = 10) -> DataFrame:
    """Scores of all pairs of columns: correlations of numeric pairs, contingency tables of the others, binned where mixed."""
    names, discrete = spec.names, {c.name for c in spec.columns if c.discrete}
    pairs = [(a, b) for i, a in enumerate(names) for b in names[i + 1:]]
    numeric = [p for p in pairs if not discrete & {*p}]
    rest = [p for p in pairs if discrete & {*p}]
    cut = ranges_of(real, [n for n in names if n not in discrete])
    parts = ([pair_numeric(real, syn, numeric)] if numeric else []) + ([shape_categorical(binned(real, cut, bins), binned(syn, cut, bins), [], rest)] if rest else [])
    return reduce(DataFrame.unionAll, parts)


def row_distance(spec: TableSpec, ranges: dict[str, tuple[float, float]], left: str = "a", right: str = "b") -> Column:
    """Mean over columns: of numbers the difference as a share of the real range, at most 1; of classes 0 or 1. A null differs from all but a null."""
    total = F.lit(0.0)
    for c in spec.columns:
        x, y = F.col(f"{left}.{c.name}"), F.col(f"{right}.{c.name}")
        if c.discrete:
            d = F.when(x.eqNullSafe(y), 0.0).otherwise(1.0)
        else:
            lo, hi = ranges[c.name]
            d = F.when(x.isNull() & y.isNull(), 0.0).when(x.isNull() | y.isNull(), 1.0).otherwise(F.least(F.abs(x.cast("double") - y.cast("double")) / ((hi - lo) or 1.0), F.lit(1.0)))
        total = total + d
    return F.round(total / len(spec.columns), 9)


def closest_record(syn: DataFrame, reference: DataFrame, spec: TableSpec, ranges, ident: str = "uid", most_reference: int = 40_000) -> DataFrame:
    """(ident, distance) to the nearest reference row, exact. Distinct reference rows are dealt into tiles of about
    ``most_reference`` rows, and those that are too far away to matter aren't compared (see ``condchain.operators.closest``)."""
    from condchain.operators.closest import closest

    return closest(syn, reference, spec, ranges, ident, most_reference)


def dcr_baseline(syn_distances: DataFrame, random_distances: DataFrame) -> DataFrame:
    """min(1, median distance of synthetic rows / that of random rows)."""
    a = syn_distances.agg(F.percentile("distance", F.lit(0.5)).alias("a"))
    b = random_distances.agg(F.percentile("distance", F.lit(0.5)).alias("b"))
    return a.crossJoin(b).select(F.round(F.least(F.lit(1.0), F.when(F.col("b") > 0, F.col("a") / F.col("b")).otherwise(1.0)), 9).alias("score"))


def dcr_overfit(to_train: DataFrame, to_holdout: DataFrame, ident: str = "uid") -> DataFrame:
    """min(1, 2 (1 - share)) of the rows closer to training than to held-out rows; equal is not closer."""
    both = to_train.withColumnRenamed("distance", "t").join(to_holdout.withColumnRenamed("distance", "h"), ident)
    return both.agg(F.avg((F.col("t") < F.col("h")).cast("double")).alias("share")).select(F.round("share", 9).alias("share"), F.round(F.least(F.lit(1.0), 2 * (1 - F.col("share"))), 9).alias("score"))


def copy_rate(real: DataFrame, syn: DataFrame, names: list[str]) -> DataFrame:
    """Share of synthetic rows that are real rows exactly, and of those that repeat another synthetic row."""
    key = F.md5(F.concat_ws("|", *(F.coalesce(F.col(n).cast("string"), F.lit("∅")) for n in names)))
    have, known = syn.select(key.alias("k")), real.select(key.alias("k")).distinct().withColumn("hit", F.lit(1))
    groups = have.groupBy("k").agg(F.count("*").alias("n")).join(known, "k", "left")
    n = F.sum("n")
    return groups.agg(F.round(F.sum(F.when(F.col("hit") == 1, F.col("n")).otherwise(0)) / n, 9).alias("copies"), F.round((n - F.count("*")) / n, 9).alias("repeats"))


def coverage(real: DataFrame, syn: DataFrame, names: list[str]) -> DataFrame:
    """(column, share of the real classes that occur)."""
    def distinct(df):
        return df.select(F.inline(F.array(*(F.struct(F.lit(n).alias("column"), F.col(n).cast("string").alias("v")) for n in names)))).where("v is not null").distinct()

    seen = distinct(syn).withColumn("s", F.lit(1))
    return distinct(real).join(seen, ["column", "v"], "left").groupBy("column").agg(F.round(F.avg(F.coalesce("s", F.lit(0)).cast("double")), 9).alias("coverage"))


def collapsed(scores: DataFrame, eps: float = 0.02) -> DataFrame:
    return scores.where(F.abs(F.col("balanced_accuracy") - 0.5) <= eps)


def summarise(metrics: DataFrame, original: str = "original") -> DataFrame:
    """Means over trials and then datasets of (dataset, generator, trial, metric, value), with the best synthetic generator marked."""
    one = metrics.groupBy("dataset", "generator", "metric").agg(F.avg("value").alias("value"))
    mean = one.groupBy("generator", "metric").agg(F.round(F.avg("value"), 9).alias("mean"))
    rank = F.rank().over(W.partitionBy("metric", F.col("generator") == original).orderBy(F.desc("mean")))
    return mean.withColumn("best", (rank == 1) & (F.col("generator") != original))


def timed(df: DataFrame) -> tuple[float, int]:
    """(seconds, rows) of computing a table in full and storing it nowhere."""
    from pyspark.sql import Observation

    seen, began = Observation(), time.perf_counter()
    df.observe(seen, F.count(F.lit(1)).alias("n")).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began, seen.get["n"]


def boosted_tree_predictions(train: DataFrame, test: DataFrame, spec: TableSpec, trees: int = 20, depth: int = 4) -> DataFrame:
    """Test rows with y and predicted, by gradient-boosted trees fitted on the training rows."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import GBTClassifier
    from pyspark.ml.feature import StringIndexer, VectorAssembler

    features = [c for c in spec.columns if c.name != spec.target]
    texts = [c.name for c in features if c.discrete]
    cast = lambda df: df.select(*(F.coalesce(F.col(c.name).cast("string"), F.lit("∅")).alias(c.name) if c.discrete else F.coalesce(F.col(c.name).cast("double"), F.lit(0.0)).alias(c.name) for c in features), F.col(spec.target).cast("double").alias("_y"))
    stages = [StringIndexer(inputCols=texts, outputCols=[f"{t}__i" for t in texts], handleInvalid="keep")] if texts else []
    stages += [VectorAssembler(inputCols=[f"{c.name}__i" if c.discrete else c.name for c in features], outputCol="_f"), GBTClassifier(featuresCol="_f", labelCol="_y", maxIter=trees, maxDepth=depth, maxBins=64, seed=1)]
    model = Pipeline(stages=stages).fit(cast(train))
    return model.transform(cast(test)).select(F.col("_y").cast("int").alias("y"), F.col("prediction").cast("int").alias("predicted"))


def in_context_predictions(context: DataFrame, query: DataFrame, spec: TableSpec, predictor=None) -> DataFrame:
    """Query rows with y and predicted, the likeliest class given all features, read off the context (rows with row_id) at once."""
    from condchain.operators.chain import Chain, _likeliest
    from condchain.operators.predict import Factor

    chain = Chain(context, spec, predictor or Factor())
    features = [n for n in spec.names if n != spec.target]
    rows = query.select(F.col("row_id").cast("string").alias("uid"), F.col(spec.target).alias("y"), *features).withColumns({f"{n}__c": chain.cell_of(n) for n in features})
    made = chain.predictor.predict(chain.context, rows, [(f"{n}__c", f"{n}__c") for n in features], spec[spec.target], [], chain.cells, chain.levels)
    return made.select("uid", "y", _likeliest().cast("int").alias("predicted"))
