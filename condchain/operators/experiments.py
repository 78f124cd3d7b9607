"""The experiments: generators on tasks, scored on held-out real rows, as long tables of (dataset, generator, trial, metric, value).

A cell of a grid is a dataset, a generator and a trial; the driver goes through the cells, of which there are few, and
each is a set of Spark jobs over whole tables. ``original`` is the real training rows themselves.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condchain.operators import metrics as M
from condchain.operators.baselines import gaussian_dependence, independent, uniform_rows
from condchain.operators.chain import generate
from condchain.operators.trained import Adversarial, Autoencoder, Diffusion, trained
from condchain.plans.order import Coreset, Split
from condchain.sources.io import written
from condchain.sources.schema import TableSpec
from condchain.sources.tasks import TASKS, holdout, spec_of

LONG = "dataset string, generator string, trial int, metric string, value double"

#: Generators by name: (real training rows, spec, seed) -> synthetic rows with uid.
GENERATORS: dict[str, Callable[[DataFrame, TableSpec, int], DataFrame]] = {
    "original": lambda real, spec, seed: real.withColumn("uid", F.col("row_id").cast("string")).drop("row_id"),
    "gaussian": lambda real, spec, seed: gaussian_dependence(real, spec, seed),
    "diffusion": lambda real, spec, seed: trained(real, spec, Diffusion(), seed=seed),
    "adversarial": lambda real, spec, seed: trained(real, spec, Adversarial(), seed=seed),
    "autoencoder": lambda real, spec, seed: trained(real, spec, Autoencoder(), seed=seed),
    "chain": lambda real, spec, seed: generate(real, spec, seed=seed),
    "independent": lambda real, spec, seed: independent(real, spec, seed=seed),
}

SCALES = {"full": None, "split_3": Split(3), "split_10": Split(10), "coreset_3": Coreset(3), "coreset_10": Coreset(10)}
ORDERS = ("in_order", "target_last", "full_random")


def task_rows(spark: SparkSession, sf_dir: str, task: str) -> tuple[DataFrame, DataFrame, TableSpec]:
    """(training rows, held-out rows, spec) of a task, written once."""
    df = TASKS[task][0](spark, sf_dir)
    train, test = holdout(df)
    return written(train), written(test), spec_of(df, task)


def utility(made: DataFrame, test: DataFrame, spec: TableSpec, classifiers: Iterable[str] = ("trees", "in_context")) -> dict[str, float]:
    """Balanced accuracy on real held-out rows of classifiers that learn from ``made``. One class only in ``made`` gives 0.5."""
    out = {}
    rows = made.where(F.col(spec.target).isNotNull()).withColumn("row_id", F.col("uid"))
    if rows.select(spec.target).distinct().limit(2).count() < 2:
        return {c: 0.5 for c in classifiers}
    for c in classifiers:
        said = M.boosted_tree_predictions(rows, test, spec, trees=8) if c == "trees" else M.in_context_predictions(rows, test, spec)
        out[c] = M.balanced_accuracy(said, "y", "predicted").first()[0]
    return out


def similarity(real: DataFrame, made: DataFrame, spec: TableSpec) -> dict[str, float]:
    """Mean scores of the columns' shapes and of the pairs' trends."""
    mean = lambda scores: scores.agg(F.avg("score")).first()[0]
    return {"shape": mean(M.shape_score(real, made, spec)), "pair": mean(M.pair_score(real, made, spec))}


def yardstick(real: DataFrame, spec: TableSpec, seed: int = 42) -> tuple:
    """What ``privacy`` compares with and no generator changes: (ranges, distances of uniform rows, two halves of the real rows), the tables written once."""
    ranges = M.ranges_of(real, [c.name for c in spec.columns if not c.discrete])
    halves = holdout(real, 0.5, seed + 1)
    return ranges, written(M.closest_record(uniform_rows(real, spec, real.count(), seed), real, spec, ranges)), [written(h) for h in halves]


def privacy(real: DataFrame, made: DataFrame, spec: TableSpec, seed: int = 42, against: tuple | None = None) -> dict[str, float]:
    """Distances to the closest record against those of uniform rows, and of the training half against the other half. ``against`` is made by ``yardstick``."""
    ranges, random, halves = against or yardstick(real, spec, seed)
    near = lambda to: M.closest_record(made, to, spec, ranges)
    return {"dcr_baseline": M.dcr_baseline(near(real), random).first()["score"], "dcr_overfit": M.dcr_overfit(near(halves[0]), near(halves[1])).first()["score"]}


def utility_grid(spark: SparkSession, sf_dir: str, tasks: Iterable[str] = tuple(TASKS), generators: Iterable[str] = tuple(GENERATORS), trials: int = 3, classifiers: Iterable[str] = ("trees", "in_context"), measures: Iterable[str] = ("utility",)) -> DataFrame:
    """Every generator on every task. ``measures``: utility, similarity, privacy."""
    rows = []
    for task in tasks:
        train, test, spec = task_rows(spark, sf_dir, task)
        against = yardstick(train, spec) if "privacy" in measures else None
        for name in generators:
            for trial in range(1 if name == "original" else trials):
                made = written(GENERATORS[name](train, spec, 42 + trial))
                found = utility(made, test, spec, classifiers) if "utility" in measures else {}
                if name != "original":
                    found |= similarity(train, made, spec) if "similarity" in measures else {}
                    found |= privacy(train, made, spec, against=against) if "privacy" in measures else {}
                rows += [(task, name, trial, k, float(v)) for k, v in found.items()]
    return spark.createDataFrame(rows, LONG)


def variant_grid(spark: SparkSession, sf_dir: str, variants: dict[str, dict], tasks: Iterable[str] = tuple(TASKS), trials: int = 3, classifiers: Iterable[str] = ("trees",)) -> DataFrame:
    """The chain with options, by name, on every task: how scale and order change its utility."""
    rows = []
    for task in tasks:
        train, test, spec = task_rows(spark, sf_dir, task)
        for name, options in variants.items():
            for trial in range(trials):
                made = written(generate(train, spec, seed=42 + trial, trial=trial, **options).drop("batch_id"))
                rows += [(task, name, trial, k, float(v)) for k, v in utility(made, test, spec, classifiers).items()]
    return spark.createDataFrame(rows, LONG)


def scale_grid(spark, sf_dir, **options) -> DataFrame:
    return variant_grid(spark, sf_dir, {k: {"scale": v} for k, v in SCALES.items()}, **options)


def order_grid(spark, sf_dir, classifiers=("trees", "in_context"), **options) -> DataFrame:
    return variant_grid(spark, sf_dir, {k: {"order": k} for k in ORDERS}, classifiers=classifiers, **options)


def change_against(grid: DataFrame, base: str) -> DataFrame:
    """(dataset, generator, metric, mean, change): means over trials less those of the generator ``base``."""
    mean = grid.groupBy("dataset", "generator", "metric").agg(F.avg("value").alias("mean"))
    first = mean.where(F.col("generator") == base).select("dataset", "metric", F.col("mean").alias("of_base"))
    return mean.join(F.broadcast(first), ["dataset", "metric"]).select("dataset", "generator", "metric", F.round("mean", 9).alias("mean"), F.round(F.col("mean") - F.col("of_base"), 9).alias("change"))


def throughput(spark: SparkSession, real: DataFrame, spec: TableSpec, generators: Iterable[str] = tuple(GENERATORS), sizes: Iterable[int] = ()) -> DataFrame:
    """(generator, rows, seconds, rows_a_second) of making a table as large as the training table, training included; for each
    size that many training rows of smallest id, and all rows if no size is given."""
    out = []
    for size in [*sizes] or [None]:
        part = written(real if size is None else real.orderBy("row_id").limit(size))
        for name in generators:
            began = time.perf_counter()
            made = GENERATORS[name](part, spec, 42)
            _, n = M.timed(made)
            seconds = time.perf_counter() - began
            out.append((name, n, seconds, n / max(seconds, 1e-9)))
    return spark.createDataFrame(out, "generator string, rows long, seconds double, rows_a_second double")


def speed_ratio(times: DataFrame, base: str = "chain") -> DataFrame:
    """(generator, rows, ratio): how many times as many rows a second ``base`` makes."""
    own = times.where(F.col("generator") == base).select("rows", F.col("rows_a_second").alias("of_base"))
    return times.where(F.col("generator") != base).join(own, "rows").select("generator", "rows", F.round(F.col("of_base") / F.col("rows_a_second"), 6).alias("ratio"))


__all__ = ["GENERATORS", "ORDERS", "SCALES", "change_against", "order_grid", "privacy", "scale_grid", "similarity", "speed_ratio", "task_rows", "throughput", "utility", "utility_grid", "variant_grid", "yardstick"]
