"""Queries of the experiments: baselines, grids, measures of synthetic tables against held-out real rows, and throughput.

The queries run on the smallest task or two, whole, with one trial, since every cell of a grid makes a table
and trains a classifier on it; ``condchain.operators.experiments`` has the grids over all tasks and three trials.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from condchain.catalog.surface import _metrics
from condchain.functions.rng import u01
from condchain.operators import experiments as E
from condchain.operators import metrics as M
from condchain.operators.trained import Adversarial, Autoencoder, Diffusion, trained
from condchain.sources.tasks import TASKS, spec_of, table

SMALL = "turn_role"


def _made(method):
    def query(spark, d):
        df = TASKS[SMALL][0](spark, d)
        return trained(df, spec_of(df, SMALL), method)

    return query


def _event_times(spark, d):
    """Events as timings: a type is a generator, an hour of the day a number of rows, and the values are seconds."""
    e = table(spark, d, "events")
    times = e.groupBy(F.col("event_type").alias("generator"), (F.hour("ts") + 1).cast("long").alias("rows")).agg(F.round(F.sum(F.abs("value")) + 1, 4).alias("seconds"))
    return times.withColumn("rows_a_second", F.col("rows") / F.col("seconds"))


def a3_in_context(spark, d):
    """Held-out rows of a task and what the in-context classifier says of them, from real rows."""
    train, test, spec = E.task_rows(spark, d, SMALL)
    return M.balanced_accuracy(M.in_context_predictions(train, test, spec), "y", "predicted")


def a2_trees(spark, d):
    train, test, spec = E.task_rows(spark, d, SMALL)
    return M.balanced_accuracy(M.boosted_tree_predictions(train, test, spec, trees=8), "y", "predicted")


def a11_distance(spark, d):
    """The distance of each order to the order after it, on four columns."""
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority", "o_totalprice")
    from condchain.sources.schema import ColumnSpec, TableSpec

    spec = TableSpec((ColumnSpec("o_orderstatus", "discrete"), ColumnSpec("o_orderpriority", "discrete"), ColumnSpec("o_totalprice", "continuous")), "o_orderstatus")
    pairs = o.alias("a").join(o.alias("b"), F.expr("a.o_custkey = b.o_custkey and a.o_orderkey < b.o_orderkey"))
    return pairs.select(F.col("a.o_orderkey").alias("a"), F.col("b.o_orderkey").alias("b"), M.row_distance(spec, {"o_totalprice": (0.0, 500000.0)}).alias("distance"))


def _times(spark, d, generators):
    df = TASKS[SMALL][0](spark, d)
    return E.throughput(spark, df, spec_of(df, SMALL), generators)


def queries() -> dict:
    all_of_them = tuple(E.GENERATORS)
    return {
        "b0_original": lambda s, d: E.GENERATORS["original"](*E.task_rows(s, d, SMALL)[::2], 42),
        "b2_diffusion": _made(Diffusion()),
        "b3_adversarial": _made(Adversarial()),
        "b4_autoencoder": _made(Autoencoder()),
        "w1_utility": lambda s, d: E.utility_grid(s, d, [SMALL], all_of_them, trials=1),
        "w2_averages": lambda s, d: M.summarise(E.utility_grid(s, d, [SMALL], ("original", "gaussian", "chain", "independent"), trials=1, classifiers=("in_context",), measures=("utility", "similarity", "privacy"))),
        "w3_scaling": lambda s, d: E.scale_grid(s, d, tasks=[SMALL], trials=1, classifiers=("in_context",)),
        "w4_orders": lambda s, d: E.order_grid(s, d, tasks=[SMALL], trials=1, classifiers=("in_context",)),
        "w5_throughput": lambda s, d: _times(s, d, all_of_them),
        "w6_speed_ratio": lambda s, d: E.speed_ratio(_times(s, d, ("gaussian", "autoencoder", "chain"))),
        "w7_collapse": lambda s, d: M.collapsed(E.utility_grid(s, d, [SMALL], ("gaussian", "independent", "chain"), trials=1, classifiers=("in_context",)).withColumnRenamed("value", "balanced_accuracy")),
        "a2_trees_utility": a2_trees,
        "a3_in_context_utility": a3_in_context,
        "a11_distance": a11_distance,
        "a15_throughput": lambda s, d: _times(s, d, ("chain",)),
        "a16_speed_ratio": lambda s, d: E.speed_ratio(_event_times(s, d), "click"),
        "a22_delta": lambda s, d: E.change_against(_metrics(s, d), "F"),
        "r2_fast_uniform": lambda s, d: table(s, d, "orders").select(F.floor(u01("o_orderkey", 3, "fast", mode="fast") * 10).alias("tenth")).groupBy("tenth").agg(F.count("*").alias("n")),
    }


def oracle_sql() -> dict[str, str]:
    return {
        "a11_distance": "select a.o_orderkey as a, b.o_orderkey as b, round(((a.o_orderstatus <> b.o_orderstatus)::INT + (a.o_orderpriority <> b.o_orderpriority)::INT + least(abs(a.o_totalprice - b.o_totalprice) / 500000.0::DOUBLE, 1)) / 3, 9) as distance from orders a join orders b on a.o_custkey = b.o_custkey and a.o_orderkey < b.o_orderkey",
        "a16_speed_ratio": """with t as (select event_type as generator, (hour(ts) + 1)::BIGINT as rows, round(sum(abs(value)) + 1, 4) as seconds from events group by 1, 2)
            select t.generator, rows, round((rows / b.seconds) / (rows / t.seconds), 6) as ratio from t join t b using (rows) where t.generator <> 'click' and b.generator = 'click'""",
        "a22_delta": """with m as (select o_orderpriority as dataset, o_orderstatus as generator, month(o_orderdate)::VARCHAR as metric, avg(o_totalprice / 1000000) as mean from orders group by 1, 2, 3)
            select m.dataset, m.generator, m.metric, round(m.mean, 9) as mean, round(m.mean - b.mean, 9) as change from m join m b on m.dataset = b.dataset and m.metric = b.metric and b.generator = 'F'""",
    }
