"""Work of queries that took too long, or failed, on larger tables: against plain versions of the same."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from condchain.operators import scale

D = "/root/testdata/sf0.001"


def test_kmeans_of_a_bucket():
    r = np.random.default_rng(1)
    frame = pd.DataFrame({"p": r.choice(["a", "b", None], 3000), "x": r.normal(size=3000)})
    points = scale._encoded(frame, ["p", "x"], ["p"])
    label, centres = scale._lloyd(points, 1000, 10)
    want = points[::3][:1000].copy()
    for _ in range(10):
        at = ((points[:, None, :] - want[None]) ** 2).sum(2).argmin(1)
        want = np.stack([points[at == j].mean(0) if (at == j).any() else want[j] for j in range(1000)])
    assert np.allclose(centres, want) and (label == at).all()
    _, first, dense = np.unique(label, return_index=True, return_inverse=True)
    most = frame.groupby(dense)["p"].agg(lambda s: s.value_counts().sort_index().idxmax() if s.notna().any() else None)
    assert [v or None for v in scale._majority(frame["p"], dense, len(first))] == [v if isinstance(v, str) else None for v in most]


@pytest.mark.parametrize("tile_rows", [7, 40, 40_000])
def test_closest_of_odd_rows(spark, tile_rows):
    """Nulls, values that aren't numbers, classes that the reference lacks and numbers outside its range, in small tiles."""
    from condchain.operators import metrics as M
    from condchain.sources.schema import ColumnSpec, TableSpec

    r = np.random.default_rng(3)
    spec = TableSpec((ColumnSpec("a", "discrete"), ColumnSpec("b", "discrete"), ColumnSpec("x", "continuous", "double"), ColumnSpec("y", "continuous", "double")), "b")

    def made(n, wide):
        some = lambda v, p: None if r.random() < p else v
        return [(i, some(str(r.integers(3 + wide)), 0.1), some(str(r.integers(2)), 0.1), some(float(r.normal() * (1 + wide)), 0.1), float("nan") if r.random() < 0.05 else some(float(r.integers(5)), 0.1)) for i in range(n)]

    syn, real = (spark.createDataFrame(made(n, w), "uid long, a string, b string, x double, y double") for n, w in ((150, 1), (200, 0)))
    ranges = {"x": (-2.5, 2.5), "y": (0.0, 4.0)}
    want = syn.alias("a").crossJoin(real.alias("b")).groupBy("a.uid").agg(F.min(M.row_distance(spec, ranges)).alias("d"))
    got = {x.uid: x.distance for x in M.closest_record(syn, real, spec, ranges, most_reference=tile_rows).collect()}
    assert got == pytest.approx({x.uid: x.d for x in want.collect()}, abs=2e-9)
    assert M.closest_record(syn, real.limit(0), spec, ranges).count() == 0


@pytest.mark.parametrize("block", [0, 1])
def test_kernel_against_brute_force(spark, block):
    """Distributions of rows in batches, from pairs of single rows."""
    from condchain.operators.predict import Kernel
    from condchain.sources.schema import ColumnSpec

    r = np.random.default_rng(5)
    made = lambda n: [(str(i), int(r.integers(2)), str(r.integers(3)), str(r.integers(4)), str(r.integers(3)), None if r.random() < 0.1 else float(r.integers(9))) for i in range(n)]
    ctx, rows = made(120), made(40)
    context = spark.createDataFrame(ctx, "row_id string, k int, a__c string, b__c string, c string, x double")
    query = spark.createDataFrame([t[:4] for t in rows], "uid string, k int, a__c string, b__c string")
    parents, kernel, levels = [("a__c", "a__c"), ("b__c", "b__c")], Kernel(block=block, top_k=9), [0.0, 0.25, 0.5, 0.75]
    for y, at in ((ColumnSpec("c", "discrete"), 4), (ColumnSpec("x", "continuous", "double"), 5)):
        got = {g.uid: g.dist for g in kernel.predict(context, query, parents, y, ["k"], {}, levels).collect()}
        assert len(got) == 40
        for uid, k, a, b, *_ in rows:
            near = sorted((round(((a != t[2]) + (b != t[3])) / 2, 9), t[0], t[at]) for t in ctx if t[1] == k and (not block or a == t[2]))[:9]
            pairs = sorted((v, i, np.exp(-d / 0.1)) for d, i, v in near if v is not None)
            upto = np.cumsum([w for *_, w in pairs])
            if y.discrete:
                last = {v: u for (v, *_), u in zip(pairs, upto)}
                assert got[uid]["values"] == list(last) and got[uid]["upto"] == pytest.approx(list(last.values()))
            else:
                assert got[uid]["grid"] == [pairs[min(int((upto <= p * upto[-1]).sum()), len(pairs) - 1)][0] for p in levels]


def test_hosted_takes_batches(spark):
    """Each batch is drawn from what the model says of its own rows."""
    from condchain.operators.chain import generate
    from condchain.operators.predict import Hosted
    from condchain.plans.order import Split
    from condchain.sources.tasks import spec_for

    def model(context, query, y, levels):
        return pd.DataFrame(np.ones((len(query), 1)), columns=[str(len(context))])

    df = spark.range(50).select(F.col("id").alias("row_id"), (F.col("id") % 3).cast("string").alias("a"), (F.col("id") % 2).cast("string").alias("b"))
    got = generate(df, spec_for(df, "b", ["a"]), predictor=Hosted(model, limit_rows=20), scale=Split(3)).collect()
    assert len(got) == 50 and {r.b for r in got} == {"17", "16"}
    with pytest.raises(Exception, match="more than 10 rows"):
        generate(df, spec_for(df, "b", ["a"]), predictor=Hosted(model, limit_rows=10), scale=Split(3)).collect()


@pytest.mark.parametrize("key", ["a16_speed_ratio", "a17_summary", "a18_collapse", "a22_delta", "m7c_monotone"])
def test_reads_a_given_table_and_equals_sql(spark, key):
    import duckdb

    from condchain import catalog

    d = "/root/testdata/sf0.01"
    made = catalog.queries()[key](spark, d)
    assert any(f.endswith((".parquet/orders.parquet", "/orders.parquet", "/events.parquet")) for f in made.inputFiles())
    c = duckdb.connect()
    for t in ("orders", "events"):
        c.execute(f"create view {t} as select * from '{d}/{t}.parquet'")
    want = c.execute(catalog.oracle_sql()[key]).fetchall()
    assert made.columns == [x[0] for x in c.description]
    assert sorted(map(tuple, made.collect())) == sorted(want) and len(want) > 2
