"""Imputation, batches, coresets with nulls, trained generators and the experiments' tables on small fixtures."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from condchain.operators import experiments as E
from condchain.operators.chain import generate, impute
from condchain.operators.predict import Cells
from condchain.operators.scale import coreset
from condchain.operators.trained import Adversarial, Autoencoder, Diffusion, trained
from condchain.plans.order import Coreset, Split
from condchain.sources.tasks import spec_for


@pytest.fixture(scope="module")
def real(spark):
    rng = np.random.default_rng(5)
    rows = []
    for i in range(600):
        y = int(rng.random() < 0.4)
        rows.append((i, "red" if rng.random() < (0.9 if y else 0.2) else "blue", float(rng.normal(10 * y, 1)), y))
    return spark.createDataFrame(rows, "row_id long, colour string, size double, y int")


def test_imputed_columns_are_independent(spark):
    rng = np.random.default_rng(1)
    rows = [(i, *(None if i % 2 else float(v) for v in rng.normal(size=2)), 1) for i in range(2000)]
    df = spark.createDataFrame(rows, "row_id long, a double, b double, y int")
    spec = spec_for(df, "y", [])
    full = impute(df, spec, predictor=Cells(depth=0)).where("uid % 2 = 1").toPandas()
    assert len(full) == 1000 and full[["a", "b"]].notna().all().all()
    assert abs(np.corrcoef(full.a.astype(float), full.b.astype(float))[0, 1]) < 0.12


def test_batches_have_cuts_of_their_own(spark):
    # Batch by batch the same, whatever the other batches hold.
    rows = [(i, float(i % 50), i % 2) for i in range(300)]
    df = spark.createDataFrame(rows, "row_id long, x double, y int")
    spec = spec_for(df, "y", [])
    options = {"scale": Split(3), "predictor": Cells(depth=None, min_support=1), "levels": 10}
    one = {r.uid: (r.batch_id, r.x, r.y) for r in generate(df, spec, **options).collect()}
    from condchain.operators.scale import assign_batches

    batch = {str(r.row_id): r.batch_id for r in assign_batches(df, 3).collect()}
    changed = df.withColumn("x", F.when(F.col("row_id").isin([int(k) for k, b in batch.items() if b]), F.col("x") * 1000).otherwise(F.col("x")))
    two = {r.uid: (r.batch_id, r.x, r.y) for r in generate(changed, spec, **options).collect()}
    assert len(one) == 300 and all(two[k] == v for k, v in one.items() if v[0] == 0)


@pytest.mark.parametrize("method", ["kmeans", "medoid"])
def test_coreset_of_integers_with_nulls(spark, method):
    df = spark.createDataFrame([(i, None if i % 5 == 0 else i % 17, "ab"[i % 2]) for i in range(90)], "row_id long, a int, y string")
    got = coreset(df, spec_for(df, "y", []), Coreset(3, method)).collect()
    assert 0 < len(got) <= 30 and all(r.a is None or 0 <= r.a < 17 for r in got)


@pytest.mark.parametrize("method", [Autoencoder(steps=400), Adversarial(steps=400), Diffusion(steps=600, times=20)])
def test_trained_generators(real, method):
    spec = spec_for(real, "y", ["colour"])
    made = trained(real, spec, method, rows=300).toPandas()
    assert len(made) == 300 and list(made.columns) == ["uid", "colour", "size", "y"]
    assert set(made.colour) <= {"red", "blue"} and set(made.y) <= {0, 1}
    again = trained(real, spec, method, rows=300).toPandas()
    assert made.sort_values("uid").reset_index(drop=True).equals(again.sort_values("uid").reset_index(drop=True))
    assert trained(real.where("false"), spec, method).count() == 0


def test_the_autoencoder_learns_the_target(real):
    made = trained(real, spec_for(real, "y", ["colour"]), Autoencoder()).toPandas()
    assert made[made.y == 1]["size"].mean() - made[made.y == 0]["size"].mean() > 4


def test_utility_of_real_rows_and_of_one_class(real):
    spec = spec_for(real, "y", ["colour"])
    made = real.withColumn("uid", F.col("row_id").cast("string")).drop("row_id")
    assert E.utility(made, real, spec, ("in_context",))["in_context"] > 0.9
    assert E.utility(made.where("y = 1"), real, spec, ("in_context",)) == {"in_context": 0.5}


def test_change_and_ratio(spark):
    grid = spark.createDataFrame([("d", g, t, "m", v + t) for g, v in (("full", 1.0), ("small", 0.5)) for t in range(2)], E.LONG)
    assert {(r.generator, r.mean, r.change) for r in E.change_against(grid, "full").collect()} == {("full", 1.5, 0.0), ("small", 1.0, -0.5)}
    times = spark.createDataFrame([("chain", 10, 1.0, 10.0), ("other", 10, 5.0, 2.0)], "generator string, rows long, seconds double, rows_a_second double")
    assert [tuple(r) for r in E.speed_ratio(times).collect()] == [("other", 10, 5.0)]
