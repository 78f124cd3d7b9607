"""Parity with DuckDB of chosen queries on the smallest tables, and invariants of the method."""

import duckdb
import pytest
from pyspark.sql import functions as F

from condchain import catalog
from condchain.functions.rng import u01
from condchain.operators import metrics as M
from condchain.operators.chain import generate
from condchain.operators.predict import Cells, class_table
from condchain.operators.scale import assign_batches
from condchain.plans.order import Coreset, Split, input_cost, plan_scale, resolve
from condchain.sources.schema import ColumnSpec, TableSpec

D = "/root/testdata/sf0.001"
CHECKED = ["m1_chain_discrete", "m1_chain_mixed", "m2_chain_rule_identity", "m9_split_3", "m12a_identity_start", "m17_impute", "m18_trials", "p2_factor_probs", "a6_shape_score", "a12_dcr", "a14_dcr_overfit", "tb_order_value"]


def _same(x):
    return "∅" if x is None or x != x else round(float(x), 9) if isinstance(x, (int, float)) else str(x)


@pytest.mark.parametrize("key", CHECKED)
def test_parity(spark, key):
    con = duckdb.connect()
    for t in ("orders", "customer", "nation", "events"):
        con.execute(f"create view {t} as select * from '{D}/{t}.parquet'")
    ours, theirs = catalog.queries()[key](spark, D).toPandas(), con.execute(catalog.oracle_sql()[key]).fetchdf()
    assert sorted(ours.columns) == sorted(theirs.columns)
    rows = [sorted((tuple(map(_same, r)) for r in f[sorted(f.columns)].itertuples(index=False)), key=str) for f in (ours, theirs)]
    assert rows[0] == rows[1]


TINY = [(0, "red", 1.0, "a"), (1, "red", 2.0, "a"), (2, "blue", 3.0, "a"), (3, "blue", 4.0, "b"), (4, "blue", 5.0, "b"), (5, "blue", 6.0, "b")]
SPEC = TableSpec((ColumnSpec("color", "discrete"), ColumnSpec("size", "continuous", "double"), ColumnSpec("y", "discrete")), "y")


@pytest.fixture(scope="module")
def tiny(spark):
    return spark.createDataFrame(TINY, "row_id long, color string, size double, y string")


def test_tiny_measures(spark, tiny):
    syn = spark.createDataFrame([("0", "red", 1.5, "a"), ("1", "blue", 3.75, "a"), ("2", "blue", 5.25, "b"), ("3", "blue", 4.5, "b")], "uid string, color string, size double, y string")
    uniform = spark.createDataFrame([("0", "red", 6.0, "b"), ("1", "blue", 1.0, "a")], syn.schema)
    shape = {r.column: r.score for r in M.shape_score(tiny, syn, SPEC).collect()}
    assert shape["color"] == pytest.approx(0.916667, abs=1e-6) and shape["size"] == pytest.approx(0.75)
    r = M.ranges_of(tiny, ["size"])
    d = M.closest_record(syn, tiny, SPEC, r)
    assert [x.distance for x in d.orderBy("uid").collect()] == pytest.approx([0.033333, 0.05, 0.016667, 0.033333], abs=1e-6)
    assert M.dcr_baseline(d, M.closest_record(uniform, tiny, SPEC, r)).first().score == pytest.approx(0.142857, abs=1e-6)
    over = M.dcr_overfit(M.closest_record(syn, tiny.where("row_id in (0,2,4)"), SPEC, r), M.closest_record(syn, tiny.where("row_id in (1,3,5)"), SPEC, r)).first()
    assert (over.share, over.score) == (0.5, 1.0)
    assert {x.score for x in M.shape_score(tiny, tiny, SPEC).collect()} == {1.0}


def test_tiny_probabilities(tiny):
    got = {r.color: (r.dist["values"], r.dist["upto"]) for r in class_table(tiny, ["color"], "y").collect()}
    assert got == {"red": (["a"], [2.0]), "blue": (["a", "b"], [1.0, 4.0])}


def test_synthetic_table_has_the_real_schema(spark, tiny):
    out = generate(tiny, SPEC, predictor=Cells(min_support=1))
    assert out.columns == ["uid", "color", "size", "y"] and out.count() == 6
    again = generate(tiny.repartition(3), SPEC, predictor=Cells(min_support=1))
    assert sorted(map(tuple, out.collect())) == sorted(map(tuple, again.collect()))
    assert generate(tiny.where("false"), SPEC).count() == 0


def test_batches_are_even_and_disjoint(spark):
    rows = spark.range(1000).withColumnRenamed("id", "row_id")
    sizes = [r["count"] for r in assign_batches(rows, 7).groupBy("batch_id").count().collect()]
    assert sum(sizes) == 1000 and len(sizes) == 7 and max(sizes) - min(sizes) <= 1


def test_orders_and_capacity():
    names = ["a", "b", "c", "y"]
    assert resolve(names, "y") == names
    assert resolve(names, "y", "target_last", 1, 0)[-1] == "y"
    assert sorted(resolve(names, "y", "full_random")) == sorted(names)
    assert len({tuple(resolve(names, "y", "full_random", 1, t)) for t in range(8)}) > 1
    assert plan_scale(100, 4) is None and plan_scale(250_000, 4) == Split(3)
    whole, split, core = (input_cost(900, 4, s) for s in (None, Split(3), Coreset(3)))
    assert split["total"] == whole["total"] and split["largest"] < whole["largest"] and core["total"] < whole["total"]


def test_uniforms_do_not_depend_on_partitions(spark):
    a = spark.range(100).select("id", u01("id", 1, "x").alias("u"))
    assert a.collect() == spark.range(100).repartition(7).select("id", u01("id", 1, "x").alias("u")).orderBy("id").collect()
    mean = a.agg(F.avg("u")).first()[0]
    assert 0.4 < mean < 0.6


def test_spec_json():
    assert TableSpec.from_json(SPEC.to_json()) == SPEC
