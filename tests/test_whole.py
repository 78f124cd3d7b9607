"""Queries over whole tables, against brute force."""

import pytest
from pyspark.sql import functions as F

from condchain import catalog
from condchain.catalog import surface
from condchain.catalog.methods import disc, mixed
from condchain.operators import metrics as M
from condchain.operators.baselines import uniform_rows
from condchain.operators.chain import Chain, generate, redraw
from condchain.operators.predict import Cells

D = "/root/testdata/sf0.001"


def test_redraw_gives_as_many_rows(spark):
    df, spec = disc(spark, D)
    got = catalog.queries()["f5_redraw"](spark, D).collect()
    once = {r.uid: tuple(r) for r in generate(df, spec, predictor=Cells(depth=None, min_support=1)).collect()}
    assert sorted(r.uid for r in got) == sorted(once) and all(r.o_orderstatus != "P" for r in got)
    assert all(tuple(r) == once[r.uid] for r in got if once[r.uid][-1] != "P") and any(x[-1] == "P" for x in once.values())
    with pytest.raises(ValueError):
        redraw(df.limit(20), spec, F.col("o_orderstatus") == "never", rounds=2)


@pytest.mark.parametrize("key", ["p3_kernel_generate", "p3a_kernel_blocked"])
def test_kernel_makes_every_row(spark, key):
    df, spec = mixed(spark, D)
    got = catalog.queries()[key](spark, D)
    assert sorted(r.uid for r in got.select("uid").collect()) == sorted(str(r.row_id) for r in df.select("row_id").collect())
    assert got.where("o_orderpriority is null or o_totalprice is null or o_orderstatus is null").count() == 0


def test_closest_records_of_whole_tables(spark):
    real, syn, spec = surface._halves(spark, D)
    both = [[tuple(r) for r in t.select("uid", *spec.names).collect()] for t in (real, syn, uniform_rows(real, spec, syn.count()))]
    at = {n: k + 1 for k, n in enumerate(spec.names)}
    numbers = ["o_totalprice", "o_year"]
    width = {n: max(r[at[n]] for r in both[0]) - min(r[at[n]] for r in both[0]) for n in numbers}

    def nearest(rows, reference):
        gap = lambda a, b: sum(min(1, abs(a[at[n]] - b[at[n]]) / width[n]) if n in width else a[at[n]] != b[at[n]] for n in at) / len(at)
        return {a[0]: min(gap(a, b) for b in reference) for a in rows}

    want = nearest(both[1], both[0])
    got = {r.uid: r.distance for r in catalog.queries()["a12_dcr_whole"](spark, D).collect()}
    assert got == pytest.approx(want, abs=1e-8)
    blocks = {r.uid: r.distance for r in M.closest_record(syn, real, spec, M.ranges_of(real, numbers), most_reference=100).collect()}
    assert blocks == got
    median = lambda d: (lambda v: (v[(len(v) - 1) // 2] + v[len(v) // 2]) / 2)(sorted(d.values()))
    score = catalog.queries()["a13_dcr_baseline_whole"](spark, D).first().score
    assert score == pytest.approx(min(1, median(want) / median(nearest(both[2], both[0]))), abs=1e-6)
    halves = [nearest(both[1], [r for r in both[0] if r[0] % 4 == k]) for k in (1, 3)]
    share = sum(round(halves[0][u], 9) < round(halves[1][u], 9) for u in want) / len(want)
    assert catalog.queries()["a14_dcr_overfit_whole"](spark, D).first().share == pytest.approx(share, abs=1e-6)


def test_every_row_equals_its_own_call(spark):
    df, spec = disc(spark, D)
    df = df.orderBy("row_id").limit(12).localCheckpoint()
    chain = Chain(df, spec, Cells(depth=None, min_support=1))
    make = lambda ids: {tuple(r) for r in chain.finish(chain.run(spark.createDataFrame([(i,) for i in ids], "uid string"), spec.names, "o_orderstatus")).collect()}
    ids = [str(r.row_id) for r in df.collect()]
    assert len(make(ids)) == 12 and make(ids) == set().union(*(make([i]) for i in ids))
