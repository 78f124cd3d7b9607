"""Streams against their batch twins, batch twins against DuckDB, and joins against brute force."""

import duckdb
import pytest
from pyspark.sql import functions as F

from condchain.catalog import streams
from condchain.functions import registered
from condchain.operators.joins import asof
from condchain.streaming import events as S

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in ("events", "orders", "embeddings"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(streams.QUERIES))
def test_query_equals_sql(spark, duck, name):
    df = streams.QUERIES[name](spark, SF)
    names = sorted(df.columns)
    got = sorted(map(tuple, df.select(*names).collect()), key=str)
    want = sorted(duck.execute(f"select {', '.join(names)} from ({streams.oracle_sql()[name]})").fetchall(), key=str)
    assert got and got == want


@pytest.fixture(scope="module")
def stream(spark, tmp_path_factory):
    folder = str(tmp_path_factory.mktemp("events") / "in")
    df = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    df.repartitionByRange(4, "ts").write.parquet(folder)
    return df, lambda: spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(folder)


def _run(df, name, tmp_path, mode="append"):
    df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/{name}").start().awaitTermination(120)
    return df.sparkSession.table(name)


def test_reservoir_of_a_stream_ends_as_that_of_the_table(spark, stream, tmp_path):
    df, source = stream
    got = _run(S.reservoir(source(), "event_type", "event_id", 5), "reservoir", tmp_path, "update").collect()
    last = {}
    for r in got:
        last.setdefault(r.event_type, []).append((r.event_id, r.mark))
    want = {}
    for r in S.reservoir(df, "event_type", "event_id", 5).collect():
        want.setdefault(r.event_type, set()).add((r.event_id, r.mark))
    assert {k: set(v[-5:]) for k, v in last.items()} == want


def test_windows_of_a_stream(spark, stream, tmp_path):
    df, source = stream
    got = {(r.window.start, r.event_type): r.n for r in _run(S.counts(source(), "event_type", "1 day"), "windows", tmp_path, "complete").collect()}
    assert got == {(r.window.start, r.event_type): r.n for r in S.counts(df, "event_type", "1 day").collect()}


def test_micro_batches_are_synthesised(spark, stream, tmp_path):
    from condchain.sources.tasks import spec_for

    df, source = stream
    columns = [F.col("event_id").alias("row_id"), "event_type", "value"]
    spec = spec_for(df.select("event_type", "value"), "event_type", ["event_type"])
    run = source().select(*columns).writeStream.foreachBatch(S.synthesise_batches(spec, f"{tmp_path}/out", rows=20))
    run.trigger(availableNow=True).option("checkpointLocation", f"{tmp_path}/synth").start().awaitTermination(120)
    made = spark.read.parquet(f"{tmp_path}/out")
    assert made.groupBy("batch").count().where("count = 20").count() >= 2


def test_asof_carries_over_stretches_and_keeps_rows_without_a_key(spark):
    day = lambda k: f"2024-01-{k:02d} 00:00:00"
    left = spark.createDataFrame([(1, "a", day(1)), (2, "a", day(9)), (3, None, day(9)), (4, "b", day(9)), (5, "a", None), (6, "a", day(5))], "i int, k string, t string").withColumn("t", F.to_timestamp("t"))
    right = spark.createDataFrame([("a", day(2), 10), ("a", day(5), 11), ("a", day(5), 12), ("b", day(20), 13), (None, day(1), 14)], "k string, t string, c int").withColumn("t", F.to_timestamp("t"))
    got = {r.i: r.c for r in asof(left, right, "k", "t", "c").collect()}
    assert got == {1: None, 2: 12, 3: None, 4: None, 5: None, 6: 12}
    assert asof(left.where("false"), right, "k", "t", "c").count() == 0


def test_ks_gap_by_group(spark):
    df = spark.createDataFrame([("x", 1.0, False), ("x", 2.0, False), ("x", 2.0, True), ("x", 3.0, True)], "g string, v double, s boolean")
    assert df.groupBy("g").agg(registered.ks_gap("v", "s").alias("gap")).first().gap == 0.5
