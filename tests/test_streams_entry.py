"""Streams against their batch twins, and the driver's entry points."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from semisort_engine.sources.tables import read_table
from semisort_engine.streaming import streams


@pytest.fixture(scope="module")
def folder(spark, small, tmp_path_factory):
    at = str(tmp_path_factory.mktemp("events"))
    read_table(spark, small, "events").repartitionByRange(3, "event_id").write.mode("overwrite").parquet(at)
    return at


def run(spark, df, name, mode):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def test_semisorted_batches(spark, small, folder):
    schema = read_table(spark, small, "events").schema
    seen = []
    streams.semisort_batches(streams.read_events(spark, folder, schema), ["user_id"], lambda df, i: seen.append(df.count())).awaitTermination()
    assert sum(seen) == 1000 and len(seen) == 3


def test_windows_and_sessions(spark, small, folder):
    events = read_table(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    stream = lambda: streams.read_events(spark, folder, read_table(spark, small, "events").schema, 10)
    got = run(spark, streams.windowed_counts(stream(), "event_type", "1 day", late="60 days"), "w", "complete")
    want = events.groupBy(F.window("ts", "1 day").alias("span"), "event_type").count()
    assert sorted(map(str, got.collect())) == sorted(map(str, want.withColumnRenamed("count", "n").collect()))
    assert run(spark, streams.windowed_counts(stream(), "event_type", "2 days", "1 day", late="60 days"), "w2", "complete").agg(F.sum("n")).head()[0] == 2000
    assert run(spark, streams.session_counts(stream(), "user_id", late="60 days"), "s", "complete").agg(F.sum("n")).head()[0] == 1000
    assert run(spark, streams.without_repeats(stream(), ["event_id"]), "r", "append").count() == 1000


def test_stream_join(spark, small, folder):
    schema = read_table(spark, small, "events").schema
    both = lambda: streams.read_events(spark, folder, schema, 10).select("user_id", "ts", "event_id")
    got = run(spark, streams.interval_join(both(), both(), "user_id", "1 hour").select(F.col("a.event_id").alias("x"), F.col("b.event_id").alias("y")), "j", "append")
    e = read_table(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    want = e.alias("a").join(e.alias("b"), F.expr("a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour")).count()
    assert got.count() == want


def test_static_join_and_modes(spark, small, folder):
    schema = read_table(spark, small, "events").schema
    users = read_table(spark, small, "events").select("user_id").distinct().withColumn("known", F.lit(1)).filter("user_id < 5")
    seen = []
    streams.start(streams.static_join(streams.read_events(spark, folder, schema), users, "user_id"), lambda df, i: seen.append(df.count())).awaitTermination()
    assert len(seen) == 3 and sum(seen) == read_table(spark, small, "events").filter("user_id < 5").count()
    for mode in ("update", "complete"):
        last = {}
        counts = streams.read_events(spark, folder, schema).groupBy("event_type").count()
        streams.start(counts, lambda df, i: last.update({r.event_type: r["count"] for r in df.collect()}), mode).awaitTermination()
        assert sum(last.values()) == 1000


def test_missing_parts_are_told_from_broken_ones():
    assert entry._optional("semisort_engine.llm.no_such_module") is None
    real = entry.import_module

    def broken(name):
        return real("no_such_library")

    entry.import_module = broken
    try:
        with pytest.raises(ModuleNotFoundError):
            entry._optional("semisort_engine.llm.queries")
    finally:
        entry.import_module = real


def test_heavy_tracker(spark, small, folder):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        schema = read_table(spark, small, "events").schema
        got = run(spark, streams.track_heavy(streams.read_events(spark, folder, schema).select("user_id"), "user_id", 60), "h", "update")
        want = read_table(spark, small, "events").groupBy("user_id").count().filter("count > 60").count()
        assert got.count() == want
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_entry(spark):
    df = entry.entry(spark)
    assert df.count() == 6000 and "pos" in df.columns


def test_every_sql_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 100


@pytest.mark.parametrize("name", ["semisort_output_order_user", "placement_plan_user", "merged_ranges_user", "heavy_share_17", "probe_slots_user", "semisort_join_full", "keys_zipf_3"])
def test_queries_meet_their_sql(spark, small, name):
    import duckdb
    import pandas as pd

    con = duckdb.connect()
    for t in ("orders", "events", "lineitem", "part", "nation"):
        con.sql(f"create view {t} as select * from '{small}/{t}.parquet'")
    a, b = entry.queries()[name](spark, small).toPandas(), con.sql(entry.oracle_sql()[name]).df()
    cols = sorted(a.columns)
    assert cols == sorted(b.columns)
    rows = lambda d: sorted(tuple("-" if pd.isna(x) else f"{x:.6g}" if isinstance(x, float) else str(x) for x in r) for r in d[cols].itertuples(index=False))
    assert rows(a) == rows(b)
