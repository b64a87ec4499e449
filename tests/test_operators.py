"""Building blocks, placement, integer sorts, rivals and relational operators against plain Python."""

import random
import time

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from semisort_engine import measures, workloads
from semisort_engine.functions.keys import HASH, with_key_hash
from semisort_engine.operators import audit, baselines, intsort, placement, primitives, relational
from semisort_engine.operators.semisort import dense_positions
from semisort_engine.sources import generator, tables


def test_prefix_sum_and_pack(spark):
    rows = [(i, (i * 37) % 11) for i in range(500)]
    df = spark.createDataFrame(random.Random(1).sample(rows, 500), "i int, v int").repartition(6)
    got, total = primitives.prefix_sum(df, "v", ["i"])
    before = {r.i: r.before for r in got.collect()}
    assert total == sum(v for _, v in rows)
    assert before == {i: sum(v for _, v in rows[:i]) for i in range(500)}
    packed = {r.i: r.pos for r in primitives.pack(df, F.col("v") > 5, ["i"]).collect()}
    kept = [i for i, v in rows if v > 5]
    assert packed == {i: k for k, i in enumerate(kept)}


def test_pack_intervals(spark):
    slots = sorted(random.Random(2).sample(range(5000), 700))
    got = {r.slot: r.pos for r in primitives.pack_intervals(spark.createDataFrame([(s,) for s in slots], "slot bigint"), 5000, 100).collect()}
    assert got == {s: i for i, s in enumerate(slots)}


def test_names_are_dense(spark):
    df = spark.createDataFrame([("b",), (None,), ("a",), ("b",), ("",)], "k string")
    got = {(r.k, r.name) for r in primitives.name_keys(df, ["k"]).select("k", F.col("name")).collect()}
    assert sorted(n for _, n in got) == [0, 1, 2, 3] and len(got) == 4


@pytest.mark.parametrize("load", [0.3, 0.9, 1.0])
def test_probing_equals_a_simulation(spark, load):
    rng = random.Random(4)
    rows, want = [], {}
    for bucket in range(12):
        capacity = rng.randrange(4, 80)
        n = max(1, int(capacity * load))
        homes = sorted((rng.randrange(capacity), 1000 * bucket + i) for i in range(n))
        taken = {}
        for home, rid in homes:
            at = home
            while at in taken:
                at = (at + 1) % capacity
            taken[at] = rid
            rows.append((bucket, rid, home, capacity))
        want[bucket] = (set(taken), sum((s - dict((r, h) for h, r in homes)[rid]) % capacity for s, rid in taken.items()))
    got = placement.probe_slots(spark.createDataFrame(rows, "bucket int, rid int, home bigint, capacity bigint")).collect()
    for bucket, (slots, probes) in want.items():
        mine = [r for r in got if r.bucket == bucket]
        assert {r.slot for r in mine} == slots
        assert sum(r.probes for r in mine) == probes  # the total doesn't depend on the order of insertion


def test_rounds_place_all(spark):
    n, block = 400, 8
    rows = spark.range(n).select((F.col("id") % 5).alias("bucket"), F.col("id").alias("rid"), F.lit(160).cast("bigint").alias("capacity"), F.floor(F.col("id") / block).alias("block"), (F.col("id") % block).alias("place"))
    got, rounds = placement.place_rounds(rows, block)
    assert got.count() == n and got.select("bucket", "slot").distinct().count() == n
    assert block <= rounds <= 3 * measures.expected_rounds(n, 2.0)


def test_counting_sort_is_stable(spark):
    rng = random.Random(5)
    rows = [(i, rng.randrange(6)) for i in range(300)]
    got = {r.i: r.pos for r in intsort.counting_sort(spark.createDataFrame(rows, "i int, k int"), F.col("k"), "i", 6).collect()}
    assert got == {i: p for p, (i, k) in enumerate(sorted(rows, key=lambda x: (x[1], x[0])))}


@pytest.mark.parametrize("top", [30, 5000])
def test_integer_sorts(spark, top):
    rng = random.Random(6)
    rows = [(i, rng.randrange(top)) for i in range(600)]
    df = spark.createDataFrame(rows, "i int, k int")
    if top == 30:
        out = intsort.random_int_sort(df, F.col("k"), "i", 600)
    else:
        out, passes = intsort.bottom_up_int_sort(df, "k", "i", 600, top)
        assert passes > 1
    got = sorted((r.pos, r.k) for r in out.collect())
    assert [p for p, _ in got] == list(range(600))
    assert [k for _, k in got] == sorted(k for _, k in rows)


@pytest.mark.parametrize("name", ["hash_chain", "hash_vectors", "hash_open_chain", "hash_int_sort", "global_sort", "sample_sort"])
def test_rivals_collect_keys(spark, small, name):
    df = with_key_hash(tables.read_table(spark, small, "events").select("event_id", "user_id"), ["user_id"], family="portable")
    got = dense_positions(getattr(baselines, name)(df))
    assert audit.contiguity(got, ["user_id"]).filter("n_runs <> 1").count() == 0 and got.count() == df.count()


def test_sorting_rivals_agree(spark, small):
    df = with_key_hash(tables.read_table(spark, small, "events").select("event_id", "user_id"), ["user_id"], family="portable")
    orders = []
    for out in (baselines.radix_sort(df, 8, 60)[0], baselines.sample_sort(df), baselines.global_sort(df)):
        orders.append([r[0] for r in dense_positions(out).orderBy("pos").select(HASH).collect()])
    assert orders[0] == orders[1] == orders[2] == sorted(orders[0])


def test_rounds_in_tasks_fill_slots_once(spark):
    """Buckets that are full, of one record, and large; a few jobs in place of some for each round."""
    rows = [(b, 1000 * b + i, c) for b, m, c in ((1, 1, 1), (2, 64, 64), (3, 700, 1024), (4, 30, 64), (9, 400, 512)) for i in range(m)]
    df = spark.createDataFrame(rows, "bucket int, rid bigint, capacity bigint").repartition(3)
    got = placement.place_rounds_in_tasks(df, len(rows), 10).collect()
    wide = {b: c for b, _, c in rows}
    assert sorted(r.rid for r in got) == sorted(r for _, r, _ in rows)
    assert len({(r.bucket, r.slot) for r in got}) == len(rows) and all(0 <= r.slot < wide[r.bucket] for r in got)
    # A block places at most one record a round.
    assert max(r.round for r in got) >= 9
    assert got and placement.place_rounds_in_tasks(df.limit(0), 0, 10).count() == 0


def test_constant_arrays_cross_at_once(spark):
    values = np.arange(1 << 16)
    began = time.time()
    got = spark.range(3).select(F.get(primitives.constant_array(values, "int"), (F.col("id") * 30000).cast("int")).alias("v")).collect()
    assert [r.v for r in got] == [0, 30000, 60000] and time.time() - began < 5
    assert spark.range(1).select(F.size(primitives.constant_array(np.array([])))).head()[0] == 0


@pytest.mark.parametrize("how", ["inner", "left", "right", "full", "semi", "anti"])
def test_joins(spark, how):
    rng = random.Random(7)
    a = [(rng.choice([1, 1, 1, 2, 3, None, 9]), i) for i in range(300)]
    b = [(rng.choice([1, 2, 2, None, 7]), 1000 + i) for i in range(40)]
    left, right = spark.createDataFrame(a, "k int, x int"), spark.createDataFrame(b, "k int, y int")
    got = relational.semisort_join(left, right, ["k"], how, target_rows=20)
    want = left.join(right, "k", {"semi": "left_semi", "anti": "left_anti"}.get(how, how))
    order = lambda df: sorted(map(str, df.select(*sorted(df.columns)).collect()))
    assert order(got) == order(want)


@pytest.mark.parametrize("how", ["inner", "left", "right", "full", "semi", "anti"])
def test_joins_with_a_hot_key_on_either_side(spark, how):
    """Hot on the right, on both, on a side that the other lacks, and among nulls; rows that repeat."""
    rng = random.Random(11)
    a = [(rng.choice([1, 2, 3, 4, None]), i % 50) for i in range(200)] + [(8, 1)] * 300
    b = [(rng.choice([2, 5]), i % 40) for i in range(100)] + [(1, 7)] * 200 + [(8, i) for i in range(300)] + [(9, 0)] * 250 + [(None, 1)] * 200
    left, right = spark.createDataFrame(a, "k int, x int").repartition(3), spark.createDataFrame(b, "k int, y int").repartition(3)
    got = relational.semisort_join(left, right, ["k"], how, target_rows=30)
    want = left.join(right, "k", {"semi": "left_semi", "anti": "left_anti"}.get(how, how))
    order = lambda df: sorted(map(str, df.select(*sorted(df.columns)).collect()))
    assert order(got) == order(want)


@pytest.mark.parametrize("target", [None, 30])
def test_pairs_are_counted_by_the_joins_cells(spark, target):
    """Hot on both sides, on one, on neither, and nulls; and a key with far more pairs than could be made."""
    rng = random.Random(13)
    a = [(rng.choice([1, 2, None]), i % 50) for i in range(300)] + [(3, 1)] * 200 + [(8, i) for i in range(20)]
    b = [(rng.choice([1, 2, 5, None]), i) for i in range(300)] + [(3, 0), (8, 0)]
    left, right = spark.createDataFrame(a, "k int, x int").repartition(3), spark.createDataFrame(b, "k int, y int").repartition(3)
    got = {r.k: r.n for r in relational.semisort_join_count(left, right, ["k"], target).collect()}
    want = {r.k: r.n for r in relational.semisort_join(left, right, ["k"], target_rows=target).groupBy("k").agg(F.count("*").alias("n")).collect()}
    assert got == want == {k: sum(x == k for x, _ in a) * sum(y == k for y, _ in b) for k in (1, 2, 3, 8)}
    hot = spark.range(400_000).select(F.lit("k").alias("k"), "id")
    assert [r.n for r in relational.semisort_join_count(hot, hot, ["k"]).collect()] == [160_000_000_000]


def test_a_hot_right_key_is_spread_by_one_exchange_a_side(spark, medium):
    line = tables.read_table(spark, medium, "lineitem").select(F.col("l_linenumber").alias("k"), "l_orderkey")
    few = spark.createDataFrame([(1, "a"), (2, "b")], "k int, name string")
    got = relational.semisort_join(few.hint("merge"), line, ["k"], target_rows=1000)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert len([x for x in plan.splitlines() if "Exchange hashpartitioning" in x]) == 2, plan
    sizes = [r["count"] for r in relational._to_cells(line, ["k"], relational._join_slices(few, line, ["k"], 1000, relational.SemisortOptions()), False, 4, relational.SemisortOptions()).groupBy("_ss_cell", "k").count().collect()]
    assert max(sizes) < 2000


def test_agg_moves_no_heavy_rows(spark, medium):
    """A key of half the rows is combined where it is read; light rows are dealt evenly and grouped without another exchange."""
    df = tables.read_table(spark, medium, "lineitem", "rid").select(F.when(F.col("rid") % 2 == 0, -1).otherwise(F.col("l_partkey")).alias("k"), "l_quantity")
    got = relational.semisort_agg(df, ["k"], F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))
    want = df.groupBy("k").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))
    assert got.exceptAll(want).count() == 0 and got.count() == want.count()
    assert measures.stage_depth(got) == 2


def test_map_reduce_with_functions(spark, small):
    df = tables.read_table(spark, small, "documents").select("text")
    mapper = lambda d: d.select(F.explode(F.split("text", " ")).alias("w")).select("w", F.lit(1).cast("bigint").alias("n"))
    add = lambda g: pd.DataFrame({"w": [g.w.iloc[0]], "n": [int(g.n.sum())]})
    want = {r.w: r.n for r in mapper(df).groupBy("w").agg(F.count("*").alias("n")).collect()}
    for combiner in (None, add):
        got = relational.map_reduce_groups(df, mapper, ["w"], add, "w string, n bigint", combiner).collect()
        assert len(got) == len(want) and {r.w: r.n for r in got} == want


def test_map_reduce_with_functions_of_many_groups(spark):
    """Groups over several batches, null keys and a hot key; one call takes many groups."""
    rows = [(i % 97 if i % 5 else None, "hot" if i % 3 else f"t{i % 7}", i) for i in range(4000)]
    df = spark.createDataFrame(rows + [(1, "hot", i) for i in range(2000)], "k int, t string, v bigint").repartition(3)

    def add(g):
        return g.groupby(["k", "t"], sort=False, dropna=False, as_index=False).agg(n=("n", "sum"), v=("v", "max"))

    def reduce_(g):
        return add(g).assign(groups=g.groupby(["k", "t"], dropna=False).ngroups)

    mapper = lambda d: d.select("k", "t", F.lit(1).cast("bigint").alias("n"), "v")
    want = {(r.k, r.t): (r.n, r.v) for r in df.groupBy("k", "t").agg(F.count("*").alias("n"), F.max("v").alias("v")).collect()}
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "50")
    try:
        for combiner in (None, add):
            got = relational.map_reduce_groups(df, mapper, ["k", "t"], reduce_, "k double, t string, n bigint, v bigint, groups bigint", combiner, many=True).collect()
            assert len(got) == len(want)
            assert {(None if r.k is None or pd.isna(r.k) else int(r.k), r.t): (r.n, r.v) for r in got} == want
            assert max(r.groups for r in got) > 1
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_products_are_refused_when_large(spark):
    assert relational.product(spark.range(5), spark.range(3).withColumnRenamed("id", "x")).count() == 15
    with pytest.raises(ValueError):
        relational.product(spark.range(5), spark.range(30).withColumnRenamed("id", "x"), most=20)


def test_digit_sort_skips_what_is_done():
    h = np.random.default_rng(3).integers(0, 1 << 63, 20_000, np.uint64)
    order, moved = baselines.digit_sort(h)
    assert (h[order] == np.sort(h)).all() and moved < 4 * len(h)
    same = np.full(500, 77, np.uint64)
    assert baselines.digit_sort(same)[1] <= 500


def test_zipf_keys_beyond_the_table(spark):
    top = 3 * workloads.ZIPF_TABLE
    got = workloads.zipf_keys(spark.range(30_000), "id", top).withColumn("u", workloads.u_of("id", 0)).toPandas()
    assert (np.searchsorted(workloads.zipf_cumulative(top), got.u.to_numpy()) + 1 == got.key).all()
    assert workloads.zipf_keys(spark.range(1000), "id", 10**8).agg(F.max("key")).head()[0] <= 10**8


def test_apply_sees_whole_groups(spark):
    df = spark.createDataFrame([(i % 7 if i % 11 else None, i) for i in range(500)], "k int, v int").repartition(4)
    fn = lambda g: pd.DataFrame({"k": [g.k.iloc[0]], "n": [len(g)]})
    got = {(None if pd.isna(r.k) else int(r.k)): r.n for r in relational.semisort_apply(df, ["k"], fn, "k double, n bigint").collect()}
    assert got == {r.k: r.n for r in df.groupBy("k").agg(F.count("*").alias("n")).collect()}


def test_set_operations(spark):
    a, b = spark.createDataFrame([(1,), (1,), (2,), (None,)], "k int"), spark.createDataFrame([(2,), (None,), (5,)], "k int")
    rows = lambda kind: sorted(str(r.k) for r in relational.semisort_setop(a, b, kind).collect())
    assert rows("intersect") == ["2", "None"] and rows("except") == ["1"] and rows("union") == ["1", "2", "5", "None"]


def test_workloads(spark):
    df = spark.range(5000)
    for family, x, ok in (("uniform", 7, lambda k: k.between(1, 7).all()), ("exponential", 20.0, lambda k: (k >= 0).all()), ("zipf", 50, lambda k: k.between(1, 50).all())):
        k = workloads.with_keys(df, "id", family, x).toPandas().key
        assert ok(k)
    assert abs(workloads.with_keys(df, "id", "exponential", 20.0).agg(F.avg("key")).head()[0] - 19.5) < 1.5
    z = workloads.with_keys(df, "id", "zipf", 50).filter("key = 1").count() / 5000
    assert abs(z - 1 / np.sum(1 / np.arange(1, 51))) < 0.03


def test_generator_source(spark):
    generator.register(spark)
    df = spark.read.format("semisort_keys").option("rows", 2500).option("family", "zipf").option("parameter", 40).option("parts", 3).load()
    assert df.count() == 2500 and df.select("rid").distinct().count() == 2500
    assert df.filter("key < 1 or key > 40").count() == 0


def test_sinks(spark, small, tmp_path):
    from semisort_engine.operators.semisort import semisort

    got = semisort(tables.read_table(spark, small, "orders").select("o_custkey", "o_orderkey"), "o_custkey")
    tables.write_semisorted(got, str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out/rows")).count() == 1500
    assert spark.read.json(str(tmp_path / "out/plan")).count() == len(got.plan.buckets)
    for fmt, schema in (("csv", "o_custkey bigint, o_orderkey bigint"), ("json", "o_custkey bigint, o_orderkey bigint"), ("orc", None)):
        got.df.write.format(fmt).save(str(tmp_path / fmt))
        assert tables.read_any(spark, str(tmp_path / fmt), fmt, schema).count() == 1500
    spark.sql("drop table if exists bucketed_orders")
    tables.write_bucketed(got.df, "bucketed_orders", ["o_custkey"], 4)
    assert spark.table("bucketed_orders").count() == 1500
    spark.sql("drop table bucketed_orders")


def test_touches_are_linear():
    for m in ("semisort", "radix", "named_int_sort", "hash_table", "count_then_place", "scatter_pack"):
        assert measures.touches(m, 2000, 125) / 2000 == pytest.approx(measures.touches(m, 200_000, 12_500) / 200_000)
    assert measures.touches("semisort", 10**6, 62_500) < measures.touches("radix", 10**6)
    assert measures.expected_collisions(10**9, 64) == pytest.approx(0.027, abs=0.001)


def test_experiments_give_their_rows(spark, small):
    from semisort_engine import experiments

    assert {r["input"] for r in experiments.once(spark, small)} == {"uniform", "exponential"}
    for r in experiments.phases(spark, small):
        assert 99 < sum(v for k, v in r.items() if k.endswith("_pct")) < 101
    assert [r["placement"] for r in experiments.slots(spark, small)] == ["probe", "rounds"] * 2
    assert all(r["n_sample"] > 0 for r in experiments.clustered(spark, small))
