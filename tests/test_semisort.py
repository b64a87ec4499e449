"""The semisort: contiguity, permutation, determinism, edge cases, plan shape."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from semisort_engine.functions import estimate
from semisort_engine.functions.keys import HASH, key_hash, with_key_hash
from semisort_engine.operators import audit
from semisort_engine.operators.semisort import SemisortOptions, exchange, make_plan, route, semisort
from semisort_engine.plans.placement_plan import build_plan, merge_small
from semisort_engine.queries import VARIANTS
from semisort_engine.sources.tables import read_table


def one_run_each(df, keys):
    assert audit.contiguity(df, keys).filter("n_runs <> 1").count() == 0


@pytest.mark.parametrize("parts", [1, 3, 17])
@pytest.mark.parametrize("key", ["l_partkey", "l_suppkey", "l_returnflag"])
def test_contiguous_however_partitioned(spark, small, key, parts):
    df = read_table(spark, small, "lineitem").select(key, "l_orderkey", "l_quantity").repartition(parts)
    got = semisort(df, key, with_pos=True, seed=parts).df
    one_run_each(got, [key])
    assert audit.same_rows(df, got.select(*df.columns))
    assert got.agg(F.min("pos"), F.max("pos"), F.count_distinct("pos")).head() == (0, df.count() - 1, df.count())


@pytest.mark.parametrize("name", sorted(VARIANTS))
def test_variants(spark, small, name):
    df = read_table(spark, small, "events").select("event_id", "user_id")
    got = semisort(df, "user_id", SemisortOptions(**{**VARIANTS[name], "with_pos": True}))
    one_run_each(got.df, ["user_id"])
    assert audit.same_rows(df, got.df.select(*df.columns))


@pytest.mark.parametrize(
    ("rows", "kind"),
    [
        ([], "bigint"),
        ([(None,)], "bigint"),
        ([(1,)] * 500, "bigint"),
        ([(i,) for i in range(500)], "bigint"),
        ([(None,), (1,), (None,), (-(1 << 63),), ((1 << 63) - 1,)] * 20, "bigint"),
        ([(0.0,), (-0.0,), (float("nan"),), (float("inf"),), (None,)] * 9, "double"),
        ([("",), (None,), ("a",)] * 9, "string"),
        ([([1, None],), ([None, 1],), (None,), ([],)] * 9, "array<int>"),
        ([((1, None),), ((None, 1),), (None,)] * 9, "struct<a:int,b:int>"),
    ],
)
def test_edge_inputs(spark, rows, kind):
    df = spark.createDataFrame(rows, f"k {kind}")
    got = semisort(df, "k", with_pos=True, p=1.0 if len(rows) > 20 else None).df
    assert got.count() == len(rows)
    one_run_each(got, ["k"])


def test_composite_nulls_stay_apart(spark):
    df = spark.createDataFrame([(None, 1), (1, None), (None, None), (1, 1)] * 50, "a int, b int")
    got = audit.contiguity(semisort(df, ["a", "b"], with_pos=True, p=0.5).df, ["a", "b"]).collect()
    assert len(got) == 4 and all(r.n_rows == 50 and r.n_runs == 1 for r in got)
    hashes = df.select(key_hash(df, ["a", "b"]).alias("h")).distinct().count()
    assert hashes == 4


def test_keys_are_checked(spark):
    df = spark.createDataFrame([({"a": 1}, 1)], "m map<string,int>, _ss_x int")
    with pytest.raises(TypeError):
        semisort(df.drop("_ss_x"), "m")
    with pytest.raises(ValueError):
        semisort(df.drop("m"), "_ss_x")


def test_colliding_hashes_stay_apart(spark, small):
    """An 8-bit hash: heavy representatives and real keys in the sort keep the result right."""
    df = read_table(spark, small, "orders").select("o_custkey", "o_orderkey")
    hashed = df.withColumn(HASH, F.shiftleft(F.xxhash64("o_custkey").bitwiseAND(F.lit(255)), 56))
    opts = SemisortOptions(p=0.5, delta=2, light_ranges=16)
    plan, _ = make_plan(hashed, ["o_custkey"], df.count(), opts, 0)
    routed = route(hashed, ["o_custkey"], plan, opts)
    from semisort_engine.operators.semisort import collisions, dense_positions, local_semisort

    assert collisions(hashed, ["o_custkey"]) > 0
    got = dense_positions(local_semisort(exchange(routed, plan.partitions), ["o_custkey"], opts, plan))
    one_run_each(got, ["o_custkey"])
    heavy_keys = routed.filter("_ss_kind = 'heavy'").groupBy("_ss_bucket").agg(F.count_distinct("o_custkey").alias("n"))
    assert heavy_keys.filter("n > 1").count() == 0


def test_overflow_restarts(spark, small):
    df = read_table(spark, small, "events").select("event_id", "user_id")
    got = semisort(df, "user_id", SemisortOptions(p=0.25, c=1e-4, alpha=1.0, pow2=False, merge_small=False, las_vegas=True, with_pos=True))
    assert got.report["attempts"] > 1
    one_run_each(got.df, ["user_id"])


def test_one_exchange_of_whole_rows(spark, small):
    df = read_table(spark, small, "lineitem")
    got = semisort(df, "l_suppkey").df
    plan = got._jdf.queryExecution().executedPlan().toString()
    exchanges = [line for line in plan.splitlines() if "Exchange " in line and "BroadcastExchange" not in line]
    assert len(exchanges) == 1, plan


def test_plan_reads_keys_only(spark, small):
    df = read_table(spark, small, "lineitem")
    hashed = with_key_hash(df, ["l_suppkey"])
    plan = hashed.select("l_suppkey", HASH)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_suppkey:bigint>" in plan


def test_plan_is_the_same_under_repartitioning(spark, small):
    df = read_table(spark, small, "events").select("event_id", "user_id")
    opts = dict(p=0.25, hash_mode="portable", row_id="event_id", light_ranges=32)
    plans = [semisort(df.repartition(k), "user_id", **opts).plan for k in (1, 5)]
    assert plans[0].buckets == plans[1].buckets


@settings(max_examples=100, deadline=None)
@given(st.lists(st.integers(0, 30), min_size=1, max_size=64), st.integers(1, 32))
def test_merged_ranges(counts, delta):
    of = merge_small(np.array(counts), delta)
    sums = np.bincount(of, weights=counts)
    assert of[0] == 0 and set(np.diff(of)) <= {0, 1}
    assert len(sums) == 1 or (sums >= delta).all()


@given(st.floats(0, 1e6), st.integers(3, 10**12), st.sampled_from([1 / 4, 1 / 16, 1 / 64]))
def test_bound_and_its_inverse(s, n, p):
    x = estimate.size_bound(s, n, p)
    assert x >= s / p
    assert abs(estimate.size_bound_inverse(x, n, p) - s) <= 1e-6 * max(1, s) + 1e-3
    assert estimate.size_bound(s + 1, n, p) > x
    assert estimate.capacity(x) >= 1.1 * x


def test_bound_at_zero_and_worked_value():
    import math

    assert estimate.size_bound(0, 60_000, 1 / 16) == pytest.approx(2 * 1.25 * math.log(60_000) * 16)
    assert estimate.size_bound_inverse(estimate.size_bound(37, 60_000, 1 / 16), 60_000, 1 / 16) == pytest.approx(37)


def test_partitions_are_even(spark, medium):
    """By default two partitions for each of the session's, none over twice an even share; a hot key is cut."""
    df = read_table(spark, medium, "lineitem", "rid").select("rid", "l_partkey", F.when(F.col("rid") % 2 == 0, -1).otherwise(F.col("l_partkey")).alias("k"))
    for key in ("l_partkey", "k"):
        got = semisort(df, key, keep_internal=True)
        sizes = [r["count"] for r in got.df.groupBy("_ss_part").count().collect()]
        even = 60_000 / (2 * int(spark.conf.get("spark.sql.shuffle.partitions")))
        assert len(sizes) >= 8 and max(sizes) <= 2 * even


def test_unknown_options_are_refused():
    for bad in ({"local": "x"}, {"placement": "x"}, {"bits": 32}, {"pack_mode": "intervals"}, {"hash_mode": "x"}):
        with pytest.raises(ValueError):
            SemisortOptions(**bad)


def test_slots_take_other_ways(spark, small):
    df = read_table(spark, small, "events").select("event_id", "user_id")
    probe = semisort(df, "user_id", placement="probe", pack_mode="intervals", with_pos=True)
    rounds = semisort(df, "user_id", placement="rounds", pack_mode="intervals", with_pos=True)
    assert probe.report["trials"] > 0 and rounds.report["trials"] > 1
    with pytest.raises(ValueError):
        semisort(df, "user_id", placement="probe", c=1e-4, alpha=1.0, pow2=False, merge_small=False, max_attempts=1, p=0.25)


def test_a_slice_is_a_function_of_the_record(spark, small):
    """After a shuffle a repeated task sees rows in another order: slices must not depend on it."""
    from semisort_engine.operators.semisort import order_is_repeatable

    df = read_table(spark, small, "lineitem").select("l_orderkey", "l_linestatus")
    assert order_is_repeatable(df) and not order_is_repeatable(df.repartition(3)) and not order_is_repeatable(df.repartition(3).cache())
    frames = [semisort(df.repartition(k), "l_linestatus", keep_internal=True, target_rows=500, p=0.25).df for k in (2, 5)]
    counts = [f.groupBy("l_orderkey", "l_linestatus").agg(F.count_distinct("_ss_part").alias("n")).filter("n > 1").count() for f in frames]
    assert frames[0].select("_ss_part").distinct().count() > 6 and counts[0] < 1500


def test_plan_layout():
    plan = build_plan([(5, 100), (1 << 60, 40)], np.array([20, 0, 3, 30]), 10_000, 1 / 16, 2, target_rows=700)
    assert [b.kind for b in plan.buckets] == ["heavy", "heavy", "light", "light"]
    offsets = [b.slot_offset for b in plan.buckets]
    assert offsets == [sum(b.capacity for b in plan.buckets[:i]) for i in range(4)]
    assert plan.buckets[0].part_width == 3  # 1600 records at 700 a partition
    assert list(plan.range_bucket) == [2, 3, 3, 3]


def test_expected_heavy_share_of_published_inputs():
    """Uniform inputs at n = 1e8: the strict threshold gives the published shares."""
    for top, share in ((320_000, 75), (500_000, 13), (100_000, 100), (1_000_000, 0)):
        m = 100_000_000 // top
        assert estimate.expected_heavy_share({m: top}, 1 / 16, 16) * 100 == pytest.approx(share, abs=0.6)


def test_heavy_share_meets_expectation(spark, medium):
    from semisort_engine import measures, workloads

    df = read_table(spark, medium, "events").select("event_id")
    for family, x in (("uniform", 32), ("exponential", 10.0), ("zipf", 100)):
        keyed = workloads.with_keys(df, "event_id", family, x)
        counts = [r.m for r in keyed.groupBy("key").agg(F.count("*").alias("m")).collect()]
        multiplicities = {m: counts.count(m) for m in set(counts)}
        want = estimate.expected_heavy_share(multiplicities, 1 / 16, 16) * 100
        got = measures.heavy_share(keyed, "key", "event_id").head().heavy_pct
        assert abs(got - want) < 12


def test_space_stays_linear(spark, medium):
    ratios = []
    for n in (2000, 5000, 10_000):
        df = read_table(spark, medium, "events").filter(F.col("event_id") < n).select("event_id", "user_id")
        ratios.append(semisort(df, "user_id", p=1 / 16).report["space_ratio"])
    assert max(ratios) < 8 and ratios[-1] <= ratios[0] * 1.5


def test_random_orders_of_rows(spark):
    rng = random.Random(3)
    rows = [(rng.randrange(40), i) for i in range(2000)]
    for seed in range(3):
        rng.shuffle(rows)
        df = spark.createDataFrame(rows, "k int, i int").repartition(5)
        got = semisort(df, "k", with_pos=True, seed=seed, p=0.25, target_rows=100).df
        one_run_each(got, ["k"])
