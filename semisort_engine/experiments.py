"""The experiments, re-expressed on the given tables: ``python -m semisort_engine.experiments NAME [SF_DIR]``.

Each prints one JSON line for each measured row. Seconds are of whole reorders of resident input into a sink that keeps
nothing; heavy shares and space come from plans.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
from collections.abc import Callable, Iterator
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semisort_engine import measures, workloads
from semisort_engine.functions.keys import HASH, with_key_hash
from semisort_engine.operators import audit, baselines
from semisort_engine.operators.semisort import SemisortOptions, dense_positions, semisort
from semisort_engine.session import local_session
from semisort_engine.sources.tables import read_table

Rows = Iterator[dict]


def records(spark: SparkSession, d: str, family: str, x: float, n: int | None = None) -> DataFrame:
    """lineitem as records of a key and a payload, resident; ``n``: its first rows."""
    rows = read_table(spark, d, "lineitem", "rid").select("rid", F.xxhash64("rid").alias("payload"))
    rows = rows.filter(F.col("rid") < n) if n else rows
    df = workloads.with_keys(rows, "rid", family, x).cache()
    df.count()
    return df


def representative(spark: SparkSession, d: str, n: int | None = None) -> Iterator[tuple[str, DataFrame]]:
    """Only light keys, and about 70 % heavy records."""
    total = n or read_table(spark, d, "lineitem").count()
    yield "uniform", records(spark, d, "uniform", total, n)
    yield "exponential", records(spark, d, "exponential", total / 1000, n)


def timed(df: DataFrame, opts: SemisortOptions | None = None) -> float:
    return measures.seconds(lambda: semisort(df, "key", opts).df)


def distributions(spark: SparkSession, d: str) -> Rows:
    """Heavy share and time of the seventeen inputs, and the spread of times."""
    n, times = read_table(spark, d, "lineitem").count(), []
    for name, family, x in workloads.distributions(n):
        df = records(spark, d, family, x)
        times.append(timed(df))
        yield {"input": name, "parameter": x, "heavy_pct": measures.heavy_share(df, "key", "rid").head().heavy_pct, "seconds": times[-1]}
        df.unpersist()
    yield {"slowest_over_fastest": max(times) / min(times)}


def threads(spark: SparkSession, d: str) -> Rows:
    """Speedup with cores: a process for each number of them."""
    first: dict[str, float] = {}
    for cores in (1, 2, 4, 8):
        env = os.environ | {"SEMISORT_CORES": str(cores)}
        said = subprocess.run([sys.executable, "-m", "semisort_engine.experiments", "once", d], env=env, capture_output=True, text=True, check=True)
        for line in said.stdout.splitlines():
            row = json.loads(line)
            first.setdefault(row["input"], row["seconds"])
            yield row | {"cores": cores, "speedup": first[row["input"]] / row["seconds"]}


def once(spark: SparkSession, d: str) -> Rows:
    for name, df in representative(spark, d):
        yield {"input": name, "seconds": timed(df)}


def phases(spark: SparkSession, d: str) -> Rows:
    for name, df in representative(spark, d):
        took = measures.phases(df, ["key"])
        yield {"input": name} | took | {f"{k}_pct": 100 * v / sum(took.values()) for k, v in took.items()}


def sizes(spark: SparkSession, d: str) -> Rows:
    """Growing inputs: records a second, and the ratio to moving them once."""
    total = read_table(spark, d, "lineitem").count()
    for part in (0.01, 0.025, 0.05, 0.1, 0.25, 0.5, 1.0):
        n = int(total * part)
        for name, df in representative(spark, d, n):
            s = measures.seconds(lambda df=df: semisort(df, "key", with_pos=True).df)
            floor = measures.seconds(lambda df=df: baselines.scatter_pack(df, "rid"))
            yield {"n": n, "input": name, "seconds": s, "records_per_second": n / s, "over_scatter_pack": s / floor}
            df.unpersist()


def rivals(spark: SparkSession, d: str) -> Rows:
    """Radix, sample and library sorts, Spark's shuffle, hash tables in one task, and range reduction first."""
    for name, df in representative(spark, d):
        hashed = with_key_hash(df, ["key"]).cache()
        hashed.count()
        base = timed(df)
        others: dict[str, Callable[[], DataFrame]] = {
            "radix_sort": lambda h=hashed: baselines.radix_sort(h)[0],
            "sample_sort": lambda h=hashed: baselines.sample_sort(h),
            "global_sort": lambda h=hashed: baselines.global_sort(h),
            "hash_exchange": lambda df=df: baselines.hash_exchange(df, ["key"]),
            "hash_chain": lambda h=hashed: baselines.hash_chain(h),
            "hash_vectors": lambda h=hashed: baselines.hash_vectors(h),
            "hash_open_chain": lambda h=hashed: baselines.hash_open_chain(h),
            "hash_int_sort": lambda h=hashed: baselines.hash_int_sort(h),
            "count_then_place": lambda h=hashed: baselines.count_then_place(h, ["key"], "rid"),
            "named_int_sort": lambda df=df: baselines.named_int_sort(df, ["key"], "rid")[0],
        }
        yield {"input": name, "method": "semisort", "seconds": base, "over_semisort": 1.0}
        for method, make in others.items():
            s = measures.seconds(make, 1)
            yield {"input": name, "method": method, "seconds": s, "over_semisort": s / base}


def options(spark: SparkSession, d: str) -> Rows:
    """Merging, local sorts, sampling, heavy split, and the parameters: time, heavy keys, space, overflow."""
    tried = {"default": {}, "no_merge": {"merge_small": False}, "no_split": {"split": False}, "strata": {"sample_mode": "strata", "row_id": "rid"}, "named": {"hash_mode": "named"}}
    tried |= {f"local_{x}": {"local": x} for x in ("bucket", "naming", "hybrid")}
    tried |= {f"p_1/{q}_delta_{x}": {"p": 1 / q, "delta": x} for q in (4, 16, 64) for x in (8, 16, 32)}
    tried |= {f"ranges_2^{b}": {"light_ranges": 1 << b} for b in (4, 8, 12, 16)}
    for name, df in representative(spark, d):
        for variant, more in tried.items():
            opts = replace(SemisortOptions(), **more)
            got = semisort(df, "key", replace(opts, las_vegas=True, max_attempts=1))
            yield {"input": name, "options": variant, "seconds": timed(df, opts)} | {k: got.report[k] for k in ("n_heavy_keys", "n_light_buckets", "space_ratio", "overflow_buckets")}


def slots(spark: SparkSession, d: str) -> Rows:
    """Slots given by probing and by rounds, the heavy arrays packed by intervals: extra probes, rounds, space."""
    for name, df in representative(spark, d, 2_000):
        for way in ("probe", "rounds"):
            got = semisort(df, "key", placement=way, pack_mode="intervals", with_pos=True, row_id="rid")
            yield {"input": name, "placement": way, "rows": got.df.count()} | {k: got.report[k] for k in ("trials", "space_ratio", "sum_capacity")}


def bounds(spark: SparkSession, d: str) -> Rows:
    """Keys with more records than their bound, over twenty seeds and several natural keys."""
    for table, key, rid in (("events", "user_id", "event_id"), ("orders", "o_custkey", "o_orderkey"), ("documents", "lang", "doc_id")):
        hashed = with_key_hash(read_table(spark, d, table).select(key, rid), [key], family="portable").cache()
        found = audit.bound_violations(hashed, HASH, rid, 1 / 16, list(range(20))).agg(F.sum("n_keys"), F.sum("violations")).head()
        yield {"key": key, "keys_times_seeds": found[0], "violations": found[1]}


def clustered(spark: SparkSession, d: str) -> Rows:
    """Both ways of sampling on input that is ordered by key."""
    for name, df in representative(spark, d):
        ordered = dense_positions(df.repartition(1).sortWithinPartitions("key")).drop("rid").withColumnRenamed("pos", "rid").cache()
        for mode in ("bernoulli", "strata"):
            got = semisort(ordered, "key", SemisortOptions(sample_mode=mode, row_id="rid", las_vegas=True, max_attempts=1))
            yield {"input": name, "sampling": mode} | {k: got.report[k] for k in ("n_sample", "n_heavy_keys", "overflow_buckets")}


EXPERIMENTS = {f.__name__: f for f in (distributions, threads, once, phases, sizes, rivals, options, slots, bounds, clustered)}


def main(name: str, d: str = "/root/testdata/sf0.1") -> None:
    cores = int(os.environ.get("SEMISORT_CORES", "8"))
    spark = local_session(cores, partitions=cores)
    spark.sparkContext.setLogLevel("ERROR")
    for row in EXPERIMENTS[name](spark, d):
        print(json.dumps(row), flush=True)


if __name__ == "__main__":
    main(*sys.argv[1:])
