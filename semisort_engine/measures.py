"""Cost and accuracy measures: time, phases, heavy shares, touches, space."""

from __future__ import annotations

import math
import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from semisort_engine.functions.keys import HASH, range_index
from semisort_engine.operators.semisort import SemisortOptions, SemisortResult, semisort
from semisort_engine.plans.sampling import draw_sample, sample_runs, split_heavy


def seconds(make: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median time of one whole reorder, written to the sink that keeps nothing."""
    took = []
    for _ in range(repeats):
        at = time.time()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.time() - at)
    return statistics.median(took)


def heavy_share(df: DataFrame, key: str, rid: str, p: float = 1 / 16, delta: int = 16, strict: bool = True, seed: int = 0) -> DataFrame:
    """``n, n_sample, n_heavy_keys, heavy_records, heavy_pct``."""
    sample = draw_sample(df, p, "bernoulli", seed, rid, portable=True)
    heavy, _ = split_heavy(sample_runs(sample, key), delta, strict)
    counts = df.groupBy(F.col(key).alias("h")).agg(F.count("*").alias("m"))
    found = counts.join(heavy, "h", "left")
    is_heavy = F.col("s").isNotNull()
    total = F.sum("m")
    records = F.coalesce(F.sum(F.when(is_heavy, F.col("m"))), F.lit(0))
    out = found.agg(total.alias("n"), F.count("s").alias("n_heavy_keys"), records.alias("heavy_records"))
    return out.select("n", F.lit(sample.count()).cast("bigint").alias("n_sample"), "n_heavy_keys", "heavy_records", F.round(F.col("heavy_records") * 100.0 / F.col("n"), 6).alias("heavy_pct"))


def light_load(hashed: DataFrame, counts: DataFrame, bits: int, width: int = 64, delta: int = 16) -> DataFrame:
    """``range_id, n_rows, n_keys, keys_within, rows_within``: load of each light range against log^2 n distinct keys and
    log^3 n records. Records of heavy keys aren't in it."""
    lg = math.log2(max(hashed.count(), 2))
    heavy, _ = split_heavy(counts, delta)
    light = hashed.join(heavy, F.col(HASH) == F.col("h"), "left_anti")
    load = light.groupBy(range_index(F.col(HASH), bits, width).cast("bigint").alias("range_id")).agg(F.count("*").alias("n_rows"), F.count_distinct(HASH).alias("n_keys"))
    return load.select("*", (F.col("n_keys") <= lg * lg).alias("keys_within"), (F.col("n_rows") <= lg**3).alias("rows_within"))


def phases(df: DataFrame, keys: list[str], opts: SemisortOptions | None = None) -> dict[str, float]:
    """Seconds of each phase, every phase settled before the next; a fused run is faster."""
    from dataclasses import replace

    got = semisort(df, keys, replace(opts or SemisortOptions(), with_pos=True), profile=True)
    return got.phases


def touches(method: str, n: int, sample: int = 0, heavy: int = 0, probes: int = 0, passes: int = 8, k: int = 1, moved: int | None = None) -> float:
    """Record reads and writes of a method, from what it does: for comparing work without a clock. ``moved``: records
    that the passes of a radix sort move, when counted; else all, ``passes`` times."""
    light = n - heavy
    lg = math.log2(max(n, 2))
    return {
        "semisort": n + 2 * sample + n + n + probes + 2 * light + heavy + light + n,
        "radix": 2 * (n * passes if moved is None else moved),
        "named_int_sort": 2 * n + sample + 2 * n + 2 * n * (k + 2) + 2 * n,
        "comparison": n * lg + 2 * n,
        "hash_table": 2 * n,
        "count_then_place": 5 * n,
        "scatter_pack": 4 * n,
    }[method]


def depth(method: str, n: int, alpha: float = 1.1, passes: int = 8, k: int = 1, rounds: float | None = None) -> float:
    """Longest chain of dependent steps of a method, all hidden constants 1: a scan, a pack or a sort of a sample is log n
    long; random placement is as long as its rounds (expected, when not counted); one thread's table is as long as its work."""
    lg = math.log2(max(n, 2))
    rounds = expected_rounds(n, alpha) if rounds is None else rounds
    return {
        "semisort": lg + lg + rounds + lg + lg,
        "radix": passes * lg,
        "named_int_sort": lg + rounds + lg * (k + 2),
        "comparison": lg * lg,
        "hash_table": 2.0 * n,
        "count_then_place": 2.0 * n + lg,
        "scatter_pack": rounds + lg,
    }[method]


def plan_counts(result: SemisortResult) -> dict[str, float]:
    """What the work of a planned semisort depends on, from its own plan: records, sample, and records of heavy keys as
    the sample estimates them."""
    r = result.report
    return {"n": r["n"], "sample": r["n_sample"], "heavy": min(r["n"], round(r["heavy_sample"] / r["p"])), "probes": r["trials"]}


def stage_depth(df: DataFrame) -> int:
    """The longest chain of stages in a plan: one more than the exchanges on it."""
    lines = df._jdf.queryExecution().executedPlan().toString().splitlines()
    path: list[tuple[int, int]] = []
    most = 0
    for line in lines:
        name = line.lstrip(" :|+-*0123456789()")
        at = len(line) - len(line.lstrip(" :|+-"))
        while path and path[-1][0] >= at:
            path.pop()
        here = (path[-1][1] if path else 0) + (name.startswith("Exchange ") or "RepartitionById" in name.split(" ")[0])
        path.append((at, here))
        most = max(most, here)
    return most + 1


def expected_collisions(keys: int, bits: int) -> float:
    """Pairs of distinct keys that share a hash of ``bits`` bits."""
    return keys * (keys - 1) / 2 ** (bits + 1)


def expected_rounds(n: int, alpha: float) -> float:
    return alpha / (alpha - 1) * math.log2(max(n, 2))
