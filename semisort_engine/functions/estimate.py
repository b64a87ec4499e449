"""Size bounds from sample counts, as columns and as numbers."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def _scale(n: float, c: float) -> float:
    return c * math.log(max(n, 3))


def size_bound(s: Column | float, n: float, p: float, c: float = 1.25) -> Column | float:
    """More records than this, given ``s`` of them in the sample, have a chance of at most n^-c."""
    a = _scale(n, c)
    root = F.sqrt(F.lit(a * a) + 2 * a * s) if isinstance(s, Column) else math.sqrt(a * a + 2 * a * s)
    return (s + a + root) / p


def size_bound_inverse(x: Column | float, n: float, p: float, c: float = 1.25) -> Column | float:
    """The sample count whose bound is ``x``; for p x of at least 2 c ln n."""
    a = _scale(n, c)
    root = F.sqrt(2 * a * p * x) if isinstance(x, Column) else math.sqrt(2 * a * p * x)
    return p * x - root


def capacity(bound: Column | float, alpha: float = 1.1, pow2: bool = True) -> Column | int:
    """Slots for a bucket of at most ``bound`` records."""
    if isinstance(bound, Column):
        wide = F.ceil(bound * alpha)
        return F.pow(F.lit(2.0), F.ceil(F.log2(wide))).cast("bigint") if pow2 else wide.cast("bigint")
    wide = math.ceil(bound * alpha)
    return 1 << (wide - 1).bit_length() if pow2 else wide


def coarse_bound(count: Column | float, n: float, c: float = 2.0) -> Column | float:
    """The looser bound of the bottom-up integer sort: c max(log^2 n, count log n)."""
    lg = math.log2(max(n, 2))
    return c * F.greatest(F.lit(lg * lg), count * lg) if isinstance(count, Column) else c * max(lg * lg, count * lg)


def auto_probability(n: int, delta: int = 16, buckets: int = 1 << 20) -> float:
    """1/16 while that is cheap; on more rows just what sizes ``buckets`` buckets."""
    return min(1 / 16, delta * buckets / max(n, 1))


def default_range_bits(n: int, most: int = 20) -> int:
    """About n / log^2 n ranges, as a power of two."""
    lg = math.log2(max(n, 4))
    return max(0, min(most, int(math.log2(max(1.0, n / (lg * lg))))))


def planned_range_bits(n: int, partitions: int, most: int = 20) -> int:
    """Ranges that a plan needs: 64 for each partition, so that cuts between them are even, 2^10 at least, and never
    more than about n / log^2 n."""
    return min(default_range_bits(n, most), max(10, 6 + math.ceil(math.log2(max(1, partitions)))))


def expected_heavy_share(multiplicities: dict[int, int], p: float, delta: int, strict: bool = True) -> float:
    """Share of records whose key is heavy: keys of m records are sampled Poisson(m p) times.

    ``multiplicities``: how many keys have m records.
    """
    total = sum(m * k for m, k in multiplicities.items())
    most = delta if strict else delta - 1
    heavy = 0.0
    for m, k in multiplicities.items():
        mean = m * p
        below = sum(math.exp(-mean + i * math.log(mean) - math.lgamma(i + 1)) for i in range(most + 1)) if mean else 1.0
        heavy += m * k * max(0.0, 1 - below)
    return heavy / total if total else 0.0


def register_sql(spark: SparkSession) -> None:
    """``ss_size_bound(s, n, p, c)`` and the aggregate ``ss_mode(x)`` as vectorized functions, ``ss_plan_ranges(bits)``
    and ``ss_zipf_weights(m)`` as table functions."""

    @F.pandas_udf("double")
    def ss_size_bound(s: pd.Series, n: pd.Series, p: pd.Series, c: pd.Series) -> pd.Series:
        a = c * n.clip(lower=3).map(math.log)
        return (s + a + (a * a + 2 * s * a).map(math.sqrt)) / p

    @F.udtf(returnType="range_id int, lo double, hi double")
    class PlanRanges:
        def eval(self, bits: int) -> Iterator[tuple[int, float, float]]:
            for i in range(1 << bits):
                yield i, i / (1 << bits), (i + 1) / (1 << bits)

    @F.pandas_udf("string")
    def ss_mode(x: pd.Series) -> str:
        counts = x.value_counts()
        return min(counts.index[counts == counts.max()]) if len(counts) else None

    @F.udtf(returnType="i bigint, weight double, cumulative double")
    class ZipfWeights:
        def eval(self, m: int) -> Iterator[tuple[int, float, float]]:
            total, sofar = sum(1 / i for i in range(1, m + 1)), 0.0
            for i in range(1, m + 1):
                sofar += 1 / i
                yield i, 1 / i / total, sofar / total

    spark.udf.register("ss_mode", ss_mode)
    spark.udtf.register("ss_zipf_weights", ZipfWeights)
    spark.udf.register("ss_size_bound", ss_size_bound)
    spark.udtf.register("ss_plan_ranges", PlanRanges)
