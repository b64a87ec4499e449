"""Key distributions over the rows of a given table: uniform, exponential, Zipfian."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from semisort_engine.functions.keys import unit

#: Parameter over n, largest share of duplicates first.
EXPONENTIAL = (1e-6, 1e-5, 1e-4, 1e-3, 3e-3, 1e-2)
UNIFORM = (1e-7, 1e-3, 3.2e-3, 5e-3, 1e-2, 1.0)
ZIPF = (1e-4, 1e-3, 1e-2, 1e-1, 1.0)
#: Zipf weights kept in a plan; keys beyond them come from a formula.
ZIPF_TABLE = 1 << 14


def u_of(rid: str, seed: int) -> Column:
    """Independent of the sampling choice, which hashes the same ids."""
    return unit(F.concat(F.lit(f"key{seed}:"), F.col(rid).cast("string")))


def uniform_keys(df: DataFrame, rid: str, top: int, seed: int = 0) -> DataFrame:
    return df.withColumn("key", (F.floor(u_of(rid, seed) * top) + 1).cast("bigint"))


def exponential_keys(df: DataFrame, rid: str, mean: float, seed: int = 0) -> DataFrame:
    return df.withColumn("key", F.floor(F.log(1 - u_of(rid, seed)) * -mean).cast("bigint"))


def zipf_cumulative(top: int) -> np.ndarray:
    weights = 1 / np.arange(1, top + 1)
    return np.cumsum(weights) / weights.sum()


def harmonic(i: Column | float) -> Column | float:
    """The harmonic number of ``i``, to double precision for ``i`` of a few thousand or more."""
    log = F.log(i) if isinstance(i, Column) else float(np.log(i))
    return log + np.euler_gamma + 1 / (2 * i) - 1 / (12 * i * i)


def zipf_keys(df: DataFrame, rid: str, top: int, seed: int = 0) -> DataFrame:
    """The smallest i whose cumulative weight reaches u: a binary search in a constant array of the first ``ZIPF_TABLE``
    keys, and for the others, whose cumulative weight is smooth, the inverse of the harmonic numbers. Any number of keys."""
    head = min(top, ZIPF_TABLE)
    total = float((1 / np.arange(1, top + 1)).sum()) if top <= ZIPF_TABLE else harmonic(top)
    table = F.lit(np.cumsum(1 / np.arange(1, head + 1)) / total)
    steps, step = [], 1 << (head.bit_length() - 1)
    while step:
        steps.append(step)
        step >>= 1
    u = F.col("_u")
    key = F.aggregate(F.array(*[F.lit(s) for s in steps]), F.lit(0), lambda a, s: F.when(F.get(table, a + s - 1) < u, a + s).otherwise(a)).cast("bigint") + 1
    if top > head:
        near = F.floor(F.exp(u * total - np.euler_gamma) - 0.5)
        above = lambda d: F.when(harmonic(near + d) < u * total, 1).otherwise(0)
        far = (near - 1 + above(-1) + above(0) + above(1)).cast("bigint")
        key = F.when(key <= head, key).otherwise(F.greatest(far, F.lit(head + 1)))
    return df.withColumn("_u", u_of(rid, seed)).withColumn("key", F.least(key, F.lit(top)).cast("bigint")).drop("_u")


def distributions(n: int) -> list[tuple[str, str, float]]:
    """The seventeen inputs (name, family, parameter) at ``n`` records, parameters in the published proportion to n."""
    out = [(f"exponential_{i}", "exponential", x * n) for i, x in enumerate(EXPONENTIAL, 1)]
    out += [(f"uniform_{i}", "uniform", max(10, round(x * n))) for i, x in enumerate(UNIFORM, 1)]
    return out + [(f"zipf_{i}", "zipf", max(1, round(x * n))) for i, x in enumerate(ZIPF, 1)]


def with_keys(df: DataFrame, rid: str, family: str, parameter: float, seed: int = 0) -> DataFrame:
    if family == "exponential":
        return exponential_keys(df, rid, parameter, seed)
    return (uniform_keys if family == "uniform" else zipf_keys)(df, rid, int(parameter), seed)
