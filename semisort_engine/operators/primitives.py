"""Building blocks: ordered parts, prefix sums, packing and naming, each without a global window."""

from __future__ import annotations

from itertools import accumulate

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.session import settled, shuffle_width


def constant_array(values: np.ndarray, kind: str = "bigint") -> Column:
    """``values`` as one constant, which the planner folds. A literal array crosses to the JVM one element at a time, which
    for 2^16 of them takes ten seconds."""
    if not len(values):
        return F.array().cast(f"array<{kind}>")
    return F.split(F.lit(",".join(map(str, values.tolist()))), ",").cast(f"array<{kind}>")


def in_ordered_parts(df: DataFrame, order: list[str], parts: int | None = None) -> DataFrame:
    """Rows in ascending range partitions, numbered ``_ss_pid`` and settled so that the numbers hold."""
    ranged = df.repartitionByRange(parts or shuffle_width(df.sparkSession), *order)
    return settled(ranged.withColumn("_ss_pid", F.spark_partition_id()))


def part_bases(parts: DataFrame, amount: Column) -> tuple[np.ndarray, float]:
    """What lies before each ordered part, and the total: a sum for each part is all that reaches the driver."""
    sums = {r.pid: r.v for r in parts.groupBy(F.col("_ss_pid").alias("pid")).agg(F.sum(amount).alias("v")).collect()}
    wide = (max(sums) + 1) if sums else 0
    values = [sums.get(i) or 0 for i in range(wide)]
    ends = list(accumulate(values))
    return np.array([0, *ends[:-1]] if ends else []), ends[-1] if ends else 0


def base_column(bases: np.ndarray, kind: str = "bigint") -> Column:
    """The base of a row's part, from a constant array."""
    if not len(bases):
        return F.lit(0).cast(kind)
    return F.get(constant_array(bases.astype(np.int64 if kind == "bigint" else float), "bigint" if kind == "bigint" else "double"), F.col("_ss_pid")).cast(kind)


def prefix_sum(df: DataFrame, value: str, order: list[str], kind: str = "bigint") -> tuple[DataFrame, float]:
    """Adds ``before``, the sum of ``value`` over earlier rows by ``order``; also gives the whole sum."""
    parts = in_ordered_parts(df, order)
    bases, total = part_bases(parts, F.col(value))
    inside = W.partitionBy("_ss_pid").orderBy(*order).rowsBetween(W.unboundedPreceding, -1)
    before = base_column(bases, kind) + F.coalesce(F.sum(value).over(inside), F.lit(0)).cast(kind)
    return parts.withColumn("before", before).drop("_ss_pid"), total


def pack(df: DataFrame, flag: Column, order: list[str]) -> DataFrame:
    """Rows whose flag is true, with their dense place ``pos`` among them by ``order``."""
    kept, _ = prefix_sum(df.filter(flag).withColumn("_ss_one", F.lit(1)), "_ss_one", order)
    return kept.withColumnRenamed("before", "pos").drop("_ss_one")


def pack_intervals(slots: DataFrame, total: int, intervals: int = 1000) -> DataFrame:
    """Packs occupied ``slot`` numbers of an array of ``total`` slots: each interval alone, then by interval counts."""
    wide = max(1, -(-total // intervals))
    rows = slots.withColumn("interval", F.floor(F.col("slot") / wide))
    counts = rows.groupBy("interval").agg(F.count("*").alias("n"))
    before = W.orderBy("interval").rowsBetween(W.unboundedPreceding, -1)  # at most ``intervals`` rows
    bases = counts.select("interval", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    inside = F.row_number().over(W.partitionBy("interval").orderBy("slot")) - 1
    return rows.withColumn("_ss_in", inside).join(F.broadcast(bases), "interval").withColumn("pos", F.col("base") + F.col("_ss_in")).drop("interval", "base", "_ss_in")


def name_keys(df: DataFrame, keys: list[str], within: str | None = None) -> DataFrame:
    """Adds ``name``: a label from 0 for each distinct key, globally dense or dense within each ``within``."""
    if within:
        return df.withColumn("name", (F.dense_rank().over(W.partitionBy(within).orderBy(*keys)) - 1).cast("bigint"))
    names = df.select(*keys).distinct().withColumn("_ss_one", F.lit(1))
    named, _ = prefix_sum(names, "_ss_one", keys)
    named = named.select(*[F.col(k).alias(f"_ss_k{i}") for i, k in enumerate(keys)], F.col("before").alias("name"))
    same = [df[k].eqNullSafe(named[f"_ss_k{i}"]) for i, k in enumerate(keys)]
    on = same[0]
    for c in same[1:]:
        on = on & c
    return df.join(named, on).drop(*[f"_ss_k{i}" for i in range(len(keys))])
