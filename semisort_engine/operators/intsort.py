"""Integer sorts: stable counting sort, unstable randomized sort of a small range, and the bottom-up sort from both."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.functions.estimate import coarse_bound
from semisort_engine.functions.keys import h60
from semisort_engine.operators.placement import probe_slots
from semisort_engine.operators.primitives import prefix_sum
from semisort_engine.plans import sampling
from semisort_engine.session import settled


def counting_sort(df: DataFrame, key: Column, order: str, m: int) -> DataFrame:
    """Adds ``pos``: stable by ``key`` in [0, m), ties by ``order`` (dense from 0).

    Blocks of m records count their values; a scan of the counts by (value, block) says where each block writes.
    """
    rows = df.withColumn("_ss_v", key.cast("bigint")).withColumn("_ss_block", F.floor(F.col(order) / m))
    counts = rows.groupBy("_ss_v", "_ss_block").agg(F.count("*").alias("_ss_n"))
    bases, _ = prefix_sum(counts, "_ss_n", ["_ss_v", "_ss_block"])
    place = F.row_number().over(W.partitionBy("_ss_v", "_ss_block").orderBy(order)) - 1
    out = rows.withColumn("_ss_in", place).join(bases.withColumnRenamed("before", "_ss_base"), ["_ss_v", "_ss_block"])
    return out.withColumn("pos", F.col("_ss_base") + F.col("_ss_in")).drop("_ss_v", "_ss_block", "_ss_base", "_ss_in", "_ss_n")


def random_int_sort(df: DataFrame, key: Column, rid: str, n: int, seed: int = 0, c_prime: float = 2.0) -> DataFrame:
    """Adds ``pos``, by ``key`` but in no fixed order among equals: sample, coarse bounds, random slots, pack."""
    p = 1 / max(1.0, math.log2(max(n, 2)))
    rows = df.withColumn("_ss_v", key.cast("bigint"))
    sample = sampling.draw_sample(rows, p, "bernoulli", seed, rid, portable=True)
    counts = sample.groupBy("_ss_v").agg(F.count("*").alias("s"))
    keys = rows.select("_ss_v").distinct().join(counts, "_ss_v", "left")
    bound = F.ceil(coarse_bound(F.coalesce("s", F.lit(0)).cast("double"), n, c_prime)).cast("bigint")
    arrays = keys.select("_ss_v", bound.alias("capacity"))
    home = F.pmod(h60(F.concat(F.lit(f"i{seed}:"), F.col(rid).cast("string"))), F.col("capacity"))
    sized = rows.join(arrays, "_ss_v").withColumns({"bucket": F.col("_ss_v"), "rid": F.col(rid), "home": home})
    placed = probe_slots(sized)
    packed, _ = prefix_sum(placed.withColumn("_ss_one", F.lit(1)), "_ss_one", ["bucket", "slot"])
    out = packed.withColumnRenamed("before", "pos")
    extra = [x for x in ("bucket", "rid", "home", "capacity", "slot", "probes", "_ss_v", "_ss_one") if x not in df.columns]
    return out.drop(*extra)


def bottom_up_int_sort(df: DataFrame, key: str, rid: str, n: int, top: int, seed: int = 0) -> tuple[DataFrame, int]:
    """Sorts non-negative integers up to ``top``: one randomized pass over the low bits, then stable counting passes
    over log n values each. Gives ``pos`` and the number of passes, each of which moves all records."""
    lg = math.log2(max(n, 4))
    low_bits = max(1, int(math.log2(max(2.0, n / (lg * lg)))))
    high_bits = max(1, int(math.log2(lg)))
    low = F.col(key).bitwiseAND(F.lit((1 << low_bits) - 1).cast("bigint"))
    out, passes, at = settled(random_int_sort(df, low, rid, n, seed)), 1, low_bits
    while top >> at:
        digit = F.shiftright(F.col(key), at).bitwiseAND(F.lit((1 << high_bits) - 1).cast("bigint"))
        nxt = counting_sort(out.withColumnRenamed("pos", "_ss_pos"), digit, "_ss_pos", 1 << high_bits)
        out, passes, at = settled(nxt.drop("_ss_pos")), passes + 1, at + high_bits
    return out, passes
