"""The placement plan: which bucket and which partitions a record goes to, made from sample counts alone.

Heavy keys each own a bucket and, when large, several partitions; small heavy keys share partitions. Light keys share
buckets that are equal ranges of the hash; ranges with few samples are merged with their neighbours. The plan's size
depends on the number of buckets, which options bound, not on the data.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semisort_engine.functions.estimate import capacity, size_bound
from semisort_engine.functions.keys import range_index
from semisort_engine.session import settled

PLAN_SCHEMA = (
    "bucket int, kind string, h_lo bigint, h_hi bigint, s bigint, upper double, capacity bigint, slot_offset bigint, part_lo int, part_width int"
)


@dataclass
class Bucket:
    bucket: int
    kind: str
    h_lo: int
    h_hi: int
    s: int
    upper: float
    capacity: int
    slot_offset: int
    part_lo: int
    part_width: int


@dataclass
class PlacementPlan:
    n: int
    p: float
    bits: int
    width: int
    buckets: list[Bucket]
    #: Light bucket of each hash range.
    range_bucket: np.ndarray
    partitions: int
    #: Partitions below this one hold a single heavy key each, those below the next several, the others light ones.
    first_shared: int = 0
    first_light: int = 0
    #: Second hash of each heavy key, by its first: what admits a record to the heavy bucket.
    second: dict[int, int] | None = None

    @property
    def heavy(self) -> list[Bucket]:
        return [b for b in self.buckets if b.kind == "heavy"]

    @property
    def light(self) -> list[Bucket]:
        return [b for b in self.buckets if b.kind == "light"]

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [tuple(b.__dict__.values()) for b in self.buckets]
        return spark.createDataFrame(rows, PLAN_SCHEMA)

    def space_ratio(self) -> float:
        """Sum of the bounds over the number of records."""
        return sum(b.upper for b in self.buckets) / max(self.n, 1)

    def capacity_ratio(self) -> float:
        return sum(b.capacity for b in self.buckets) / max(self.n, 1)


def light_ranges(light: DataFrame, bits: int, width: int = 64) -> DataFrame:
    """``range_id, s``: light samples of every range, also of those with none."""
    counts = light.groupBy(range_index(F.col("h"), bits, width).alias("range_id")).agg(F.sum("s").alias("s"))
    every = light.sparkSession.range(1 << bits).select(F.col("id").cast("int").alias("range_id"))
    return every.join(counts, "range_id", "left").select("range_id", F.coalesce("s", F.lit(0)).cast("bigint").alias("s"))


def merge_small(counts: np.ndarray, delta: int) -> np.ndarray:
    """The bucket of each range: ranges join until they have ``delta`` samples; a short tail joins its predecessor."""
    bucket, out, held = 0, np.empty(len(counts), np.int32), 0
    for i, s in enumerate(counts):
        out[i], held = bucket, held + int(s)
        if held >= delta:
            bucket, held = bucket + 1, 0
    if bucket:
        out[out == bucket] = bucket - 1
    return out


def build_plan(
    heavy: list[tuple[int, int]],
    range_counts: np.ndarray,
    n: int,
    p: float,
    bits: int,
    width: int = 64,
    delta: int = 16,
    merge: bool = True,
    alpha: float = 1.1,
    c: float = 1.25,
    pow2: bool = True,
    target_rows: int = 1_000_000,
    slices: bool = True,
) -> PlacementPlan:
    """``heavy``: (hash, samples); ``range_counts``: light samples of each of the 2^bits ranges. A partition is planned
    for at most ``target_rows``. Without ``slices`` a heavy key has one partition, however large it is."""
    buckets: list[Bucket] = []
    offset = part = 0

    def add(kind: str, lo: int, hi: int, s: int, part_lo: int, part_width: int) -> None:
        nonlocal offset
        upper = size_bound(float(s), n, p, c)
        slots = capacity(upper, alpha, pow2)
        buckets.append(Bucket(len(buckets), kind, lo, hi, int(s), upper, slots, offset, part_lo, part_width))
        offset += slots

    places: dict[int, tuple[int, int]] = {}
    for h, s in sorted(heavy):
        if s / p > target_rows:
            wide = int(np.ceil(s / p / target_rows)) if slices else 1
            places[h], part = (part, wide), part + wide
    first_shared, filled = part, 0.0
    for h, s in sorted(heavy):
        if h not in places:
            if filled and filled + s / p > target_rows:
                part, filled = part + 1, 0.0
            places[h], filled = (part, 1), filled + s / p
        add("heavy", h, h, s, *places[h])
    part += bool(filled)
    first_light = part
    of_range = merge_small(range_counts, delta) if merge else np.arange(len(range_counts), dtype=np.int32)
    sums = np.bincount(of_range, weights=range_counts).astype(np.int64)
    first = np.concatenate(([0], np.flatnonzero(np.diff(of_range)) + 1))
    last = np.concatenate((first[1:] - 1, [len(of_range) - 1]))
    step, filled, base = 1 << (width - bits), 0.0, len(buckets)
    for s, lo, hi in zip(sums, first, last):
        rows = s / p
        if filled and filled + rows > target_rows:
            part, filled = part + 1, 0.0
        add("light", int(lo) * step, (int(hi) + 1) * step - 1, s, part, 1)
        filled += max(rows, 1.0)
    signed = lambda v: v - (1 << 64) if v >= 1 << 63 else v
    for b in buckets:
        b.h_lo, b.h_hi = signed(b.h_lo), signed(b.h_hi)
    return PlacementPlan(n, p, bits, width, buckets, of_range + base, part + 1, first_shared, first_light)


def plan_from_counts(counts: DataFrame, n: int, p: float, bits: int, width: int = 64, delta: int = 16, strict: bool = True, split: bool = True, max_heavy: int = 1 << 20, **more) -> PlacementPlan:
    """Plans from ``h, s`` and, if there, ``h2``. What comes to the driver is bounded: 2^bits range sums and at most
    ``max_heavy`` hashes; beyond that number the least frequent heavy hashes are demoted to light, which is always correct.

    A sample of n p records has at most n p / delta heavy hashes. Where that keeps the limit, one job gives all.
    """
    is_heavy = (F.col("s") > delta if strict else F.col("s") >= delta) if split else F.lit(False)
    range_id = range_index(F.col("h"), bits, width).alias("i")
    counts = counts if "h2" in counts.columns else counts.withColumn("h2", F.lit(0).cast("bigint"))
    ranges = np.zeros(1 << bits, np.int64)
    if 2 * n * p / max(delta, 1) > max_heavy:
        counts = settled(counts)
        top = counts.filter(is_heavy).orderBy(F.desc("s"), "h").limit(max_heavy).collect()
        floor = min((r.s for r in top), default=0) if len(top) == max_heavy else -1
        is_heavy = is_heavy & (F.col("s") > floor)
    heavy: dict[int, tuple[int, int]] = {}
    found = counts.groupBy(range_id).agg(F.sum(F.when(~is_heavy, F.col("s"))).alias("s"), F.collect_list(F.when(is_heavy, F.struct("h", "s", "h2"))).alias("heavy"))
    for r in found.collect():
        ranges[r.i] = r.s or 0
        heavy |= {x.h: (x.s, x.h2) for x in r.heavy}
    plan = build_plan([(h, s) for h, (s, _) in heavy.items()], ranges, n, p, bits, width, delta, **more)
    plan.second = {h: h2 for h, (_, h2) in heavy.items()}
    return plan
