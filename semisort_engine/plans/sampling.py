"""Samples of hashed keys. Every choice is a function of a row id and a seed, so a repeated task chooses alike."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.functions.keys import HASH, h60


def _text(seed: int, rid: Column) -> Column:
    return F.concat(F.lit(f"{seed}:"), rid.cast("string"))


def bernoulli(rid: Column, p: float, seed: int, portable: bool = False) -> Column:
    """Independent choice of each row with chance ``p``."""
    if portable:
        return h60(_text(seed, rid)) < F.lit(int(p * (1 << 60))).cast("bigint")
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), rid), 1) < F.lit(min(int(p * (1 << 63)), (1 << 63) - 1)).cast("bigint")


def strata(rid: Column, p: float, seed: int, portable: bool = False) -> Column:
    """One row of each run of 1/p rows by id."""
    run = max(1, round(1 / p))
    stratum = F.floor(rid / run)
    pick = h60(_text(seed, stratum)) if portable else F.xxhash64(F.lit(seed), stratum)
    return F.pmod(pick, F.lit(run)) == F.pmod(rid, F.lit(run))


def draw_sample(df: DataFrame, p: float, mode: str = "bernoulli", seed: int = 0, rid: str | None = None, portable: bool = False) -> DataFrame:
    """The sampled rows of ``df``. Without a row id its place in the scan serves: it only steers the plan."""
    at = F.col(rid) if rid else F.monotonically_increasing_id()
    choice = {"bernoulli": bernoulli, "strata": strata}[mode]
    return df.withColumn("_ss_rid", at).filter(choice(F.col("_ss_rid"), p, seed, portable)).drop("_ss_rid")


def sample_runs(sample: DataFrame, h: str = HASH) -> DataFrame:
    """``h, s``: how often each hash was sampled; counted before sorting, so only distinct hashes are sorted."""
    return sample.groupBy(F.col(h).alias("h")).agg(F.count("*").alias("s"))


def sorted_runs(sample: DataFrame, h: str = HASH) -> DataFrame:
    """The same counts from a sorted sample: a row that differs from its predecessor starts a run, and a run is as long
    as the distance to the next start. One global order: for the small sample only."""
    order = W.orderBy(h)
    starts = sample.select(F.col(h).alias("h"), (F.row_number().over(order) - 1).alias("at"), F.lag(h).over(order).alias("before"))
    starts = starts.filter(F.col("before").isNull() | (F.col("before") != F.col("h")))
    end = F.coalesce(F.lead("at").over(W.orderBy("at")), F.lit(sample.count()))
    return starts.select("h", (end - F.col("at")).cast("bigint").alias("s"))


def split_heavy(counts: DataFrame, delta: int = 16, strict: bool = True) -> tuple[DataFrame, DataFrame]:
    """Heavy and light hashes by their sample count."""
    heavy = F.col("s") > delta if strict else F.col("s") >= delta
    return counts.filter(heavy), counts.filter(~heavy)
