"""Checks of a semisorted result: contiguity, permutation, stability, bounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from semisort_engine.functions.estimate import size_bound
from semisort_engine.plans import sampling


def contiguity(df: DataFrame, keys: list[str], pos: str = "pos") -> DataFrame:
    """``keys, n_rows, n_runs``: in how many runs of positions each key stands; 1 when contiguous."""
    order = W.partitionBy(*keys).orderBy(pos)
    gap = F.when(F.col(pos) - F.lag(pos).over(order) == 1, 0).otherwise(1)
    return df.select(*keys, pos, gap.alias("g")).groupBy(*keys).agg(F.count("*").alias("n_rows"), F.sum("g").cast("bigint").alias("n_runs"))


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Equal multisets, by count and sum of row hashes (order plays no part)."""

    def mark(df: DataFrame) -> tuple:
        cols = sorted(df.columns)
        h = F.xxhash64(*[x for c in cols for x in (F.col(c).isNull(), F.col(c))]).cast("decimal(38,0)")
        return tuple(df.agg(F.count("*"), F.sum(h)).head())

    return mark(a) == mark(b.select(*a.columns))


def is_stable(df: DataFrame, keys: list[str], rid: str, pos: str = "pos") -> DataFrame:
    """``inversions``: records that stand after a later record of the same key."""
    order = W.partitionBy(*keys).orderBy(pos)
    return df.select((F.lag(rid).over(order) > F.col(rid)).alias("bad")).agg(F.count(F.when(F.col("bad"), 1)).alias("inversions"))


def bound_violations(df: DataFrame, key_hash_col: str, rid: str, p: float, seeds: list[int], c: float = 1.25) -> DataFrame:
    """``seed, n_keys, violations``: distinct hashes with more records than the bound from their sample count."""
    n = df.count()
    true = df.groupBy(F.col(key_hash_col).alias("h")).agg(F.count("*").alias("true_n"))
    out = None
    for seed in seeds:
        counts = sampling.sample_runs(sampling.draw_sample(df, p, "bernoulli", seed, rid, portable=True), key_hash_col)
        both = true.join(counts, "h", "left").withColumn("s", F.coalesce("s", F.lit(0)))
        row = both.agg(F.lit(seed).alias("seed"), F.count("*").alias("n_keys"), F.count(F.when(F.col("true_n") > size_bound(F.col("s"), n, p, c), 1)).alias("violations"))
        out = row if out is None else out.union(row)
    return out
