"""Pieces that several corpus operators share: table access, shared storage, ordered buckets."""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from semisort_engine.session import settled, shared_folder

__all__ = ["fan_out", "hot_join", "id_boundaries", "long_array", "new_path", "range_of", "settled", "shared_folder", "table", "text_rows", "written"]

#: Ranges that a plan may name.
MOST_RANGES = 1 << 16


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str, codec: str = "zstd") -> DataFrame:
    """``df`` as a Parquet table in the shared folder, read back. For wide rows, which compress there."""
    path = new_path(df.sparkSession, name)
    df.write.option("compression", codec).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def text_rows(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Just ``doc_id`` and ``text`` (null: empty), whatever else the table carries."""
    return df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))


def fan_out(spark: SparkSession, rows: int, rows_each: int) -> int:
    """How many partitions: enough that each gets at most about ``rows_each`` rows, and the session's number at least."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // rows_each))


def hot_join(rows: DataFrame, table: DataFrame, key: str, value: str) -> DataFrame:
    """``rows`` with ``value`` of ``table`` (unique by ``key``), null where it has none.

    Keys with more than an eighth of an even task's rows are joined by broadcast, so that none fills a task; by their
    number of rows there can be few of them. ``rows`` is read twice.
    """
    width = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    counts = rows.groupBy(key).agg(F.count("*").alias("_n"))
    share = F.greatest(F.lit(100), F.lit(rows.count() // (8 * width)))
    hot = counts.filter(F.col("_n") > share).join(table.select(key, F.col(value).alias("_hot")), key).select(key, "_hot", F.lit(True).alias("_is"))
    hot = F.broadcast(settled(hot))
    marked = rows.join(hot, key, "left")
    plain = marked.filter("_is is null").drop("_is", "_hot").join(table.select(key, value), key, "left")
    return plain.unionByName(marked.filter("_is").withColumnRenamed("_hot", value).drop("_is"))


def id_boundaries(df: DataFrame, col: str, parts: int) -> list[int]:
    """Ascending values of ``col`` that cut its rows into at most ``parts`` even ranges, and never more than
    ``MOST_RANGES``, as a plan holds them. Reads that column alone."""
    parts = min(parts, MOST_RANGES)
    steps = [i / parts for i in range(1, parts)]
    row = df.agg(F.percentile_approx(col, steps or [0.5], max(10_000, 10 * parts)).alias("q")).head()
    return sorted(set(row.q)) if row.q and steps else []


def long_array(values: list[int]) -> Column:
    """A constant array that the plan prints shortly and that is searched by index."""
    return F.lit(np.array(values, np.int64)) if values else F.array().cast("array<bigint>")


def range_of(value: Column, boundaries: list[int]) -> Column:
    """How many of the ascending ``boundaries`` are at most ``value``: binary search, so ranges may be many. Null: 0."""
    if not boundaries:
        return F.lit(0)
    step = 1 << (len(boundaries).bit_length() - 1)
    steps = []
    while step:
        steps.append(step)
        step >>= 1
    sorted_values = long_array(boundaries)
    return F.aggregate(
        F.array(*[F.lit(s) for s in steps]),
        F.lit(0),
        lambda at, s: F.when(F.get(sorted_values, at + s - 1) <= value, at + s).otherwise(at),
    )
