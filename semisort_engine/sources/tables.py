"""Reading and writing tables."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from semisort_engine.operators.semisort import SemisortResult

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def read_table(spark: SparkSession, sf_dir: str, name: str, row_id: str | None = None) -> DataFrame:
    """A given table; ``row_id`` adds each row's place in its file, without a shuffle."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select("*", F.col("_metadata.row_index").alias(row_id)) if row_id else df


def read_any(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options) -> DataFrame:
    """csv, json, orc, text or parquet, with the caller's schema."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """A temporary view for each given table."""
    for name in TABLES:
        read_table(spark, sf_dir, name).createOrReplaceTempView(name)


def write_semisorted(result: SemisortResult, path: str, fmt: str = "parquet") -> None:
    """Rows in semisorted partition order and, beside them, the plan, by which a reader can skip buckets."""
    result.df.write.mode("overwrite").format(fmt).save(f"{path}/rows")
    result.plan.to_df(result.df.sparkSession).coalesce(1).write.mode("overwrite").json(f"{path}/plan")


def write_bucketed(df: DataFrame, table: str, keys: list[str], buckets: int) -> None:
    """A table bucketed and sorted by key, so that later joins on it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)


def to_noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def json_key(col: str, path: str) -> Column:
    """A key inside a JSON string."""
    return F.get_json_object(col, path)


def describe_plan(result: SemisortResult) -> str:
    return json.dumps(result.report, default=float)
