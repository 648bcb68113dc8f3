"""Sources and sinks: named tables, other formats, bucketed points, scores."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..session import find_package


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    find_package(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
    """CSV, JSON, text, ORC, Parquet or JDBC with an explicit schema; nothing is inferred from data where a schema is given."""
    r = spark.read.format(fmt).options(**options)
    r = r.schema(schema) if schema and fmt != "jdbc" else r
    return r.load() if fmt == "jdbc" else r.load(path)


def write_points(points: DataFrame, table: str, buckets: int = 64, key: str = "pid") -> None:
    """Points as a table bucketed by id, so that joins and groups by id need no shuffle."""
    points.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def write_scores(scores: DataFrame, path: str) -> None:
    scores.write.mode("overwrite").parquet(path)
