"""Series from CSV, JSON and text files, with fixed schemas, and pictures or rows for a client."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import series


def from_csv(spark: SparkSession, path: str, schema: str, t: str, v: str, name: str | None = None, **options) -> DataFrame:
    """Series of CSV files; ``schema`` is given, so nothing is read to infer it, and rows that do not fit it are dropped."""
    rows = spark.read.schema(schema).option("mode", "DROPMALFORMED").options(**{"header": "true", **options}).csv(path)
    return series.from_table(rows, t, v, name)


def from_json(spark: SparkSession, path: str, schema: str, t: str, v: str, name: str | None = None) -> DataFrame:
    """Series of files with one JSON object a line."""
    rows = spark.read.schema(schema).option("mode", "DROPMALFORMED").json(path)
    return series.from_table(rows, t, v, name)


def from_text(spark: SparkSession, path: str, pattern: str) -> DataFrame:
    """Series of text lines: ``pattern`` has the groups series, time (a whole number) and value; other lines are left out."""
    lines = spark.read.text(path).where(F.col("value").rlike(pattern))
    group = lambda i: F.regexp_extract("value", pattern, i)
    return series.from_table(lines.select(group(1).alias("s"), group(2).cast("long").alias("t"), group(3).cast("double").alias("v")), "t", "v", "s")
