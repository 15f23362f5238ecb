"""Samplers that look at extremes or positions inside buckets: plain aggregates.

One partial and one final aggregation each, no Python, no sort of raw points.
Ties go to the earliest time.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import buckets


def _point() -> Column:
    return F.struct("t", "v")


def low() -> Column:
    return F.min_by(_point(), F.struct("v", "t"))


def high() -> Column:
    """Greatest value; of equal ones the earliest."""
    return F.max_by(_point(), F.struct(F.col("v"), -F.col("t")))


def _points(grouped: DataFrame, names: list[str]) -> DataFrame:
    each = grouped.select("series_id", "bucket", F.explode(F.array_distinct(F.array(*names))).alias("p"))
    return each.select("series_id", "bucket", F.col("p.t").alias("t"), F.col("p.v").alias("v"))


def bucket_extrema(df: DataFrame, m: int, t_range=None) -> DataFrame:
    """Points with the least and the greatest value of m / 2 equal buckets."""
    parts = buckets.even(df, max(1, m // 2), t_range)
    return _points(parts.groupBy("series_id", "bucket").agg(low().alias("a"), high().alias("b")), ["a", "b"])


def bucket_four(df: DataFrame, m: int, t_range=None) -> DataFrame:
    """First, last, least and greatest of m / 4 equal buckets.

    With one bucket per pixel column the picture equals the raw one.
    """
    parts = buckets.even(df, max(1, m // 4), t_range)
    grouped = parts.groupBy("series_id", "bucket").agg(
        F.min_by(_point(), "t").alias("a"), F.max_by(_point(), "t").alias("b"), low().alias("c"), high().alias("d")
    )
    return _points(grouped, ["a", "b", "c", "d"])


def bucket_uniform(df: DataFrame, m: int, pick: str = "first", seed: int = 1, t_range=None) -> DataFrame:
    """One point per equal bucket, whatever its value: the first, a hashed one, or the middle one by time."""
    parts = buckets.even(df, m, t_range)
    key = {
        "first": F.col("t"),
        "random": F.struct(F.pmod(F.pmod("t", F.lit(2_147_483_647)) * 1_103_515 + seed * 12_345, F.lit(2_147_483_647)), F.col("t")),
        "stride": None,
    }[pick]
    if pick == "stride":
        middle = parts.groupBy("series_id", "bucket").agg(F.min("t").alias("lo"), F.max("t").alias("hi"))
        parts = parts.join(middle, ["series_id", "bucket"])
        key = F.struct(F.abs(2 * F.col("t") - F.col("lo") - F.col("hi")), F.col("t"))
    return _points(parts.groupBy("series_id", "bucket").agg(F.min_by(_point(), key).alias("a")), ["a"])
