"""Cutting a series' time range into m buckets.

Buckets 1 and m hold the first and the last point alone; the m - 2 between them
are equally wide.  ``edge="right"`` closes them on the right, ``"left"`` on the
left, as grouping by fixed intervals does.  All arithmetic is in integers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def clipped(df: DataFrame, t_range: tuple[int, int] | None) -> DataFrame:
    """Points with start <= t < end; reaches the scan as a pushed filter."""
    return df if t_range is None else df.where((F.col("t") >= t_range[0]) & (F.col("t") < t_range[1]))


def stats(df: DataFrame) -> DataFrame:
    return df.groupBy("series_id").agg(
        F.min("t").alias("t0"), F.max("t").alias("tn"), F.min("v").alias("v_min"), F.max("v").alias("v_max"), F.count("*").alias("n")
    )


def number(t: Column, t0: Column, tn: Column, m: int, edge: str = "right") -> Column:
    """Bucket number of Definition-style buckets, exact in 64-bit integers."""
    span, into = tn - t0, t - t0
    safe = F.when(span * F.lit(float(m)) < 9.0e18, span).otherwise(F.raise_error(F.lit("time range times m exceeds 64 bits")).cast("long"))
    scaled = into * F.lit(m - 2).cast("long")
    if edge == "right":
        inner = F.call_function("div", scaled + safe - 1, safe) + 1
    elif edge == "left":
        inner = F.call_function("div", scaled, safe) + 2
    else:
        raise ValueError(f"edge={edge!r}")
    return F.when(into == 0, F.lit(1)).when(t == tn, F.lit(m)).otherwise(inner).cast("int")


def interval_number(t: Column, t0: Column, tn: Column, interval: tuple[int, int, int]) -> Column:
    """Bucket number of fixed intervals of [start, end), the end points alone in the first and the last bucket."""
    start, end, width = interval
    count = -(-(end - start) // width)
    inner = F.call_function("div", t - F.lit(start).cast("long"), F.lit(width).cast("long")) + 2
    return F.when(t == t0, F.lit(1)).when(t == tn, F.lit(count + 2)).otherwise(inner).cast("int")


def assign(df: DataFrame, m: int, edge: str = "right", t_range: tuple[int, int] | None = None, interval: tuple[int, int, int] | None = None) -> DataFrame:
    """(series_id, t, v, bucket, t0): every point with its bucket.

    ``interval`` (start, end, width) groups [start, end) by fixed intervals instead.

    The one row a series has in ``stats`` meets its points by a join whose small
    side the engine broadcasts when its size allows.
    """
    if m < 3 and interval is None:
        raise ValueError("m must be 3 or more")
    part = clipped(df, t_range if interval is None else interval[:2])
    return part.join(stats(part).select("series_id", "t0", "tn"), "series_id").select(
        "series_id", "t", "v", rule(m, edge, interval)(F.col("t"), F.col("t0"), F.col("tn")).alias("bucket"), "t0"
    )


def rule(m: int, edge: str = "right", interval: tuple[int, int, int] | None = None):
    """The bucket number of a time as a function of (t, t0, tn)."""
    if interval is None:
        return lambda t, t0, tn: number(t, t0, tn, m, edge)
    return lambda t, t0, tn: interval_number(t, t0, tn, interval)


def by_interval(df: DataFrame, start: int, end: int, interval: int) -> DataFrame:
    """Grouping by fixed intervals of [start, end), closed on the left, numbered from 1."""
    return clipped(df, (start, end)).withColumn("bucket", (F.floor((F.col("t") - start) / interval) + 1).cast("int"))


def even(df: DataFrame, count: int, t_range: tuple[int, int] | None = None) -> DataFrame:
    """(series_id, t, v, bucket): ``count`` equal buckets closed on the left, numbered from 0."""
    part = clipped(df, t_range)
    span = F.greatest(F.col("tn") - F.col("t0"), F.lit(1))
    scaled = (F.col("t") - F.col("t0")) * F.lit(count).cast("long")
    return part.join(stats(part).select("series_id", "t0", "tn"), "series_id").select(
        "series_id", "t", "v", F.least(F.call_function("div", scaled, span), F.lit(count - 1)).cast("int").alias("bucket")
    )


def compact(df: DataFrame) -> DataFrame:
    """Ranks of non-empty buckets (from 1): only distinct buckets are ranked."""
    present = df.select("series_id", "bucket").distinct()
    ranks = present.withColumn("place", F.row_number().over(Window.partitionBy("series_id").orderBy("bucket")))
    return df.join(ranks, ["series_id", "bucket"])
