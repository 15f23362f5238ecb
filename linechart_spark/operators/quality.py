"""Accuracy measures of samples: area, pixels, vertical error, size."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geometry


def effective_area(sample: DataFrame) -> DataFrame:
    """(series_id, area): sum of the triangle areas of the inner sampled points."""
    order = Window.partitionBy("series_id").orderBy("t")
    first = F.min("t").over(Window.partitionBy("series_id"))
    p = sample.select("series_id", "t", "v", (F.col("t") - first).cast("double").alias("u"))
    near = p.withColumns({"lu": F.lag("u").over(order), "lv": F.lag("v").over(order), "ru": F.lead("u").over(order), "rv": F.lead("v").over(order)})
    area = geometry.tri_area(*[F.col(c) for c in ("lu", "lv", "u", "v", "ru", "rv")])
    return near.groupBy("series_id").agg(F.coalesce(F.sum(area), F.lit(0.0)).alias("area"))


def pixel_diff(raw: DataFrame, sampled: DataFrame) -> DataFrame:
    """(series_id, common, extra, missing): extra lit by the sample only, missing by the raw chart only."""
    both = raw.withColumn("r", F.lit(1)).join(sampled.withColumn("s", F.lit(1)), ["series_id", "x", "y"], "full")
    return both.groupBy("series_id").agg(
        F.count_if(F.col("r").isNotNull() & F.col("s").isNotNull()).alias("common"),
        F.count_if(F.col("r").isNull()).alias("extra"), F.count_if(F.col("s").isNull()).alias("missing"),
    )


def vertical_error(df: DataFrame, sample: DataFrame) -> DataFrame:
    """(series_id, max_error, mean_error) of the interpolated sample at the raw times.

    The sample's segments are cut into as many time cells a series as it has
    points; raw points meet the one or two segments of their cell, so no task needs
    a whole series.  Raw points outside the sample's range have no error.
    """
    order = Window.partitionBy("series_id").orderBy("t")
    seg = sample.select("series_id", F.col("t").alias("ta"), F.col("v").alias("va"), F.col("t").alias("t"))
    seg = seg.withColumns({"tb": F.lead("ta").over(order), "vb": F.lead("va").over(order)}).drop("t")
    # the last point is a segment of its own
    seg = seg.withColumns({"end": F.coalesce("tb", F.col("ta") + 1), "vb": F.coalesce("vb", "va")}).withColumn("tb", F.coalesce("tb", "ta"))
    frame = sample.groupBy("series_id").agg(F.min("t").alias("s0"), F.max("t").alias("sn"), F.count("*").alias("cells"))
    cell = lambda t: F.floor((t - F.col("s0")) / (F.col("sn") - F.col("s0") + 1) * F.col("cells"))
    cut = seg.join(frame, "series_id").withColumn("cell", F.explode(F.sequence(cell(F.col("ta")), cell(F.least(F.col("end"), F.col("sn"))))))
    raw = df.select("series_id", "t", "v").join(frame, "series_id").where((F.col("t") >= F.col("s0")) & (F.col("t") <= F.col("sn")))
    raw = raw.select("series_id", "t", "v", cell(F.col("t")).alias("cell"))
    held = raw.join(cut.select("series_id", "cell", "ta", "va", "tb", "vb", "end"), ["series_id", "cell"]).where((F.col("t") >= F.col("ta")) & (F.col("t") < F.col("end")))
    gap = F.col("tb") - F.col("ta")
    line = F.col("va") + F.when(gap > 0, (F.col("vb") - F.col("va")) * (F.col("t") - F.col("ta")) / gap).otherwise(0.0)
    return held.groupBy("series_id").agg(F.max(F.abs(F.col("v") - line)).alias("max_error"), F.avg(F.abs(F.col("v") - line)).alias("mean_error"))


def sample_size(sample: DataFrame) -> DataFrame:
    return sample.groupBy("series_id").agg(F.count("*").alias("points"), F.count_distinct("t").alias("times"))


def transfer(df: DataFrame) -> DataFrame:
    """(series_id, rows, bytes): what a client receives, 16 bytes a point."""
    return df.groupBy("series_id").agg(F.count("*").alias("rows"), (F.count("*") * 16).alias("bytes"))
