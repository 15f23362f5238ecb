"""The samplers with family, cost and the knob that sets their size."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

METHODS = [
    ("iterative_triangle", "area", "m log n with the page index, k n without", "m"),
    ("one_pass_triangle", "area", "n", "m"),
    ("extrema_preselect_triangle", "area", "n", "m"),
    ("area_elimination", "area", "n log n", "m"),
    ("bucket_extrema", "extrema", "n", "m"),
    ("bucket_four", "extrema", "n", "m"),
    ("bucket_uniform", "extrema", "n", "m"),
    ("feasible_slope_window", "segment", "m n", "eps"),
    ("grouped_slope_segments", "segment", "n + m log m", "eps"),
    ("fourier_topk", "transform", "n log n", "m"),
    ("principal_topk", "transform", "m^2 n", "m"),
]


def methods(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(METHODS, "name string, family string, cost string, knob string")
