"""SQL surface: inlined scalar functions and table functions over series."""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import Row

SCALARS = {
    "tri_area": "(lu DOUBLE, lv DOUBLE, pu DOUBLE, pv DOUBLE, ru DOUBLE, rv DOUBLE) RETURNS DOUBLE RETURN abs((lu - ru) * (pv - lv) - (lu - pu) * (rv - lv)) / 2",
    "line_dist": "(pu DOUBLE, pv DOUBLE, lu DOUBLE, lv DOUBLE, ru DOUBLE, rv DOUBLE) RETURNS DOUBLE RETURN abs((lu - ru) * (pv - lv) - (lu - pu) * (rv - lv)) / sqrt((rv - lv) * (rv - lv) + (lu - ru) * (lu - ru))",
    "bucket_of": "(t BIGINT, t0 BIGINT, tn BIGINT, m INT) RETURNS INT RETURN CASE WHEN t = t0 THEN 1 WHEN t = tn THEN m ELSE cast(((t - t0) * (m - 2) + (tn - t0) - 1) div (tn - t0) + 1 AS INT) END",
    "box_bound": "(u0 DOUBLE, u1 DOUBLE, v0 DOUBLE, v1 DOUBLE, lu DOUBLE, lv DOUBLE, ru DOUBLE, rv DOUBLE) RETURNS DOUBLE RETURN greatest(abs((lu - ru) * (v0 - lv) - (lu - u0) * (rv - lv)), abs((lu - ru) * (v1 - lv) - (lu - u0) * (rv - lv)), abs((lu - ru) * (v0 - lv) - (lu - u1) * (rv - lv)), abs((lu - ru) * (v1 - lv) - (lu - u1) * (rv - lv)))",
    "sign_sum": "(o1 DOUBLE, o2 DOUBLE, o3 DOUBLE) RETURNS INT RETURN cast(CASE WHEN signum(o2 - o1) * signum(o3 - o2) <= 0 THEN signum(signum(o2 - o1) - signum(o3 - o2)) ELSE 0 END AS INT)",
}


class _Gather:
    """Collects (t, v) of one partition of a table argument."""

    def __init__(self):
        self.name, self.t, self.v, self.m, self.k = None, [], [], 100, 4

    def _add(self, row: Row, m: int):
        self.name, self.m = row["series_id"], m
        self.t.append(row["t"])
        self.v.append(row["v"])

    def _sorted(self):
        t, v = np.array(self.t, dtype=np.int64), np.array(self.v, dtype=float)
        order = np.lexsort((v, t))
        return t[order], v[order]


_SAMPLE = "series_id string, bucket int, t bigint, v double"


class TriangleSample(_Gather):
    """triangle_sample(m, k, TABLE(s) PARTITION BY series_id): the iterative sampler."""

    def eval(self, m: int, k: int, row: Row):
        self._add(row, m)
        self.k = k

    def terminate(self):
        from linechart_spark.operators import refine

        t, v = self._sorted()
        if not len(t):
            return
        u, span, m = t - t[0], int(t[-1] - t[0]), self.m
        b = np.where(u == 0, 1, np.where(t == t[-1], m, (u * (m - 2) + span - 1) // max(span, 1) + 1))
        parts = []
        for number in np.unique(b):
            i = np.flatnonzero(b == number)
            x = u[i].astype(float)
            parts.append(refine.Bucket(int(number), t[i], x, v[i], (float(x.mean()), float(v[i].mean()))))
        done = refine.run_passes(parts, self.k, strategy="scan")
        for p, j in zip(parts, done.picks):
            yield self.name, p.number, int(p.t[j]), float(p.v[j])


class ExtremaSample(_Gather):
    """extrema_sample(m, TABLE(s) PARTITION BY series_id): least and greatest of m / 2 buckets."""

    four = False

    def eval(self, m: int, row: Row):
        self._add(row, m)

    def terminate(self):
        t, v = self._sorted()
        if not len(t):
            return
        count = max(1, self.m // (4 if self.four else 2))
        b = np.minimum((t - t[0]) * count // max(int(t[-1] - t[0]), 1), count - 1)
        for number in np.unique(b):
            i = np.flatnonzero(b == number)
            keep = {int(i[np.argmin(v[i])]), int(i[np.argmax(v[i])])} | ({int(i[0]), int(i[-1])} if self.four else set())
            for j in sorted(keep):
                yield self.name, int(number), int(t[j]), float(v[j])


class FourSample(ExtremaSample):
    """four_sample(m, TABLE(s) PARTITION BY series_id): first, last, least, greatest of m / 4 buckets."""

    four = True


class PixelLine:
    """pixel_line(x0, y0, x1, y1): the lit pixels of one segment between pixel centres."""

    def eval(self, x0: int, y0: int, x1: int, y1: int):
        if x0 > x1:
            x0, y0, x1, y1 = x1, y1, x0, y0
        for x in range(x0, x1 + 1):
            at = [y0 + (y1 - y0) * (min(max(e, x0), x1) - x0) / max(x1 - x0, 1) for e in (x - 0.5, x + 0.5)] if x1 > x0 else [y0, y1]
            lo, hi = sorted(int(np.floor(a + 0.5)) for a in at)
            for y in range(lo, hi + 1):
                yield x, y


_STATEMENT = re.compile(
    r"\s*SELECT\s+(?P<method>\w+)\s*\(\s*(?P<value>\w+)\s*(?:,\s*(?P<k>\d+)\s*)?\)\s+FROM\s+(?P<table>[\w.`]+)"
    r"\s+GROUP\s+BY\s*\(\s*\[\s*(?P<start>-?\d+)\s*,\s*(?P<end>-?\d+)\s*\)\s*,\s*(?P<width>\d+)\s*\)\s*;?\s*\Z", re.I,
)


def statement(spark: SparkSession, text: str, built=None, scale: float | None = None) -> DataFrame:
    """Run ``SELECT method(value[, passes]) FROM table GROUP BY ([start, end), interval)``.

    The table or view has columns series_id, t and the value.  ``method`` is
    iterative, one_pass, extrema, four or uniform; the plan is the DataFrame
    sampler's, or that of the page index ``built`` on the same table.
    """
    from ..operators import buckets, extrema, refine
    from ..plans import hull_index

    found = _STATEMENT.match(text)
    if not found:
        raise ValueError("expected SELECT method(value) FROM table GROUP BY ([start, end), interval)")
    steps = tuple(int(found[x]) for x in ("start", "end", "width"))
    if steps[1] <= steps[0] or steps[2] < 1:
        raise ValueError("the range must not be empty and the interval positive")
    method, k = found["method"].lower(), int(found["k"] or 4)
    df = spark.table(found["table"]).select("series_id", "t", F.col(found["value"]).cast("double").alias("v"))
    if method in ("iterative", "one_pass"):
        k = 1 if method == "one_pass" else k
        return hull_index.query(built, 0, k, interval=steps) if built is not None else refine.iterative_triangle(df, 0, k=k, scale=scale, interval=steps)
    points = buckets.by_interval(df, *steps)
    kinds = {"extrema": ("low", "high"), "four": ("first", "last", "low", "high"), "uniform": ("first",)}
    if method not in kinds:
        raise ValueError(f"unknown method {method}")
    picks = {"low": extrema.low(), "high": extrema.high(), "first": F.min_by(F.struct("t", "v"), "t"), "last": F.max_by(F.struct("t", "v"), "t")}
    one = points.groupBy("series_id", "bucket").agg(F.array_distinct(F.array(*[picks[x] for x in kinds[method]])).alias("p"))
    return one.select("series_id", "bucket", F.explode("p").alias("p")).select("series_id", "bucket", "p.t", "p.v")


def register(spark: SparkSession) -> None:
    """Make the functions known to this session's SQL."""
    for name, body in SCALARS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name} {body}")
    for name, kind, returns in (
        ("triangle_sample", TriangleSample, _SAMPLE), ("extrema_sample", ExtremaSample, _SAMPLE),
        ("four_sample", FourSample, _SAMPLE), ("pixel_line", PixelLine, "x int, y int"),
    ):
        spark.udtf.register(name, udtf(kind, returnType=returns))
