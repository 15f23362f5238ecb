"""Reuse of fetched aggregates and samples under panning and zooming.

Both caches keep a short list of intervals on the driver and the fetched rows in
the cluster; a view fetches only the parts of its range that no fine enough
interval covers.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.storage import stored
from . import refine


def uncovered(lo: int, hi: int, known: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Parts of [lo, hi) outside the known intervals."""
    out, at = [], lo
    for a, b in sorted(known):
        if b <= at or a >= hi:
            continue
        if a > at:
            out.append((at, a))
        at = max(at, b)
    if at < hi:
        out.append((at, hi))
    return out


@dataclass
class _Entry:
    lo: int
    hi: int
    width: int
    rows: DataFrame
    count: int


@dataclass
class _Log:
    step: int
    op: str
    fetched: int
    gaps: int
    af: int
    error: float


@dataclass
class ExtremaCache:
    """Min/max groups of sub-column intervals with an error bound.

    Group widths are powers of two, so groups of different views nest.  A view's
    error is the mean over columns of the possible minus the certain value range,
    as a share of the height; above the bound the aggregation factor doubles.
    """

    spark: SparkSession
    df: DataFrame
    error: float = 0.05
    af: int = 4
    most: int = 64
    entries: list[_Entry] = field(default_factory=list)
    log: list[_Log] = field(default_factory=list)

    def _fetch(self, lo: int, hi: int, width: int) -> _Entry:
        part = self.df.where((F.col("t") >= lo) & (F.col("t") < hi))
        rows = stored(part.groupBy(F.call_function("div", F.col("t"), F.lit(width).cast("long")).alias("g")).agg(
            F.count("*").alias("n"), F.min("v").alias("minv"), F.max("v").alias("maxv"), F.min("t").alias("first"), F.max("t").alias("last")
        ).withColumn("width", F.lit(width).cast("long")))
        entry = _Entry(lo, hi, width, rows, rows.count())
        self.entries.append(entry)
        while len(self.entries) > self.most:
            self.entries.pop(0)
        return entry

    def view(self, lo: int, hi: int, w: int, op: str = "view") -> DataFrame:
        """(bucket, minv, maxv) of w columns over [lo, hi)."""
        af, fetched, gaps = self.af, 0, 0
        while True:
            width = 1 << max(0, ((hi - lo) // (w * af)).bit_length() - 1)
            a, b = lo // width * width, -(-hi // width) * width
            fine = [e for e in self.entries if e.width <= width]
            for x, y in uncovered(a, b, [(e.lo, e.hi) for e in fine]):
                x, y = x // width * width, -(-y // width) * width
                entry = self._fetch(x, y, width)
                fine.append(entry)
                fetched, gaps = fetched + entry.count, gaps + 1
            found = None
            for e in fine:
                if e.hi > lo and e.lo < hi:
                    found = e.rows if found is None else found.unionByName(e.rows)
            start, end = F.col("g") * F.col("width"), (F.col("g") + 1) * F.col("width")
            rows = found.where((end > lo) & (start < hi)).distinct()
            column = lambda t: F.least(F.greatest(F.floor((t - F.lit(lo)) * w / float(hi - lo)), F.lit(0)), F.lit(w - 1))
            rows = rows.withColumns({"c0": column(start), "c1": column(end - 1)})
            each = rows.withColumn("bucket", F.explode(F.sequence("c0", "c1"))).withColumn("sure", F.col("c0") == F.col("c1"))
            cols = each.groupBy("bucket").agg(
                F.min("minv").alias("minv"), F.max("maxv").alias("maxv"),
                F.min(F.when(F.col("sure"), F.col("minv"))).alias("low"), F.max(F.when(F.col("sure"), F.col("maxv"))).alias("high"),
            )
            sums = cols.agg(F.max("maxv").alias("top"), F.min("minv").alias("bottom"), F.avg((F.col("maxv") - F.coalesce("high", "minv")) + (F.coalesce("low", "maxv") - F.col("minv"))).alias("loose")).first()
            tall = (sums["top"] or 0) - (sums["bottom"] or 0)
            error = (sums["loose"] or 0.0) / tall if tall else 0.0
            if error <= self.error or width == 1:
                break
            af *= 2
        self.log.append(_Log(len(self.log), op, fetched, gaps, af, error))
        return cols.select(F.col("bucket").cast("int").alias("bucket"), "minv", "maxv")

    def pan(self, lo: int, hi: int, w: int) -> DataFrame:
        return self.view(lo, hi, w, "pan")

    def zoom(self, lo: int, hi: int, w: int) -> DataFrame:
        return self.view(lo, hi, w, "zoom")


@dataclass
class TriangleCache:
    """Picks of the iterative sampler at a fixed number of points per column."""

    spark: SparkSession
    df: DataFrame
    af: int = 8
    scale: float | None = None
    entries: list[_Entry] = field(default_factory=list)
    log: list[_Log] = field(default_factory=list)

    def view(self, lo: int, hi: int, w: int, op: str = "view") -> DataFrame:
        """(series_id, t, v) of the view's points, about af * w of them."""
        step = max(1, (hi - lo) // w)
        fine = [e for e in self.entries if e.width <= step]
        fetched = gaps = 0
        for a, b in uncovered(lo, hi, [(e.lo, e.hi) for e in fine]):
            m = max(3, self.af * -(-(b - a) // step))
            rows = stored(refine.iterative_triangle(self.df, m, t_range=(a, b), scale=self.scale).select("series_id", "t", "v"))
            entry = _Entry(a, b, step, rows, rows.count())
            self.entries.append(entry)
            fine.append(entry)
            fetched, gaps = fetched + entry.count, gaps + 1
        found = None
        for e in fine:
            if e.hi > lo and e.lo < hi:
                found = e.rows if found is None else found.unionByName(e.rows)
        self.log.append(_Log(len(self.log), op, fetched, gaps, self.af, 0.0))
        return found.where((F.col("t") >= lo) & (F.col("t") < hi)).dropDuplicates(["series_id", "t"])

    def pan(self, lo: int, hi: int, w: int) -> DataFrame:
        return self.view(lo, hi, w, "pan")

    def zoom(self, lo: int, hi: int, w: int) -> DataFrame:
        return self.view(lo, hi, w, "zoom")
