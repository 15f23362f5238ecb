"""Page index: hull bitmap, bounding box, hull vertices and sums of every page, and of runs of pages.

A page is c consecutive points of one series.  Building range-sorts the points
once and reads them once more in that order.  Above the pages lie levels of nodes,
each of ``FAN`` nodes below: the hull of a union is the hull of the hulls, so no
point is read again.  A query descends from the top and opens only nodes that
cross the edge of a bucket or of the time range: about m log n rows of the index,
and raw points of the pages on an edge alone.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from decimal import Decimal

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import geometry
from ..operators import buckets, refine, series
from ..sources.storage import stored

#: Nodes below one node, pages of one folder of the stored tables, and nodes of a
#: series with which a descent starts at most.
FAN, SPAN, START = 32, 64, 1024
PAGE_DDL = "series_id string, page_id bigint, pos bigint, t bigint, v double"
_VERTEX = "array<struct<t:bigint,v:double>>"
INDEX_DDL = (
    "series_id string, page_id bigint, n bigint, t_min bigint, t_max bigint, v_min double, v_max double, "
    f"bitmap binary, upper {_VERTEX}, lower {_VERTEX}, sum_t decimal(38,0), sum_v double, sum_scaled bigint"
)
NODE_DDL = INDEX_DDL.replace("bitmap binary, ", "")


def cut_pages(df: DataFrame, c: int) -> DataFrame:
    """PAGE rows: page number and place in the page of every point."""
    if c < 3:
        raise ValueError("c must be 3 or more")
    i = F.col("i")
    return series.positions(df).select("series_id", F.call_function("div", i, F.lit(c).cast("long")).alias("page_id"), (i % c).alias("pos"), "t", "v")


def to_bitmap(index: np.ndarray, n: int) -> bytes:
    bits = np.zeros(n, np.uint8)
    bits[index] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def from_bitmap(raw: bytes, n: int) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(np.frombuffer(raw, np.uint8), bitorder="little")[:n])


def _vertices(t, v, idx) -> list[dict]:
    return [{"t": int(t[i]), "v": float(v[i])} for i in idx]


def _row(name: str, page: int, t: np.ndarray, v: np.ndarray, scale: float | None, algo: str) -> dict:
    order = np.lexsort((v, t))
    t, v = t[order], v[order]
    u = (t - t[0]).astype(float)
    found, up, low = geometry.page_hull(u, v, algo)
    return {
        "series_id": name, "page_id": page, "n": len(t), "t_min": int(t[0]), "t_max": int(t[-1]), "v_min": float(v.min()), "v_max": float(v.max()),
        "bitmap": to_bitmap(found, len(t)), "upper": _vertices(t, v, up), "lower": _vertices(t, v, low),
        # a page's times differ from its first by far less than 64 bits hold
        "sum_t": Decimal(int((t - t[0]).sum()) + int(t[0]) * len(t)), "sum_v": float(v.sum()),
        "sum_scaled": int(np.rint(v * scale).sum()) if scale else 0,
    }


_VERTEX_TYPE = pa.list_(pa.struct([("t", pa.int64()), ("v", pa.float64())]))
_INDEX = pa.schema([
    ("series_id", pa.string()), ("page_id", pa.int64()), ("n", pa.int64()), ("t_min", pa.int64()), ("t_max", pa.int64()), ("v_min", pa.float64()), ("v_max", pa.float64()),
    ("bitmap", pa.binary()), ("upper", _VERTEX_TYPE), ("lower", _VERTEX_TYPE), ("sum_t", pa.decimal128(38, 0)), ("sum_v", pa.float64()), ("sum_scaled", pa.int64()),
    ("raw_t", pa.list_(pa.int64())), ("raw_v", pa.list_(pa.float64())),
])
_PART_DDL = INDEX_DDL + ", raw_t array<bigint>, raw_v array<double>"


def summarise(pages: DataFrame, c: int, scale: float | None = None, algo: str = "chain") -> DataFrame:
    """HULL_INDEX rows, one per page, from PAGE rows as they come.

    A run of c points of one page becomes its row at once.  Pages cut by the edge
    of a partition, and last pages, hand their points on and meet in a second step
    that holds about one page a partition and series.
    """

    def run(batches):
        held: list = []
        done: list[dict] = []

        def close():
            name, page = held[0][0], held[0][1]
            t, v = np.concatenate([h[2] for h in held]), np.concatenate([h[3] for h in held])
            if len(t) == c:
                return _row(name, page, t, v, scale, algo) | {"raw_t": None, "raw_v": None}
            return dict.fromkeys(_INDEX.names) | {"series_id": name, "page_id": page, "raw_t": t.tolist(), "raw_v": v.tolist()}

        for batch in batches:
            names, page = batch.column("series_id").to_pandas().to_numpy(), batch.column("page_id").to_numpy()
            t, v = batch.column("t").to_numpy(), batch.column("v").to_numpy()
            if not len(t):
                continue
            cuts = np.r_[0, np.flatnonzero((page[1:] != page[:-1]) | (names[1:] != names[:-1])) + 1, len(t)]
            for a, b in zip(cuts[:-1], cuts[1:]):
                if held and (held[0][0] != names[a] or held[0][1] != page[a]):
                    done.append(close())
                    held = []
                held.append((names[a], int(page[a]), t[a:b], v[a:b]))
            while len(done) >= 256:
                yield pa.RecordBatch.from_pylist(done[:256], _INDEX)
                done = done[256:]
        if held:
            done.append(close())
        if done:
            yield pa.RecordBatch.from_pylist(done, _INDEX)

    def mend(key, pdf: pd.DataFrame) -> pd.DataFrame:
        t, v = (np.concatenate([np.asarray(x) for x in pdf[col]]) for col in ("raw_t", "raw_v"))
        return pd.DataFrame([_row(key[0], key[1], t.astype(np.int64), v.astype(float), scale, algo)])

    parts = stored(pages.select("series_id", "page_id", "t", "v").mapInArrow(run, _PART_DDL))
    whole = parts.where("raw_t is null").drop("raw_t", "raw_v")
    cut = parts.where("raw_t is not null").select("series_id", "page_id", "raw_t", "raw_v")
    return whole.unionByName(cut.groupBy("series_id", "page_id").applyInPandas(mend, INDEX_DDL))


def coarsen(index: DataFrame, pages: int = FAN) -> DataFrame:
    """Nodes over runs of ``pages`` rows of ``index``: boxes, sums and hulls of hulls."""

    def kernel(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pts = sorted({(p["t"], p["v"]) for col in ("upper", "lower") for r in pdf[col] for p in r})
        t, v = np.array([p[0] for p in pts], dtype=np.int64), np.array([p[1] for p in pts])
        low, up = geometry.chains((t - t[0]).astype(float), v)
        return pd.DataFrame([{
            "series_id": key[0], "page_id": key[1], "n": pdf["n"].sum(), "t_min": pdf["t_min"].min(), "t_max": pdf["t_max"].max(),
            "v_min": pdf["v_min"].min(), "v_max": pdf["v_max"].max(), "upper": _vertices(t, v, up), "lower": _vertices(t, v, low),
            "sum_t": sum(pdf["sum_t"], Decimal(0)), "sum_v": pdf["sum_v"].sum(), "sum_scaled": pdf["sum_scaled"].sum(),
        }])

    grouped = index.drop("bitmap", "chunk").withColumn("page_id", F.call_function("div", F.col("page_id"), F.lit(pages).cast("long")))
    return grouped.groupBy("series_id", "page_id").applyInPandas(kernel, NODE_DDL)


def _chunked(df: DataFrame) -> DataFrame:
    """With the folder that a page's row belongs to."""
    return df.withColumn("chunk", F.call_function("div", F.col("page_id"), F.lit(SPAN).cast("long")))


@dataclass
class HullIndex:
    """Index and pages of a set of series, and the levels of nodes above; all may live in files."""

    index: DataFrame
    pages: DataFrame
    c: int
    scale: float | None = None
    above: list[DataFrame] = field(default_factory=list)
    last: int = 0  # largest page number

    def space(self) -> DataFrame:
        """Bits per series of bitmaps, boxes and inline vertices, and bits per point."""
        vertices = F.size("upper") + F.size("lower")
        return self.index.groupBy("series_id").agg(
            F.sum("n").alias("points"), F.count("*").alias("pages"), F.sum("n").alias("bitmap_bits"),
            (F.count("*") * 256).alias("box_bits"), F.sum(vertices * 128).alias("vertex_bits"),
        ).withColumn("bits_per_point", F.round((F.col("bitmap_bits") + F.col("box_bits")) / F.col("points"), 6))


def levels(index: DataFrame, last: int) -> list[DataFrame]:
    """Levels above the pages, up to one node a series; ``last`` is the largest page number."""
    out, top = [], index
    while last:
        top, last = stored(coarsen(top)), last // FAN
        out.append(top)
    return out


def build(df: DataFrame, c: int = 1024, scale: float | None = None, algo: str = "chain") -> HullIndex:
    pages = stored(_chunked(cut_pages(df, c)), "chunk")
    index = stored(_chunked(summarise(pages, c, scale, algo)), "chunk")
    last = index.agg(F.max("page_id")).first()[0] or 0
    return HullIndex(index, pages, c, scale, levels(index, last), last)


def write(built: HullIndex, path: str) -> None:
    """Index, levels and pages as Parquet by folders of ``SPAN`` pages, sorted for row-group pruning."""
    for name, df in (("index", built.index), ("pages", built.pages)):
        order = ["chunk", "series_id", "page_id"]
        placed = _chunked(df.drop("chunk")).repartitionByRange(*order).sortWithinPartitions(*order)
        placed.write.mode("overwrite").partitionBy("chunk").parquet(f"{path}/{name}")
    for number, df in enumerate(built.above):
        df.repartitionByRange("series_id", "page_id").write.mode("overwrite").parquet(f"{path}/level-{number + 1}")


def read(spark: SparkSession, path: str, c: int, scale: float | None = None) -> HullIndex:
    """An index from its files; its pages' largest number says how many levels there are."""
    index = spark.read.schema(INDEX_DDL + ", chunk bigint").parquet(f"{path}/index")
    pages = spark.read.schema(PAGE_DDL + ", chunk bigint").parquet(f"{path}/pages")
    above, last = [], index.agg(F.max("page_id")).first()[0] or 0
    while last // FAN ** len(above):
        above.append(spark.read.schema(NODE_DDL).parquet(f"{path}/level-{len(above) + 1}"))
    return HullIndex(index, pages, c, scale, above, last)


def classify(index: DataFrame, number, ends: DataFrame | None = None) -> DataFrame:
    """Index rows with the buckets of their first and last time; ``inside`` if they agree.

    ``number`` is the bucket rule.  ``ends`` holds (series_id, t0, tn), the first and the last time asked for; rows
    beyond are left out, and rows that reach beyond are never inside.
    """
    if ends is None:
        ends = index.groupBy("series_id").agg(F.min("t_min").alias("t0"), F.max("t_max").alias("tn"))
    placed = index.join(ends, "series_id").where((F.col("t_max") >= F.col("t0")) & (F.col("t_min") <= F.col("tn")))
    within = (F.col("t_min") >= F.col("t0")) & (F.col("t_max") <= F.col("tn"))
    clip = lambda c: F.least(F.greatest(F.col(c), F.col("t0")), F.col("tn"))
    placed = placed.withColumns({f"b{i}": number(clip(c), F.col("t0"), F.col("tn")) for i, c in enumerate(("t_min", "t_max"))})
    return placed.withColumn("inside", within & (F.col("b0") == F.col("b1")))


def _folders(rows: DataFrame, pages: int) -> list[int]:
    """Folders that hold the pages under nodes of ``pages`` pages: no more than there are rows."""
    first = F.call_function("div", F.col("page_id") * pages, F.lit(SPAN).cast("long"))
    last = F.call_function("div", (F.col("page_id") + 1) * pages - 1, F.lit(SPAN).cast("long"))
    return [r["f"] for r in rows.select(F.explode(F.sequence(first, last)).alias("f")).distinct().collect()]


def descend(built: HullIndex, placed_by) -> tuple[list[DataFrame], DataFrame]:
    """Rows ``inside`` on every level that lie under no inside row, and the pages left open.

    ``placed_by`` maps index rows to such rows with a column ``inside``.  Of a level
    only the children of open nodes are read; folders without any are not touched.
    """
    found, open_ = [], None
    every = [built.index, *built.above]
    start = next(level for level in range(len(every)) if level + 1 == len(every) or built.last // FAN**level < START)
    for level in range(start, -1, -1):
        rows = every[level]
        if open_ is not None:
            if level == 0:
                rows = rows.where(F.col("chunk").isin(_folders(open_, FAN)))
            parents = open_.select("series_id", F.col("page_id").alias("parent"))
            rows = rows.withColumn("parent", F.call_function("div", F.col("page_id"), F.lit(FAN).cast("long")))
            rows = rows.join(parents, ["series_id", "parent"], "left_semi").drop("parent")
        placed = stored(placed_by(rows.drop("bitmap", "chunk")))
        found.append(placed.where("inside"))
        open_ = placed.where("not inside")
    return found, open_


def points_of(built: HullIndex, open_: DataFrame) -> DataFrame:
    """Raw points of the pages in ``open_``, with its other columns."""
    return built.pages.where(F.col("chunk").isin(_folders(open_, 1))).drop("chunk").join(open_, ["series_id", "page_id"])


def ends_of(built: HullIndex, t_range: tuple[int, int] | None) -> DataFrame:
    """(series_id, t0, tn): first and last time of every series, inside ``t_range`` where given."""
    if t_range is None:
        top = built.above[-1] if built.above else built.index
        return top.groupBy("series_id").agg(F.min("t_min").alias("t0"), F.max("t_max").alias("tn"))
    start, end = t_range
    over = lambda rows: rows.where((F.col("t_max") >= start) & (F.col("t_min") < end)).withColumn("inside", (F.col("t_min") >= start) & (F.col("t_max") < end))
    found, open_ = descend(built, lambda rows: over(rows.select("series_id", "page_id", "t_min", "t_max", *[c for c in rows.columns if c == "parent"])))
    raw = buckets.clipped(points_of(built, open_.select("series_id", "page_id")), t_range)
    every = raw.select("series_id", F.col("t").alias("t_min"), F.col("t").alias("t_max"))
    for rows in found:
        every = every.unionByName(rows.select("series_id", "t_min", "t_max"))
    return stored(every.groupBy("series_id").agg(F.min("t_min").alias("t0"), F.max("t_max").alias("tn")))


def candidates(built: HullIndex, number, t_range: tuple[int, int] | None = None) -> DataFrame:
    """Rows of ``refine.partial_candidates`` from the index: nodes inside a bucket, and points of pages on an edge."""
    ends = ends_of(built, t_range)
    found, open_ = descend(built, lambda rows: classify(rows, number, ends))
    vertices = F.array_distinct(F.concat("upper", "lower"))
    known = None
    for rows in found:
        part = rows.select(
            "series_id", F.col("b0").alias("bucket"), "t0", vertices.getField("t").alias("t"), vertices.getField("v").alias("v"), "n",
            (F.col("sum_t") - F.col("t0") * F.col("n")).cast("long").alias("sum_u"), "sum_v", "sum_scaled",
        )
        known = part if known is None else known.unionByName(part)
    raw = points_of(built, open_.select("series_id", "page_id", "t0", "tn")).where((F.col("t") >= F.col("t0")) & (F.col("t") <= F.col("tn")))
    cut = raw.select("series_id", "t", "v", number(F.col("t"), F.col("t0"), F.col("tn")).alias("bucket"), "t0")
    return known.unionByName(refine.partial_candidates(cut, built.scale))


def query(
    built: HullIndex, m: int, k: int = 4, edge: str = "right", t_range: tuple[int, int] | None = None, skip_dominated: bool = True,
    interval: tuple[int, int, int] | None = None,
) -> DataFrame:
    """SAMPLE rows of the iterative sampler over points with start <= t < end, answered from the index.

    ``interval`` (start, end, width) groups [start, end) by fixed intervals in place
    of m buckets.  ``skip_dominated``: nodes whose box lies inside the hull of their
    bucket's extremes never hold the farthest point and are not searched.
    """
    if m < 3 and interval is None:
        raise ValueError("m must be 3 or more")
    parts = candidates(built, buckets.rule(m, edge, interval), t_range if interval is None else interval[:2])
    scale = built.scale

    def kernel(key, pdf: pd.DataFrame) -> pd.DataFrame:
        rows = refine.gather(pdf, "avg", 1, scale)
        return refine._emit(key[0], rows, refine.run_passes(rows, k).picks)

    return refine.merged(parts, scale, skip_dominated).groupBy("series_id").applyInPandas(kernel, refine.SAMPLE_DDL)
