"""Latency sweeps: ``python -m linechart_spark.timing SF_DIR [n|m|share|concurrent|levels|split|cache]``.

Prints one line per measurement: what, value, method, seconds, rows.  ``levels``
times the acceleration levels over m and n; ``split`` tells reading (the columns a
method needs, brought to no client) from the whole; ``cache`` walks both caches
through the scripted operations and adds the picture's similarity.  Indexes and
trees are built beforehand, and their building is timed by itself.  Times depend on
the machine; the counters of ``plans.ablation`` do not.
"""

from __future__ import annotations

import sys
import time
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import cache, extrema, pyramid, raster, refine, series, similarity
from .plans import ablation, hull_index
from .sources.storage import stored

STEPS = {"n": (1, 2, 4), "m": (100, 400, 1000), "share": (10, 50, 100)}
MODES = (*STEPS, "concurrent", "levels", "split", "cache")


def latency(df: DataFrame) -> tuple[float, int]:
    """(seconds, rows) until every row has reached the client."""
    began = time.perf_counter()
    rows = df.toArrow().num_rows
    return time.perf_counter() - began, rows


def evaluated(df: DataFrame) -> float:
    """Seconds until every row has been worked out, sent nowhere."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def _methods(df: DataFrame, built, tree, m: int, t_range=None) -> dict:
    part = df if t_range is None else df.where((F.col("t") >= t_range[0]) & (F.col("t") < t_range[1]))
    found = {
        "raw": lambda: part, "one_pass": lambda: refine.one_pass_triangle(part, m, scale=100.0), "iterative": lambda: refine.iterative_triangle(part, m, scale=100.0),
        "indexed": lambda: hull_index.query(built, m, t_range=t_range), "four": lambda: extrema.bucket_four(part, m), "extrema": lambda: extrema.bucket_extrema(part, m),
        "uniform": lambda: extrema.bucket_uniform(part, m),
    }
    if tree is not None:
        found["pyramid"] = lambda: pyramid.query(part, max(1, m // 4), tree)
    return found


class _Report(list):
    def add(self, *row) -> None:
        self.append(row)
        print(*[round(x, 3) if isinstance(x, float) else x for x in row], sep="\t", flush=True)


def _built(df: DataFrame, out: _Report, what: str, value: int):
    began = time.perf_counter()
    built = hull_index.build(df, 1024, 100.0)
    out.add(what, value, "build index", time.perf_counter() - began, built.index.count())
    began = time.perf_counter()
    tree = stored(pyramid.nodes(df))
    out.add(what, value, "build pyramid", time.perf_counter() - began, tree.count())
    return built, tree


def sweep(spark: SparkSession, sf_dir: str, by: str, steps: tuple[int, ...] | None = None) -> list[tuple]:
    """(what, value, method, seconds, rows) rows of one mode."""
    if by not in MODES:
        raise ValueError(f"no sweep {by!r}; there are {', '.join(MODES)}")
    base, out = stored(series.catalog(spark, sf_dir, "long")), _Report()
    if by == "concurrent":
        for method, m in (("iterative", 50), ("four", 250)):
            run = lambda _, m=m, x=method: latency(refine.iterative_triangle(base, m, scale=100.0) if x == "iterative" else extrema.bucket_four(base, m))
            began = time.perf_counter()
            with ThreadPoolExecutor(10) as pool:
                rows = sum(r for _, r in pool.map(run, range(10)))
            out.add("concurrent", 10, method, time.perf_counter() - began, rows)
    elif by == "levels":
        for x in steps or (1, 2):
            df = stored(series.repeated(base, x))
            for m in (100, 400):
                for level in ablation.LEVELS:
                    out.add("levels", x, f"{level} m={m}", *latency(ablation.run(df, m, level, c=1024, scale=100.0, picks=True)))
    elif by == "split":
        built, tree = _built(base, out, "split", 1)
        m = 400
        reads = {
            "one_pass": base, "iterative": base, "four": base, "pyramid": tree.select("series_id", "id", "minv", "maxv", "t_first", "t_last"),
            "indexed": hull_index.candidates(built, hull_index.buckets.rule(m)).select("series_id", "bucket", "n"),
        }
        runs = _methods(base, built, tree, m)
        for name, source in reads.items():
            evaluated(source)
            out.add("split", m, f"{name} read", evaluated(source), 0)
            out.add("split", m, f"{name} whole", *latency(runs[name]()))
    elif by == "cache":
        _cache(spark, sf_dir, out)
    else:
        top = base.agg({"t": "max"}).first()[0]
        held = None if by == "n" else _built(base, out, by, 1)
        for x in steps or STEPS[by]:
            df = stored(series.repeated(base, x)) if by == "n" else base
            built, tree = _built(df, out, by, x) if by == "n" else held
            cut = (0, top * x // 100 + 1) if by == "share" else None
            for name, run in _methods(df, built, None if by == "share" else tree, x if by == "m" else 400, cut).items():
                run().count()
                out.add(by, x, name, *latency(run()))
    return list(out)


def _cache(spark: SparkSession, sf_dir: str, out: _Report, w: int = 50, h: int = 40) -> None:
    """Latency, rows fetched and similarity of every step of both caches."""
    from .workloads import _cache_ops

    df = stored(series.catalog(spark, sf_dir, "spike"))
    for name, held in (("extrema", cache.ExtremaCache(spark, df)), ("triangle", cache.TriangleCache(spark, df, scale=100.0))):
        for step, (op, lo, hi) in enumerate(_cache_ops()):
            seconds, _ = latency(view := held.view(lo, hi, w, op))
            part = df.where((F.col("t") >= lo) & (F.col("t") < hi))
            if name == "extrema":  # both extremes at the columns' middles
                at = (F.lit(lo) + (F.col("bucket") + 0.5) * ((hi - lo) / w)).cast("long")
                view = view.select(F.lit("all").alias("series_id"), F.explode(F.array(F.struct(at.alias("t"), F.col("minv").alias("v")), F.struct((at + 1).alias("t"), F.col("maxv").alias("v")))).alias("p")).select("series_id", "p.t", "p.v")
            frame = raster.extent(part)
            drawn = raster.polyline(view, frame, w, h).where(F.col("x").between(0, w - 1))
            score = similarity.structural_similarity(raster.ground_truth(part, w, h), drawn, w, h).first()
            out.add("cache", step, f"{name} {op} similarity {score.similarity:.3f}", seconds, held.log[-1].fetched)


def main() -> None:
    spark = SparkSession.builder.config("spark.sql.session.timeZone", "UTC").getOrCreate()
    by = sys.argv[2] if len(sys.argv) > 2 else "n"
    sweep(spark, sys.argv[1], by)


if __name__ == "__main__":
    main()
