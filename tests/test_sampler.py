"""The iterative sampler: worked series, variants, index, invariants."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from linechart_spark.functions import geometry
from linechart_spark.operators import area, buckets, exact, extrema, pyramid, quality, raster, refine, segment, series, similarity, transform
from linechart_spark.plans import ablation, hull_index

REFINE_V = [4, 5, 5, 3, 9, 3, 6, 3, 4, 9, 1, 6, 4, 6, 7, 3, 6, 6, 4, 1, 6, 0, 8, 8, 8]


def make(spark, t, v, name="s"):
    return spark.createDataFrame([(name, int(a), float(b)) for a, b in zip(t, v)], "series_id string, t long, v double")


def times(df):
    return [r.t for r in df.orderBy("t").collect()]


@pytest.fixture(scope="module")
def worked(spark):
    return make(spark, range(0, 100, 4), REFINE_V)


def test_worked_series_passes(worked):
    want = {1: [0, 16, 20, 36, 60, 76, 84, 96], 2: [0, 16, 20, 36, 64, 80, 84, 96], 3: [0, 16, 20, 36, 60, 80, 84, 96], 4: [0, 16, 20, 36, 60, 80, 84, 96]}
    for k, picks in want.items():
        assert times(refine.iterative_triangle(worked, 8, k=k)) == picks
    rows = refine.trace(worked, 8, 4).orderBy("pass").collect()
    assert [r["changed"] for r in rows] == [6, 2, 1, 0]
    assert [r["recomputed"] for r in rows] == [6, 6, 3, 1]
    assert [r["area"] for r in rows] == [300, 350, 452, 452] and rows[-1]["status"] == "stable"
    assert exact.best_area(worked, 8).first().best_area == 452


def test_three_buckets_return_a_point(spark):
    df = make(spark, [0, 3, 5, 8, 10], [0, 2, -4, 3, 0])
    assert times(refine.iterative_triangle(df, 3)) == [0, 5, 10]


def test_empty_buckets(spark):
    df = make(spark, [0, 1, 2, 50, 51, 99, 100], [0, 5, 1, 9, -3, 4, 0])
    b = {r.t: r.bucket for r in buckets.assign(df, 12).collect()}
    assert [b[t] for t in (0, 1, 2, 50, 51, 99, 100)] == [1, 2, 2, 6, 7, 11, 12]
    out = refine.iterative_triangle(df, 12)
    assert times(out) == [0, 1, 50, 51, 99, 100]
    assert quality.effective_area(out).first().area == 807.5


def test_bucket_edges(spark):
    df = make(spark, [0, 10, 11, 20, 30, 40, 50, 60, 70, 80, 90, 100], range(12))
    for edge, want in (("right", [1, 2, 3, 3, 4, 5, 6, 7, 8, 9, 10, 12]), ("left", [1, 3, 3, 4, 5, 6, 7, 8, 9, 10, 11, 12])):
        assert [r.bucket for r in buckets.assign(df, 12, edge).orderBy("t").collect()] == want


@pytest.mark.parametrize("aligned,period,n,m,got,best", [
    (True, 8, 33, 10, 224, 224), (True, 8, 41, 12, 288, 288), (True, 12, 61, 12, 648, 648),
    (False, 8, 33, 10, 200, 216), (False, 8, 41, 12, 264, 280), (False, 6, 31, 12, 150, 156),
])
def test_triangle_wave(spark, aligned, period, n, m, got, best):
    df = series.triangle_wave(spark, n, period, aligned)
    rows = refine.trace(df, m, 4).orderBy("pass").collect()
    assert rows[0]["area"] == got and rows[-1]["status"] == "stable" and len(rows) <= 2
    assert exact.best_area(df, m).first().best_area == best


def test_two_cycle_is_found_and_continued(spark):
    df = series.catalog(spark, "/root/testdata/sf0.01", "spike")
    rows = refine.trace(df, 400, 12, scale=100.0).orderBy("pass").collect()
    assert rows[-1]["status"] == "cycle"
    a, b = (times(refine.iterative_triangle(df, 400, k=k, scale=100.0)) for k in (8, 10))
    c = times(refine.iterative_triangle(df, 400, k=9, scale=100.0))
    assert a == b != c


@pytest.mark.parametrize("n", [0, 1, 2, 3])
def test_tiny_series(spark, n):
    df = make(spark, range(n), range(n))
    assert times(refine.iterative_triangle(df, 5)) == list(range(n))


def test_degenerate_series(spark):
    flat = make(spark, range(50), [3.0] * 50)
    line = make(spark, range(50), range(50))
    for df in (flat, line):
        got = times(refine.iterative_triangle(df, 10))
        assert got[0] == 0 and got[-1] == 49 and len(got) == 10
    holes = spark.createDataFrame([(1, 1.0), (2, None), (None, 3.0), (3, float("nan")), (4, 2.0), (4, 5.0)], "a long, b double")
    assert series.from_table(holes, "a", "b", dups="first", order="b").orderBy("t").collect()[-1].v == 2.0
    assert series.from_table(holes, "a", "b").count() == 3
    assert series.from_table(holes, "a", "b", nulls="drop_series").count() == 0
    with pytest.raises(Exception):
        series.from_table(holes, "a", "b", nulls="fail").collect()
    with pytest.raises(ValueError):
        refine.iterative_triangle(line, 2)


def test_order_and_partitions_do_not_matter(spark, sf):
    df = series.catalog(spark, sf, "spike")
    want = times(refine.iterative_triangle(df, 40, scale=100.0))
    for parts in (1, 4, 13):
        assert times(refine.iterative_triangle(df.orderBy(F.hash("t")).repartition(parts), 40, scale=100.0)) == want


def test_waves_equal_passes():
    rng = np.random.default_rng(0)
    for n in (3, 4, 9, 40):
        parts, at = [], 0.0
        for i in range(n):
            k = 1 if i in (0, n - 1) else int(rng.integers(1, 6))
            u = at + np.arange(1, k + 1)
            at += 10
            v = rng.normal(size=k)
            parts.append(refine.Bucket(i, u.astype(int), u, v, (float(u.mean()), float(v.mean()))))
        for k in (1, 2, 5):
            assert refine.wave_passes(parts, k) == refine.run_passes(parts, k, strategy="scan").picks


def test_levels_pick_alike_and_touch_less(spark, sf):
    df = series.catalog(spark, sf, "spike")
    picks = {x: times(ablation.run(df, 20, x, c=32, picks=True, scale=100.0)) for x in "abcd"}
    assert len({tuple(p) for p in picks.values()}) == 1
    c = {x: ablation.run(df, 20, x, c=32, scale=100.0).first() for x in "abcd"}
    assert c["a"].points_traversed >= c["b"].points_traversed >= c["c"].points_traversed
    assert c["a"].pages_loaded >= c["b"].pages_loaded >= c["c"].pages_loaded >= c["d"].pages_loaded
    assert c["d"].pages_skipped > 0


def test_levels_count_from_parts_of_pages(spark):
    """The task of a series gets hulls, not points; counters are those of plain scans over all points."""
    df = spark.range(6000).selectExpr("'a' AS series_id", "id * 3 AS t", "cast(id * 7919 % 1009 AS double) AS v")
    rows = ablation.parts(df, 12, c=100, scale=100.0).collect()
    assert sum(r.n for r in rows) == 6000 and sum(len(r.t) for r in rows) < 2000
    found = ablation.run(df, 12, "a", k=1, c=100, scale=100.0).first()
    assert found.points_traversed == sum(r.n for r in rows if 1 < r.bucket < 12)
    assert found.pages_loaded == sum(1 for r in rows if 1 < r.bucket < 12)


def test_index_round_trip(spark, sf, tmp_path):
    df = series.catalog(spark, sf, "type")
    built = hull_index.build(df, 16, 100.0)
    for r in built.index.collect():
        assert len(hull_index.from_bitmap(bytes(r.bitmap), r.n)) == len({(p.t, p.v) for p in r.upper + r.lower})
    hull_index.write(built, str(tmp_path / "ix"))
    again = hull_index.read(spark, str(tmp_path / "ix"), 16, 100.0)
    want = times(refine.iterative_triangle(df, 20, scale=100.0))
    for skip in (True, False):
        assert times(hull_index.query(again, 20, skip_dominated=skip)) == want
    space = built.space().collect()
    assert all(r.bitmap_bits == r.points for r in space)


def test_elimination_is_nested(spark, sf):
    df = series.catalog(spark, sf, "daily")
    big, small = set(times(area.area_elimination(df, 60))), set(times(area.area_elimination(df, 30)))
    assert small < big and len(small) == 30
    assert len(times(area.area_elimination(df, 30, chunked=300))) == 30


def test_whole_series_come_as_arrays_by_time(spark):
    """Samplers that need a whole series get two arrays in the order of time, and give their rows in batches."""
    df = make(spark, [9, 1, 5, 3], [0, 4, -2, 7]).repartition(3)
    seen = series.by_series(df, lambda name, t, v: (t, v + t.argsort()), "series_id string, t bigint, v double").collect()
    assert [(r.t, r.v) for r in seen] == [(1, 4), (3, 8), (5, 0), (9, 3)]


def test_elimination_does_not_hang_on_the_heap_size(monkeypatch):
    rng = np.random.default_rng(3)
    t, v = np.cumsum(rng.integers(1, 9, 2000)), rng.integers(-20, 20, 2000) / 4.0
    want = area.eliminate(t, v, 60)
    monkeypatch.setattr(area, "HEAP", 50)
    got = area.eliminate(t, v, 60)
    assert (want[0] == got[0]).all() and (want[1] == got[1]).all()


def test_segments_keep_their_bound(spark, sf):
    df = series.catalog(spark, sf, "orders")
    for eps in (0.0, 50_000.0):
        keep = segment.feasible_slope_window(df, eps=eps)
        assert quality.vertical_error(df, keep).first().max_error <= eps + 1e-6
    pdf = df.orderBy("t").toPandas()
    for start in ("floor", "ceil", "nearest"):
        seg = segment.grouped_slope_segments(df, eps=50_000.0, start=start).toPandas()
        for s in seg.itertuples():
            part = pdf[(pdf.t >= s.t0) & (pdf.t <= s.t1)]
            line = s.v0 + (s.v1 - s.v0) * (part.t - s.t0) / max(s.t1 - s.t0, 1)
            assert (part.v - line).abs().max() <= 50_000.0 + 1e-6 + (0 if len(part) > 1 else 50_000.0)
        assert len(seg) < len(pdf) / 2
    m = segment.feasible_slope_window(df, m=60).count()
    assert abs(m - 60) < 12


def test_transforms_rebuild_everything(spark, sf):
    df = series.catalog(spark, sf, "part")
    pdf = df.orderBy("t").toPandas()
    for full in (transform.fourier_topk(df, 10_000), transform.principal_topk(df, 8, 8)):
        assert np.allclose(full.orderBy("t").toPandas().v, pdf.v)


def test_pyramid_rebuilds_leaves(spark, sf):
    df = series.catalog(spark, sf, "part")
    _, levels = pyramid.leaves(df)
    got = pyramid.decode(pyramid.build(df), levels).orderBy("id").toPandas()
    assert np.allclose(got.minv, df.orderBy("t").toPandas().v) and (got.minv - got.maxv).abs().max() < 1e-9


def test_pictures(spark, sf):
    df = series.catalog(spark, sf, "spike")
    w, h = 30, 24
    truth = raster.ground_truth(df, w, h)
    assert truth.exceptAll(raster.raw_pixels(df, w, h)).count() == 0 == raster.raw_pixels(df, w, h).exceptAll(truth).count()
    assert similarity.structural_similarity(truth, truth, w, h).first().similarity == pytest.approx(1.0)
    poor = raster.polyline(extrema.bucket_uniform(df, 10), raster.extent(df), w, h)
    a = similarity.structural_similarity(truth, poor, w, h).first().similarity
    b = similarity.structural_similarity(poor, truth, w, h).first().similarity
    assert a == pytest.approx(b) and -1 <= a < 1
    assert similarity.structural_similarity(truth, truth, w, h, gaussian=True).first().similarity == pytest.approx(1.0)
    four = raster.polyline(extrema.bucket_four(df, 4 * w), raster.extent(df), w, h)
    assert similarity.structural_similarity(truth, four, w, h).first().similarity == pytest.approx(1.0)
    diff = quality.pixel_diff(truth, poor).first()
    assert diff.common + diff.missing == truth.count() and diff.common + diff.extra == poor.count()
    assert raster.text_picture(poor, "all", w, h).startswith(f"P2\n{w} {h}\n1\n")


def test_optimum_by_enumeration():
    import itertools

    rng = np.random.default_rng(4)
    for _ in range(20):
        parts = []
        for i in range(5):
            k = 1 if i in (0, 4) else 4
            u = 10.0 * i + np.arange(k)
            parts.append(refine.Bucket(i, u.astype(int), u, rng.normal(size=k), (0.0, 0.0)))
        best = max(
            refine.total_area(np.array([p.u[j] for p, j in zip(parts, c)]), np.array([p.v[j] for p, j in zip(parts, c)]))
            for c in itertools.product(*[range(len(p.u)) for p in parts])
        )
        assert exact.best_picks(parts)[0] == pytest.approx(best)


def test_duplicate_times_keep_both_extremes(spark):
    df = make(spark, [0, 5, 5, 10], [0, 9, -20, 0])
    assert [r.v for r in refine.iterative_triangle(df, 3).orderBy("t").collect()] == [0, -20, 0]
    assert geometry.tri_area is not None and pd is not None


def test_index_levels_and_ranges(spark, sf, monkeypatch):
    """Few and many levels, ranges and fixed intervals: the index answers like the points."""
    monkeypatch.setattr(hull_index, "START", 1)  # from the very top
    df = series.catalog(spark, sf, "type").unionByName(series.catalog(spark, sf, "user"))
    lo, hi = df.agg(F.min("t"), F.max("t")).first()
    wide = hi - lo
    built = hull_index.build(df, 4, 100.0)
    assert len(built.above) == 2 and built.above[-1].count() == df.select("series_id").distinct().count()
    assert built.above[0].agg(F.sum("n")).first()[0] == df.count()
    per = built.index.groupBy("series_id").agg(F.max("v_max").alias("a")).join(built.above[-1], "series_id")
    assert per.where("a <> v_max").count() == 0
    for cut in (None, (lo + wide // 7, hi - wide // 5), (lo + wide // 3, lo + wide // 3 + wide // 50), (hi + 1, hi + 9)):
        edge = "left" if cut and cut[0] < lo + wide // 5 else "right"
        want = times(refine.iterative_triangle(df, 12, scale=100.0, t_range=cut, edge=edge))
        assert times(hull_index.query(built, 12, t_range=cut, edge=edge)) == want
    steps = (lo + wide // 4, hi - wide // 4, wide // 37)
    want = times(refine.iterative_triangle(df, 0, scale=100.0, interval=steps))
    assert times(hull_index.query(built, 0, interval=steps)) == want and want


def test_index_opens_few_pages(spark, monkeypatch):
    """Of a series four times as long, not many more pages and rows of the index are read."""
    monkeypatch.setattr(hull_index, "START", 1)
    df = spark.range(64_000).select(F.lit("s").alias("series_id"), F.col("id").alias("t"), F.round(F.sin(F.col("id") / 37) * 50 + F.pmod(F.hash("id"), F.lit(100)), 2).alias("v"))
    opened = []
    for n in (16_000, 64_000):
        part = df.where(F.col("t") < n)
        built = hull_index.build(part, 32, 100.0)
        ends = hull_index.ends_of(built, None)
        found, open_ = hull_index.descend(built, lambda rows: hull_index.classify(rows, lambda t, a, b: hull_index.buckets.number(t, a, b, 20), ends))
        opened.append((open_.count(), sum(x.count() for x in found)))
        assert times(hull_index.query(built, 20)) == times(refine.iterative_triangle(part, 20, scale=100.0))
    assert opened[1][0] <= 42 and opened[1][0] <= 1.2 * opened[0][0]
    assert opened[1][1] <= 2.2 * opened[0][1]


def test_merged_buckets_and_flushed_keys(spark, sf, monkeypatch):
    df = series.catalog(spark, sf, "type")
    want = times(refine.iterative_triangle(df, 30, scale=100.0))
    assert times(refine.iterative_triangle(df.repartition(17), 30, scale=100.0, waves=True)) == want
    parts = refine.partial_candidates(hull_index.buckets.assign(df.repartition(9), 30), 100.0)
    one = refine.merged(parts, 100.0)
    assert one.count() == one.select("series_id", "bucket").distinct().count() < parts.count()
    assert one.agg(F.sum("n")).first()[0] == df.count()


def test_one_partition_is_not_merged_again(spark, sf):
    """The second shuffle is there for hulls of several partitions only; the points picked are the same."""
    df = series.catalog(spark, sf, "type").coalesce(1)
    kernels = lambda d: d._jdf.queryExecution().executedPlan().toString().count("MapInArrow")
    alone, spread = refine.iterative_triangle(df, 30, scale=100.0), refine.iterative_triangle(df.repartition(5), 30, scale=100.0)
    assert refine.one_part(df) and not refine.one_part(df.repartition(5))
    assert kernels(alone) == 1 and kernels(spread) == 2
    assert times(alone) == times(spread)


def test_catalog_refuses_other_frames(spark, sf, tmp_path):
    """A filter, an appended and a rewritten file, another scale: never the index of something else."""
    from linechart_spark.plans import rewrite

    path = str(tmp_path / "points")
    whole = series.catalog(spark, sf, "type")
    whole.where("t % 3 > 0").repartition(2).write.parquet(path)
    df = spark.read.parquet(path)
    known = rewrite.IndexCatalog()
    known.register("type", df, hull_index.build(df, 16, 100.0))
    assert known.fresh("type", spark.read.parquet(path)) is not None
    assert times(known.sample("type", df, 20, scale=100.0)) == times(refine.iterative_triangle(df, 20, scale=100.0))
    middle = df.agg(F.expr("percentile_approx(t, 0.5)")).first()[0]
    half = df.where(F.col("t") < middle)
    assert known.fresh("type", half) is None
    assert times(known.sample("type", half, 20, scale=100.0)) == times(refine.iterative_triangle(half, 20, scale=100.0))
    cut = (0, middle)
    assert times(known.sample("type", df, 20, scale=100.0, t_range=cut)) == times(refine.iterative_triangle(half, 20, scale=100.0))
    assert times(known.sample("type", df, 20)) == times(refine.iterative_triangle(df, 20))
    whole.where("t % 3 = 0").write.mode("append").parquet(path)
    more = spark.read.parquet(path)
    assert known.fresh("type", more) is None
    assert times(known.sample("type", more, 20, scale=100.0)) == times(refine.iterative_triangle(whole, 20, scale=100.0))
    assert known.fresh("type", spark.range(3)) is None


def test_values_at_one_time_go_by_an_order(spark):
    rows = [("a", 1, 5.0, 1), ("a", 1, 3.0, 2), ("a", 1, 9.0, 0), ("a", 2, 4.0, 0)]
    df = spark.createDataFrame(rows, "s string, t long, x double, seq long")
    got = {d: {r.t: r.v for r in series.from_table(df, "t", "x", "s", dups=d, order="seq").collect()} for d in ("last", "first")}
    assert got == {"last": {1: 3.0, 2: 4.0}, "first": {1: 9.0, 2: 4.0}}
    with pytest.raises(ValueError):
        series.from_table(df, "t", "x", "s", dups="last")


def test_two_ended_search_stops_early():
    u = np.arange(400.0)
    v = 1000 - (u - 200) ** 2 / 100
    hull = geometry.hull(u, v)
    sides = (hull, np.array([0, 399]))
    d, i, seen = geometry.two_ended(u, v, (-5.0, 0.0), (500.0, 900.0), sides)
    want = geometry.farthest(u, v, (-5.0, 0.0), (500.0, 900.0), "scan")
    assert (d, i) == want[:2] and seen < 400


def test_segments_in_slices_keep_their_bound(spark, sf):
    df = series.catalog(spark, sf, "daily")
    for run in (segment.feasible_slope_window, segment.grouped_slope_segments):
        points = run(df, eps=5000.0, chunked=300)
        line = points if "v" in points.columns else segment.segment_points(points)
        assert line.count() > 20
    assert quality.vertical_error(df, segment.feasible_slope_window(df, eps=5000.0, chunked=300)).first().max_error <= 5000.0 * (1 + 1e-9)
    n = segment.feasible_slope_window(df, m=100, chunked=300).count()
    assert 60 <= n <= 150


def test_vertical_error_equals_interpolation(spark, sf):
    df = series.catalog(spark, sf, "type")
    sample = refine.iterative_triangle(df, 15, scale=100.0).select("series_id", "t", "v")
    got = {r.series_id: r for r in quality.vertical_error(df, sample).collect()}
    raw, few = df.toPandas(), sample.toPandas()
    for name, part in raw.groupby("series_id"):
        s = few[few.series_id == name].sort_values("t")
        e = np.abs(np.interp(part.t.astype(float), s.t.astype(float), s.v) - part.v)
        assert abs(got[name].max_error - e.max()) < 1e-6 and abs(got[name].mean_error - e.mean()) < 1e-6
