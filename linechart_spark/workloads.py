"""Queries on the given tables: methods, variants, baselines, measures, experiments."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import workload_sql as sql
from .functions import geometry
from .operators import area, buckets, cache, exact, extrema, pyramid, quality, ranks, raster, refine, segment, series, similarity, transform
from .plans import ablation, catalog, hull_index
from .sources.storage import stored
from .streaming import pages as stream_pages

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
CENTS = 100.0


def query(name: str, oracle: str | None = None):
    def add(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def read(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


S = series.catalog

# ---------------------------------------------------------------- buckets

for _edge in ("right", "left"):
    query(
        f"bucket_assign_{_edge}",
        f"WITH {sql.bucketed('spike', 100, _edge)} SELECT series_id, t, v, bucket FROM b0",
    )(lambda spark, sf, e=_edge: buckets.assign(S(spark, sf, "spike"), 100, e).drop("t0"))

query("bucket_stats", f"WITH {sql.points('type')} SELECT series_id, t0, tn, v_min, v_max, n FROM st")(
    lambda spark, sf: buckets.stats(S(spark, sf, "type"))
)
query(
    "bucket_interval",
    "SELECT event_type AS series_id, epoch_us(ts) AS t, value AS v, cast((epoch_us(ts) - 1704067200000000) // 86400000000 + 1 AS INTEGER) AS bucket FROM events "
    "WHERE epoch_us(ts) >= 1704067200000000 AND epoch_us(ts) < 1705276800000000",
)(lambda spark, sf: buckets.by_interval(S(spark, sf, "type"), 1704067200000000, 1705276800000000, 86_400_000_000))
query(
    "bucket_compact_sparse",
    f"WITH {sql.bucketed('user', 400)} SELECT series_id, t, bucket, cast(g AS INTEGER) AS place FROM b",
)(lambda spark, sf: buckets.compact(buckets.assign(S(spark, sf, "user"), 400)).select("series_id", "t", "bucket", "place"))

# ---------------------------------------------------------------- the iterative sampler


def iterate(name: str, key: str, m: int, k: int, scale: float = CENTS, init: str = "avg", edge: str = "right", run=None) -> None:
    default = lambda spark, sf: refine.iterative_triangle(S(spark, sf, key), m, k=k, scale=scale, init=init, edge=edge)
    query(name, sql.sample(key, m, k, init=init, scale=int(scale), edge=edge))(run or default)


iterate("one_pass_spike_m100", "spike", 100, 1)
iterate("iter_k2_spike_m100", "spike", 100, 2)
iterate("iter_k4_spike_m100", "spike", 100, 4)
iterate("iter_k4_type_m50", "type", 50, 4)
iterate("iter_daily_m20", "daily", 20, 4)
iterate("iter_walk_m100", "walk", 100, 4, scale=1.0)
iterate("iter_orders_m100", "orders", 100, 4)
iterate("iter_left_edge", "spike", 100, 3, edge="left")
iterate("iter_random_init", "spike", 100, 3, init="random")
iterate("iter_hull_equals_scan", "type", 40, 3, run=lambda spark, sf: refine.iterative_triangle(S(spark, sf, "type"), 40, k=3, scale=CENTS, prune="", strategy="scan"))
iterate("iter_reuse_equals_plain", "type", 40, 4, run=lambda spark, sf: refine.iterative_triangle(S(spark, sf, "type"), 40, k=4, scale=CENTS, prune="hull"))
iterate("iter_two_ended", "type", 40, 4, run=lambda spark, sf: refine.iterative_triangle(S(spark, sf, "type"), 40, k=4, scale=CENTS, strategy="two_ended"))
iterate("iter_box_equals_scan", "spike", 100, 4, run=lambda spark, sf: ablation.run(S(spark, sf, "spike"), 100, "d", scale=CENTS, picks=True))
iterate("iter_index_equals_direct", "type", 40, 4, run=lambda spark, sf: hull_index.query(hull_index.build(S(spark, sf, "type"), 128, CENTS), 40, 4))


@query("iter_sql_function", sql.sample("type", 40, 4))
def iter_sql_function(spark, sf):
    from .functions import sql as functions

    functions.register(spark)
    S(spark, sf, "type").createOrReplaceTempView("type_series")
    return spark.sql("SELECT * FROM triangle_sample(40, 4, TABLE(type_series) PARTITION BY series_id)")


@query("iter_long_m400", sql.sample("long", 400, 4))
def iter_long(spark, sf):
    return refine.iterative_triangle(S(spark, sf, "long"), 400, scale=CENTS)


@query(
    "trace_changed_per_pass",
    sql.passes("spike", 100, 4) + " SELECT series_id, pass, cast(count(*) FILTER (WHERE moved) AS INTEGER) AS changed FROM ("
    + " UNION ALL ".join(f"SELECT a.series_id, {i} AS pass, a.u <> p.u OR a.v <> p.v AS moved FROM q{i} a JOIN q{i - 1} p USING (series_id, g)" for i in range(1, 5))
    + ") GROUP BY series_id, pass",
)
def trace_changed(spark, sf):
    return refine.trace(S(spark, sf, "spike"), 100, 4, scale=CENTS).select("series_id", "pass", "changed")


@query("trace_convergence")
def trace_convergence(spark, sf):
    """Passes until stable for several series and sizes."""
    out = None
    for key, scale in (("spike", CENTS), ("walk", 1.0), ("daily", CENTS)):
        for m in (20, 100, 400):
            one = refine.trace(S(spark, sf, key), m, 12, scale=scale).withColumns({"dataset": F.lit(key), "m": F.lit(m)})
            out = one if out is None else out.unionByName(one)
    return out


# ---------------------------------------------------------------- pages and geometry

_PAGES = "pg AS MATERIALIZED (SELECT series_id, t, v, (row_number() OVER (PARTITION BY series_id ORDER BY t, v) - 1) // 128 AS page_id FROM pts)"
_HULL = (
    f"WITH {sql.points('spike')}, {_PAGES}, f AS (SELECT a.series_id, a.page_id, a.t, a.v, "
    "max(CASE WHEN c.t < a.t THEN (a.v - c.v) / (a.t - c.t) END) AS lmax, min(CASE WHEN c.t < a.t THEN (a.v - c.v) / (a.t - c.t) END) AS lmin, "
    "max(CASE WHEN c.t > a.t THEN (c.v - a.v) / (c.t - a.t) END) AS rmax, min(CASE WHEN c.t > a.t THEN (c.v - a.v) / (c.t - a.t) END) AS rmin "
    "FROM pg a JOIN pg c ON c.series_id = a.series_id AND c.page_id = a.page_id GROUP BY ALL), "
    "hv AS (SELECT * FROM f WHERE lmin IS NULL OR rmin IS NULL OR lmin > rmax OR lmax < rmin) "
)


def _index(spark, sf, key="spike", c=128):
    return hull_index.build(S(spark, sf, key), c, CENTS)


@query("page_boxes", f"WITH {sql.points('spike')}, {_PAGES} SELECT series_id, page_id, count(*) AS n, min(t) AS t_min, max(t) AS t_max, min(v) AS v_min, max(v) AS v_max FROM pg GROUP BY ALL")
def page_boxes(spark, sf):
    return _index(spark, sf).index.select("series_id", "page_id", "n", "t_min", "t_max", "v_min", "v_max")


@query("page_hull_vertices", _HULL + "SELECT series_id, page_id, t, v FROM hv")
def page_hull_vertices(spark, sf):
    every = _index(spark, sf).index.select("series_id", "page_id", F.explode(F.array_distinct(F.concat("upper", "lower"))).alias("p"))
    return every.select("series_id", "page_id", F.col("p.t").alias("t"), F.col("p.v").alias("v"))


@query("page_bitmap_bits", _HULL + "SELECT series_id, page_id, count(*) AS bits FROM hv GROUP BY ALL")
def page_bitmap_bits(spark, sf):
    """Set bits counted in the JVM from the bitmap's hexadecimal form."""
    bits = F.aggregate(F.sequence(F.lit(1), F.octet_length("bitmap")), F.lit(0).cast("long"), lambda a, i: a + F.bit_count(F.conv(F.hex(F.substring("bitmap", i, F.lit(1))), 16, 10).cast("int")))
    return _index(spark, sf).index.select("series_id", "page_id", bits.alias("bits"))


_CHORD = "SELECT series_id, page_id, min(t) AS t_min, max(t) AS t_max, min(v) AS v_min, max(v) AS v_max, arg_min(v, t) AS v0, arg_max(v, t) AS v1 FROM pg GROUP BY series_id, page_id"


@query("space_bits", f"WITH {sql.points('type')}, {_PAGES} SELECT series_id, count(*) AS points, count(DISTINCT page_id) AS pages, count(*) AS bitmap_bits, count(DISTINCT page_id) * 256 AS box_bits FROM pg GROUP BY series_id")
def space_bits(spark, sf):
    return _index(spark, sf, "type").space().select("series_id", "points", "pages", "bitmap_bits", "box_bits")


def _boxes(spark, sf):
    pages = hull_index.cut_pages(S(spark, sf, "spike"), 128)
    st = buckets.stats(S(spark, sf, "spike")).select("series_id", F.col("t0").alias("s0"), "tn", "v_min", "v_max")
    box = pages.groupBy("series_id", "page_id").agg(F.min("t").alias("a"), F.max("t").alias("b"), F.min("v").alias("c"), F.max("v").alias("d"))
    box = box.join(st, "series_id")
    z = F.lit(0.0)
    bound = geometry.box_bound(*[(F.col(c) - F.col("s0")).cast("double") for c in ("a", "b")], F.col("c"), F.col("d"), z, F.col("v_min"), (F.col("tn") - F.col("s0")).cast("double"), F.col("v_max"))
    return pages, box.withColumn("bound", bound)


_BOUND = (
    f"WITH {sql.points('spike')}, {_PAGES}, bx AS (SELECT series_id, page_id, (min(t) - any_value(t0))::DOUBLE AS a, (max(t) - any_value(t0))::DOUBLE AS b, min(v) AS c, max(v) AS d, "
    "any_value(v_min) AS lv, any_value(v_max) AS rv, (any_value(tn) - any_value(t0))::DOUBLE AS ru FROM pg JOIN st USING (series_id) GROUP BY series_id, page_id), "
    "bb AS (SELECT *, greatest(" + ", ".join(f"abs((0 - ru) * ({v} - lv) - (0 - {u}) * (rv - lv))" for u in "ab" for v in "cd") + ") AS bound FROM bx) "
)


@query("box_upper_bound", _BOUND + "SELECT series_id, page_id, round(bound / 1e6, 3) AS bound FROM bb")
def box_upper_bound(spark, sf):
    return _boxes(spark, sf)[1].select("series_id", "page_id", F.round(F.col("bound") / 1e6, 3).alias("bound"))


@query("box_bound_is_valid", _BOUND + "SELECT series_id, page_id, bool_and(abs((0 - ru) * (v - lv) - (0 - (t - t0)::DOUBLE) * (rv - lv)) <= bound) AS valid FROM bb JOIN pg USING (series_id, page_id) JOIN st USING (series_id) GROUP BY ALL")
def box_bound_is_valid(spark, sf):
    pages, box = _boxes(spark, sf)
    d = geometry.tri_area(F.lit(0.0), F.col("v_min"), (F.col("t") - F.col("s0")).cast("double"), F.col("v"), (F.col("tn") - F.col("s0")).cast("double"), F.col("v_max")) * 2
    joined = pages.join(box, ["series_id", "page_id"]).withColumn("d", d)
    return joined.groupBy("series_id", "page_id").agg(F.bool_and(F.col("d") <= F.col("bound")).alias("valid"))


@query(
    "extreme_sign_table",
    "SELECT a::DOUBLE AS o1, b::DOUBLE AS o2, c::DOUBLE AS o3, cast(CASE WHEN sign(b - a) * sign(c - b) <= 0 THEN sign(sign(b - a) - sign(c - b)) ELSE 0 END AS INTEGER) AS kind "
    "FROM range(3) x(a), range(3) y(b), range(3) z(c)",
)
def extreme_sign_table(spark, sf):
    """All orders of three neighbouring offsets, judged by the SQL function."""
    from .functions import sql as functions

    functions.register(spark)
    grid = spark.range(27).selectExpr("cast(id div 9 AS double) AS o1", "cast(id div 3 % 3 AS double) AS o2", "cast(id % 3 AS double) AS o3")
    grid.createOrReplaceTempView("offsets_grid")
    return spark.sql("SELECT o1, o2, o3, sign_sum(o1, o2, o3) AS kind FROM offsets_grid")


@query(
    "farthest_per_bucket",
    f"WITH {sql.bucketed('spike', 50)} SELECT series_id, bucket, t, v FROM (SELECT b.*, row_number() OVER (PARTITION BY b.series_id, bucket ORDER BY "
    "abs((0 - (tn - t0)::DOUBLE) * (v - v_min) - (0 - u) * (v_max - v_min)) DESC, t) AS rn FROM b JOIN st USING (series_id)) WHERE rn = 1",
)
def farthest_per_bucket(spark, sf):
    """The farthest point of each bucket from one line, as a plain aggregate."""
    df = S(spark, sf, "spike")
    b = buckets.assign(df, 50).join(buckets.stats(df).select("series_id", "tn", "v_min", "v_max"), "series_id")
    d = geometry.tri_area(F.lit(0.0), F.col("v_min"), (F.col("t") - F.col("t0")).cast("double"), F.col("v"), (F.col("tn") - F.col("t0")).cast("double"), F.col("v_max"))
    best = b.groupBy("series_id", "bucket").agg(F.max_by(F.struct("t", "v"), F.struct(d, -F.col("t"))).alias("p"))
    return best.select("series_id", "bucket", F.col("p.t").alias("t"), F.col("p.v").alias("v"))


# ---------------------------------------------------------------- baselines

for _name, _key, _count, _kinds, _run in (
    ("minmax_spike", "spike", 50, ["low", "high"], lambda d: extrema.bucket_extrema(d, 100)),
    ("minmax_type", "type", 25, ["low", "high"], lambda d: extrema.bucket_extrema(d, 50)),
    ("four_spike", "spike", 25, ["first", "last", "low", "high"], lambda d: extrema.bucket_four(d, 100)),
    ("four_user", "user", 5, ["first", "last", "low", "high"], lambda d: extrema.bucket_four(d, 20)),
    ("uniform_first", "spike", 100, ["first"], lambda d: extrema.bucket_uniform(d, 100)),
):
    query(_name, f"WITH {sql.picks(_key, _count, _kinds)} SELECT * FROM p")(lambda spark, sf, k=_key, r=_run: r(S(spark, sf, k)))

query(
    "uniform_stride",
    f"WITH {sql.even('spike', 100)}, mid AS (SELECT series_id, bucket, min(t) AS lo, max(t) AS hi FROM e GROUP BY ALL) "
    "SELECT series_id, bucket, t, v FROM (SELECT e.*, row_number() OVER (PARTITION BY e.series_id, e.bucket ORDER BY abs(2 * t - lo - hi), t) AS rn FROM e JOIN mid USING (series_id, bucket)) WHERE rn = 1",
)(lambda spark, sf: extrema.bucket_uniform(S(spark, sf, "spike"), 100, "stride"))
query(
    "uniform_random",
    f"WITH {sql.even('spike', 100)} SELECT series_id, bucket, t, v FROM (SELECT *, row_number() OVER (PARTITION BY series_id, bucket ORDER BY ((t % 2147483647) * 1103515 + 12345) % 2147483647, t) AS rn FROM e) WHERE rn = 1",
)(lambda spark, sf: extrema.bucket_uniform(S(spark, sf, "spike"), 100, "random"))

_PRE = (
    f"SELECT DISTINCT series_id, t, v FROM (WITH {sql.picks('spike', 200, ['low', 'high'])} SELECT series_id, t, v FROM p "
    "UNION ALL SELECT series_id, t, v FROM pts JOIN st USING (series_id) WHERE t = t0 OR t = tn)"
)
query("preselect_spike", sql.sample(_PRE, 100, 1))(
    lambda spark, sf: area.extrema_preselect_triangle(S(spark, sf, "spike"), 100, scale=CENTS)
)
query("elimination_daily")(lambda spark, sf: area.area_elimination(S(spark, sf, "daily"), 100))
query("elimination_chunked")(lambda spark, sf: area.area_elimination(S(spark, sf, "spike"), 100, chunked=2000))
query("slope_window_eps")(lambda spark, sf: segment.feasible_slope_window(S(spark, sf, "daily"), eps=5000.0))
query("slope_window_m")(lambda spark, sf: segment.feasible_slope_window(S(spark, sf, "type"), m=100))
query("grouped_segments_eps")(lambda spark, sf: segment.grouped_slope_segments(S(spark, sf, "daily"), eps=5000.0))
query("grouped_segments_m")(lambda spark, sf: segment.grouped_slope_segments(S(spark, sf, "type"), m=100))
query("fourier_topk")(lambda spark, sf: transform.fourier_topk(S(spark, sf, "daily"), 50).withColumn("v", F.round("v", 4)))
query("principal_topk")(lambda spark, sf: transform.principal_topk(S(spark, sf, "class"), 8).withColumn("v", F.round("v", 6)))
query("fourier_full_identity", f"WITH {sql.points('daily')} SELECT series_id, t, round(v, 2) AS v FROM pts")(
    lambda spark, sf: transform.fourier_topk(S(spark, sf, "daily"), 100_000).withColumn("v", F.round("v", 2))
)
query("principal_full_identity", f"WITH {sql.points('part')} SELECT series_id, t, round(v, 2) AS v FROM pts")(
    lambda spark, sf: transform.principal_topk(S(spark, sf, "part"), 16, 16).withColumn("v", F.round("v", 2))
)
query("catalog_methods", "SELECT * FROM (VALUES " + ", ".join(str(r) for r in catalog.METHODS) + ") x(name, family, cost, knob)")(
    lambda spark, sf: catalog.methods(spark)
)

# ---------------------------------------------------------------- pyramid

_LEAF = f"WITH RECURSIVE {sql.points('type')}, lv AS (SELECT cast(ceil(log2(max(n))) AS INTEGER) AS levels FROM st), leaf AS (SELECT series_id, row_number() OVER (PARTITION BY series_id ORDER BY t) - 1 + (1::BIGINT << levels) AS id, v, t FROM pts, lv), "
_NODES = _LEAF + "nd AS MATERIALIZED (SELECT series_id, k.level::INTEGER AS level, id >> (levels - k.level) AS id, min(v) AS minv, max(v) AS maxv, min(t) AS t_first, max(t) AS t_last FROM leaf, lv, range(levels + 1) k(level) GROUP BY ALL) "
query("pyramid_nodes", _NODES + "SELECT series_id, level, id, minv, maxv, t_first, t_last FROM nd")(lambda spark, sf: pyramid.nodes(S(spark, sf, "type")))
query(
    "pyramid_coefs",
    _NODES + "SELECT l.series_id, l.id // 2 AS id, round(l.minv - r.minv, 6) AS minc, round(l.maxv - r.maxv, 6) AS maxc FROM nd l LEFT JOIN nd r ON r.series_id = l.series_id AND r.id = l.id + 1 WHERE l.id > 1 AND l.id % 2 = 0 "
    "UNION ALL SELECT series_id, 0, minv, maxv FROM nd WHERE id = 1",
)(lambda spark, sf: pyramid.build(S(spark, sf, "type")).withColumns({"minc": F.round("minc", 6), "maxc": F.round("maxc", 6)}))
query(
    "pyramid_query_w",
    f"WITH {sql.points('type')} SELECT series_id, cast(least((t - t0) * 64 // (tn - t0), 63) AS INTEGER) AS bucket, min(v) AS minv, max(v) AS maxv, min(t) AS t_first, max(t) AS t_last FROM pts JOIN st USING (series_id) GROUP BY ALL",
)(lambda spark, sf: pyramid.query(S(spark, sf, "type"), 64).drop("nodes"))
query("pyramid_roundtrip", _NODES + "SELECT series_id, id, round(minv, 4) AS minv, round(maxv, 4) AS maxv FROM nd WHERE level = 5")(
    lambda spark, sf: pyramid.decode(pyramid.build(S(spark, sf, "type")), 5).withColumns({"minv": F.round("minv", 4), "maxv": F.round("maxv", 4)})
)
query("pyramid_progressive", _NODES + "SELECT series_id, level, id, minv, maxv FROM nd WHERE level <= 6")(lambda spark, sf: pyramid.progressive(S(spark, sf, "type"), 64))

# ---------------------------------------------------------------- caches

_T0, _DAY = 1704067200000000, 86_400_000_000


def _cache_ops(w: int = 50) -> list[tuple[str, int, int]]:
    """Twelve steps of zooming and panning over the thirty days."""
    ops, lo, hi = [("view", _T0, _T0 + 32 * _DAY)], _T0, _T0 + 32 * _DAY
    for i in range(11):
        if i % 3 == 0:
            q = (hi - lo) // 4
            lo, hi, op = lo + q, hi - q, "zoom"
        else:
            q = (hi - lo) // 4
            lo, hi, op = lo + q, hi + q, "pan"
        ops.append((op, lo, hi))
    return ops


@query("cache_view", f"SELECT cast(floor((epoch_us(ts) - {_T0}) / {1 << 35}.0) AS INTEGER) AS bucket, min(value) AS minv, max(value) AS maxv FROM events WHERE epoch_us(ts) >= {_T0} AND epoch_us(ts) < {_T0 + 64 * (1 << 35)} GROUP BY ALL")
def cache_view(spark, sf):
    """Columns of exactly one cached width each, so groups never straddle columns."""
    df = S(spark, sf, "spike").withColumn("t", F.col("t") - _T0)
    return cache.ExtremaCache(spark, df).view(0, 64 * (1 << 35), 64)


def _cache_run(spark, sf, kind) -> DataFrame:
    df = S(spark, sf, "spike")
    held = cache.ExtremaCache(spark, df) if kind == "extrema" else cache.TriangleCache(spark, df, scale=CENTS)
    for op, lo, hi in _cache_ops():
        held.view(lo, hi, 50, op)
    rows = [(x.step, x.op, x.fetched, x.gaps, x.af, round(x.error, 6)) for x in held.log]
    return spark.createDataFrame(rows, "step int, op string, fetched long, gaps int, af int, error double")


query("cache_extrema_ops")(lambda spark, sf: _cache_run(spark, sf, "extrema"))
query("cache_triangle_ops")(lambda spark, sf: _cache_run(spark, sf, "triangle"))

# ---------------------------------------------------------------- measures

_AREA_ITER = sql.passes("type", 50, 4) + " " + sql.area_of("q4")
query("effective_area_iter", _AREA_ITER)(
    lambda spark, sf: quality.effective_area(refine.iterative_triangle(S(spark, sf, "type"), 50, scale=CENTS)).withColumn("area", F.round("area", 3))
)
query("area_ratio_to_optimum")(
    lambda spark, sf: exact.ratio(S(spark, sf, "spike"), refine.iterative_triangle(S(spark, sf, "spike"), 100, scale=CENTS), 100, scale=CENTS).select("series_id", F.round("ratio", 6).alias("ratio"))
)

_W, _H = 50, 40
query("pixels_four_w", f"WITH {sql.picks('spike', _W, ['first', 'last', 'low', 'high'])}, {sql.pixels('px', 'p', _W, _H)} SELECT series_id, x, y FROM px")(
    lambda spark, sf: raster.ground_truth(S(spark, sf, "spike"), _W, _H)
)
query("pixels_raw_equals_four", f"WITH {sql.points('spike')}, {sql.pixels('px', 'pts', _W, _H)} SELECT series_id, x, y FROM px")(
    lambda spark, sf: raster.ground_truth(S(spark, sf, "spike"), _W, _H)
)


def _tree_points(df: DataFrame, m: int) -> DataFrame:
    """Both extremes of m / 2 columns from the tree, at the columns' first and last times."""
    found = pyramid.query(df, max(1, m // 2))
    both = found.select("series_id", F.explode(F.array(F.struct(F.col("t_first").alias("t"), F.col("minv").alias("v")), F.struct(F.col("t_last").alias("t"), F.col("maxv").alias("v")))).alias("p"))
    return both.select("series_id", "p.t", "p.v")


def samplers(m: int) -> dict[str, Callable[[DataFrame, float | None], DataFrame]]:
    """Every sampler at about m points, as (series_id, t, v)."""
    cut = lambda d: d.select("series_id", "t", "v")
    return {
        "iterative": lambda d, s: cut(refine.iterative_triangle(d, m, scale=s)),
        "one_pass": lambda d, s: cut(refine.one_pass_triangle(d, m, scale=s)),
        "preselect": lambda d, s: cut(area.extrema_preselect_triangle(d, m, scale=s)),
        "elimination": lambda d, s: area.area_elimination(d, m),
        "extrema": lambda d, s: cut(extrema.bucket_extrema(d, m)),
        "four": lambda d, s: cut(extrema.bucket_four(d, m)),
        "uniform": lambda d, s: cut(extrema.bucket_uniform(d, m)),
        "slope_window": lambda d, s: segment.feasible_slope_window(d, m=m),
        "grouped_segments": lambda d, s: segment.segment_points(segment.grouped_slope_segments(d, m=m)),
        "fourier": lambda d, s: transform.fourier_topk(d, m),
        "pyramid": lambda d, s: _tree_points(d, m),
        # m numbers of basis: with 64 or more components of 64 the rebuilt series is the series itself
        "principal": lambda d, s: transform.principal_topk(d, max(1, m // 64), 64),
    }


def sampled(df: DataFrame, ms: tuple[int, ...], scale: float | None) -> dict[int, dict[str, DataFrame]]:
    """Samples of all samplers at every m, written once; of one elimination the smaller samples go on from the larger."""
    out, last = {}, df
    for m in sorted(ms, reverse=True):
        runs = samplers(m)
        last = stored(runs.pop("elimination")(last, scale))
        out[m] = {name: last if name == "elimination" else stored(runs[name](df, scale)) for name in samplers(m)}
    return out


def scores(cases: list[tuple[str, DataFrame, int, float | None]], w: int, h: int, names: list[str] | None = None, held: dict[int, dict[str, DataFrame]] | None = None) -> DataFrame:
    """(dataset, series_id, m, method, score): picture similarity of samplers to raw charts.

    ``cases`` are (dataset, series, m, scale).  The pixels of all pictures are
    written once and compared in one pass.  ``held``: the samples by m where they
    are ``sampled`` already; the series is stored then, too.
    """
    drawn, truths = None, None
    for data, df, m, scale in cases:
        df = stored(df) if held is None else df
        frame, truth = raster.extent(df), raster.ground_truth(df, w, h)
        label = lambda x, n, d=data, k=m: x.select(F.concat_ws("\x1f", F.lit(d), "series_id", F.lit(str(k)), F.lit(n)).alias("series_id"), "x", "y")
        for name, run in samplers(m).items():
            if names and name not in names:
                continue
            one, same = label(raster.polyline(run(df, scale) if held is None else held[m][name], frame, w, h), name), label(truth, name)
            drawn = one if drawn is None else drawn.unionByName(one)
            truths = same if truths is None else truths.unionByName(same)
    found = similarity.structural_similarity(stored(truths), stored(drawn), w, h)
    part = F.split("series_id", "\x1f")
    return found.select(
        part[0].alias("dataset"), part[1].alias("series_id"), part[2].cast("int").alias("m"), part[3].alias("method"), F.round("similarity", 6).alias("score")
    )


@query(
    "pixel_diff_methods",
    f"WITH {sql.points('daily')}, {sql.pixels('raw', 'pts', 18, 12)}, f AS (SELECT 1) "
    f", four AS (WITH {sql.picks('daily', 18, ['first', 'last', 'low', 'high'])} SELECT series_id, t, v FROM p), {sql.pixels('pf', 'four', 18, 12)} "
    f", uni AS (WITH {sql.picks('daily', 8, ['first'])} SELECT series_id, t, v FROM p), {sql.pixels('pu', 'uni', 18, 12)} "
    + " UNION ALL ".join(
        f"SELECT '{n}' AS method, coalesce(r.series_id, s.series_id) AS series_id, count(*) FILTER (WHERE r.x IS NOT NULL AND s.x IS NOT NULL) AS common, count(*) FILTER (WHERE r.x IS NULL) AS extra, count(*) FILTER (WHERE s.x IS NULL) AS missing "
        f"FROM raw r FULL JOIN {p} s ON r.series_id = s.series_id AND r.x = s.x AND r.y = s.y GROUP BY ALL" for n, p in (("four", "pf"), ("uniform", "pu"))
    ),
)
def pixel_diff_methods(spark, sf):
    df = S(spark, sf, "daily")
    truth, frame = raster.raw_pixels(df, 18, 12), raster.extent(df)
    runs = {"four": extrema.bucket_four(df, 72), "uniform": extrema.bucket_uniform(df, 8)}
    each = [quality.pixel_diff(truth, raster.polyline(x, frame, 18, 12)).withColumn("method", F.lit(n)) for n, x in runs.items()]
    return each[0].unionByName(each[1])


_SIM = f"WITH {sql.picks('type', 15, ['first', 'last', 'low', 'high'])}, {sql.pixels('sp', 'p', 40, 30)}, tr AS (WITH {sql.picks('type', 40, ['first', 'last', 'low', 'high'])} SELECT series_id, t, v FROM p), {sql.pixels('tp', 'tr', 40, 30)} "
query("similarity_small_canvas", _SIM + sql.similarity("tp", "sp", 40, 30))(
    lambda spark, sf: similarity.structural_similarity(
        raster.ground_truth(S(spark, sf, "type"), 40, 30), raster.polyline(extrema.bucket_four(S(spark, sf, "type"), 60), raster.extent(S(spark, sf, "type")), 40, 30), 40, 30
    ).withColumn("similarity", F.round("similarity", 6))
)


@query("similarity_vs_w")
def similarity_vs_w(spark, sf):
    """Fixed m, canvas width swept below and above m / 4, where the four-point method is perfect."""
    out, df = None, stored(S(spark, sf, "spike"))
    held = sampled(df, (200,), CENTS)
    for w in (25, 50, 75, 100, 150):
        one = scores([("spike", df, 200, CENTS)], w, 60, held=held).withColumn("w", F.lit(w))
        out = one if out is None else out.unionByName(one)
    return out


@query("similarity_vs_m")
def similarity_vs_m(spark, sf):
    """Fixed canvas, m swept up to four points a column."""
    df, ms = stored(S(spark, sf, "spike")), (50, 100, 200, 400, 1000)
    return scores([("spike", df, m, CENTS) for m in ms], 250, 60, held=sampled(df, ms, CENTS))


@query("pictures_all_methods")
def pictures_all_methods(spark, sf):
    """All eleven samplers on four series, canvas 250 x 150."""
    cases = (("walk", 100, 1.0), ("orders", 100, CENTS), ("spike", 200, CENTS), ("daily", 100, CENTS))
    return scores([(key, S(spark, sf, key), m, scale) for key, m, scale in cases], 250, 150)


# rank statistics with an SQL twin use a score table that both sides can derive: mean value by event type and user group
_SCORE_SQL = "SELECT cast(user_id % 10 AS VARCHAR) AS dataset, event_type AS method, cast(sum(cast(round(value * 100) AS BIGINT)) // 1000 AS DOUBLE) AS score FROM events GROUP BY ALL"


def _derived_scores(spark, sf) -> DataFrame:
    return read(spark, sf, "events").groupBy((F.col("user_id") % 10).cast("string").alias("dataset"), F.col("event_type").alias("method")).agg(
        F.call_function("div", F.sum(F.round(F.col("value") * 100).cast("long")), F.lit(1000).cast("long")).cast("double").alias("score")
    )


_RANKED = f"WITH s AS ({_SCORE_SQL}), r AS (SELECT *, rank() OVER (PARTITION BY dataset ORDER BY score DESC) + (count(*) OVER (PARTITION BY dataset, score) - 1) / 2.0::DOUBLE AS rank FROM s) "
query("mean_ranks_derived", _RANKED + "SELECT method, round(avg(rank), 6) AS mean_rank, count(*) AS datasets FROM r GROUP BY method")(
    lambda spark, sf: ranks.friedman(_derived_scores(spark, sf)).select("method", F.round("mean_rank", 6).alias("mean_rank"), "datasets")
)
query(
    "signed_rank_stat",
    f"WITH s AS ({_SCORE_SQL}), d AS (SELECT a.method AS a, b.method AS b, a.score - b.score AS d FROM s a JOIN s b USING (dataset) WHERE a.method < b.method AND a.score <> b.score), "
    "r AS (SELECT *, rank() OVER (PARTITION BY a, b ORDER BY abs(d)) + (count(*) OVER (PARTITION BY a, b, abs(d)) - 1) / 2.0::DOUBLE AS r FROM d) "
    "SELECT a, b, count(*) AS n, coalesce(sum(r) FILTER (WHERE d > 0), 0.0)::DOUBLE AS w_plus, coalesce(sum(r) FILTER (WHERE d < 0), 0.0)::DOUBLE AS w_minus FROM r GROUP BY a, b",
)(lambda spark, sf: ranks.signed_rank(_derived_scores(spark, sf)).select("a", "b", "n", "w_plus", "w_minus"))
query("top_four_proxy", f"WITH s AS ({_SCORE_SQL}) SELECT method, round(avg((rk <= 4)::INTEGER), 6) AS share FROM (SELECT method, rank() OVER (PARTITION BY dataset ORDER BY score DESC) AS rk FROM s) GROUP BY method")(
    lambda spark, sf: ranks.top_four(_derived_scores(spark, sf))
)
for _op in ("rollup", "cube"):
    query(f"score_{_op}", f"WITH s AS ({_SCORE_SQL}) SELECT method, dataset, sum(score) AS total, count(*) AS n FROM s GROUP BY {_op.upper()} (method, dataset)")(
        lambda spark, sf, o=_op: getattr(_derived_scores(spark, sf), o)("method", "dataset").agg(F.sum("score").alias("total"), F.count("*").alias("n"))
    )
query("transfer_rows", f"WITH {sql.points('type')} SELECT series_id, count(*) AS rows, count(*) * 16 AS bytes FROM pts GROUP BY series_id")(
    lambda spark, sf: quality.transfer(S(spark, sf, "type"))
)
query("raw_transfer", f"WITH {sql.points('spike')} SELECT series_id, t, v FROM pts")(lambda spark, sf: S(spark, sf, "spike"))


_SHARES, _SPIKE = (10, 25, 50, 75, 100), series.CATALOG_SQL["spike"]


def _share(p: int) -> tuple[int, int]:
    return 0, _T0 + 30 * _DAY * p // 100


@query("selectivity_sweep", " UNION ALL ".join(f"SELECT {p} AS share, * FROM ({sql.sample(f'SELECT * FROM ({_SPIKE}) WHERE t < {_share(p)[1]}', 50, 4)})" for p in _SHARES))
def selectivity_sweep(spark, sf):
    """The sample over growing shares of the time range."""
    out = None
    for p in _SHARES:
        one = refine.iterative_triangle(S(spark, sf, "spike"), 50, scale=CENTS, t_range=_share(p)).withColumn("share", F.lit(p))
        out = one if out is None else out.unionByName(one)
    return out


@query("energy_proxy", f"SELECT 'four' AS method, 250 AS m, count(*) AS points, count(*) * 16 AS bytes, 1000000 // (count(*) * 16) AS requests FROM (WITH {sql.picks('spike', 62, ['first', 'last', 'low', 'high'])} SELECT * FROM p) UNION ALL SELECT 'triangle', 50, count(*), count(*) * 16, 1000000 // (count(*) * 16) FROM ({sql.sample('spike', 50, 4)})")
def energy_proxy(spark, sf):
    """Points and bytes a request sends for charts of like fidelity, and the requests a fixed volume serves."""
    df = S(spark, sf, "spike")
    size = lambda n, m, x: x.agg(F.lit(n).alias("method"), F.lit(m).alias("m"), F.count("*").alias("points"), (F.count("*") * 16).alias("bytes"), F.call_function("div", F.lit(1_000_000).cast("long"), F.count("*") * 16).alias("requests"))
    return size("four", 250, extrema.bucket_four(df, 250)).unionByName(size("triangle", 50, refine.iterative_triangle(df, 50, scale=CENTS)))


query(
    "asof_vertical_error",
    f"WITH {sql.picks('type', 25, ['first'])}, j AS (SELECT q.series_id, q.t, q.v, a.t AS ta, a.v AS va FROM pts q ASOF JOIN p a ON q.series_id = a.series_id AND q.t >= a.t), "
    "k AS (SELECT j.*, c.t AS tb, c.v AS vb FROM j ASOF JOIN p c ON j.series_id = c.series_id AND j.t <= c.t) "
    "SELECT series_id, round(max(e), 6) AS max_error, round(avg(e), 6) AS mean_error FROM (SELECT series_id, abs(v - (va + CASE WHEN tb > ta THEN (vb - va) * (t - ta) / (tb - ta) ELSE 0 END)) AS e FROM k) GROUP BY series_id",
)(lambda spark, sf: quality.vertical_error(S(spark, sf, "type"), extrema.bucket_uniform(S(spark, sf, "type"), 25)).select("series_id", F.round("max_error", 6).alias("max_error"), F.round("mean_error", 6).alias("mean_error")))

# ---------------------------------------------------------------- ablation

for _level in ablation.LEVELS:
    query(f"ablation_counts_{_level}")(lambda spark, sf, x=_level: ablation.run(S(spark, sf, "type"), 40, x, scale=CENTS))


@query("ablation_sweep")
def ablation_sweep(spark, sf):
    """Counters of every level over m, on one series; pages are cut once, and brought down to parts once for every m."""
    out, df = None, S(spark, sf, "spike")
    pages = stored(hull_index.cut_pages(df, 128))
    for m in (20, 50, 100):
        ready = stored(ablation.parts(df, m, scale=CENTS, pages=pages))
        for level in ablation.LEVELS:
            one = ablation.run(df, m, level, scale=CENTS, ready=ready).withColumn("m", F.lit(m))
            out = one if out is None else out.unionByName(one)
    return out


# ---------------------------------------------------------------- other series of the given tables

query("series_profile", f"WITH {sql.points('type')} SELECT series_id, count(*) AS n, min(t) AS t_min, max(t) AS t_max, min(v) AS v_min, max(v) AS v_max, round(avg(v), 6) AS v_mean, round(stddev_samp(v), 6) AS v_std FROM pts GROUP BY series_id")(
    lambda spark, sf: series.profile(S(spark, sf, "type")).select("series_id", "n", "t_min", "t_max", "v_min", "v_max", F.round("v_mean", 6).alias("v_mean"), F.round("v_std", 6).alias("v_std"))
)


@query(
    "orders_nation_series",
    "SELECT r_name AS series_id, epoch_us(o_orderdate) AS t, sum(cast(round(o_totalprice * 100) AS BIGINT)) / 100.0::DOUBLE AS v FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL",
)
def orders_nation_series(spark, sf):
    o = read(spark, sf, "orders").join(read(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    o = o.join(read(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(read(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    sums = o.groupBy("r_name", "o_orderdate").agg((F.sum(F.round(F.col("o_totalprice") * 100).cast("long")) / 100.0).alias("x"))
    return series.from_table(sums, "o_orderdate", "x", "r_name")


query(
    "class_series_from_arrays",
    "SELECT cast(label AS VARCHAR) AS series_id, (k - 1) * d + i - 1 AS t, x::DOUBLE AS v FROM (SELECT label, row_number() OVER (PARTITION BY label ORDER BY vec_id) AS k, len(embedding) AS d, unnest(embedding) AS x, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings)",
)(lambda spark, sf: S(spark, sf, "class"))
query("text_length_series", "SELECT lang AS series_id, doc_id AS t, n_chars::DOUBLE AS v FROM documents WHERE n_chars IS NOT NULL")(
    lambda spark, sf: series.from_table(read(spark, sf, "documents"), "doc_id", "n_chars", "lang")
)
query("props_json_series", "SELECT event_type AS series_id, epoch_us(ts) AS t, (props->>'$.k')::DOUBLE AS v FROM events WHERE props->>'$.k' IS NOT NULL")(
    lambda spark, sf: series.from_table(read(spark, sf, "events"), "ts", F.from_json("props", "k int")["k"], "event_type")
)
query("html_length_series", "SELECT 'all' AS series_id, page_id AS t, length(html)::DOUBLE AS v FROM pages WHERE html IS NOT NULL")(
    lambda spark, sf: series.from_table(read(spark, sf, "pages"), "page_id", F.length("html"))
)
query("conversation_series", "SELECT cast(conv_id AS VARCHAR) AS series_id, turn::BIGINT AS t, length(text)::DOUBLE AS v FROM conversations WHERE text IS NOT NULL")(
    lambda spark, sf: series.from_table(read(spark, sf, "conversations"), "turn", F.length("text"), "conv_id")
)
query("benchmark_series", "SELECT 'all' AS series_id, item_id AS t, length(text)::DOUBLE AS v FROM benchmark")(
    lambda spark, sf: series.from_table(read(spark, sf, "benchmark"), "item_id", F.length("text"))
)
query("part_price_series", f"WITH {sql.points('part')} SELECT series_id, t, v FROM pts")(lambda spark, sf: S(spark, sf, "part"))
query("label_rate_series", "SELECT 'all' AS series_id, doc_id // 50 AS t, avg(quality)::DOUBLE AS v FROM labels GROUP BY doc_id // 50")(
    lambda spark, sf: series.from_table(read(spark, sf, "labels").groupBy(F.expr("doc_id div 50").alias("b")).agg(F.avg("quality").alias("q")), "b", "q")
)
query("walk_series", f"WITH {sql.points('walk')} SELECT series_id, t, v FROM pts")(lambda spark, sf: S(spark, sf, "walk"))
query("long_series", f"WITH {sql.points('long')} SELECT series_id, t, v FROM pts")(lambda spark, sf: S(spark, sf, "long"))
query("triangle_wave_picks")(lambda spark, sf: refine.trace(series.triangle_wave(spark, 61, 12), 12, 4))

# ---------------------------------------------------------------- windows and streams


def _typed(spark, sf) -> DataFrame:
    """Events as (series_id, ts, t, v); the zone-less time is taken as UTC."""
    e = read(spark, sf, "events")
    t = series.time_column(e, F.col("ts"))
    return e.select(F.col("event_type").alias("series_id"), F.timestamp_micros(t).alias("ts"), t.alias("t"), F.col("value").alias("v"))


_FOUR = "SELECT event_type AS series_id, {w} AS start_us, arg_min(value, ts) AS first_v, arg_max(value, ts) AS last_v, min(value) AS min_v, max(value) AS max_v, count(*) AS n FROM events{more} GROUP BY ALL"


def _plain(df: DataFrame) -> DataFrame:
    return df.withColumn("start_us", F.unix_micros("start")).drop("start")


query("window_tumbling_four", _FOUR.format(w="epoch_us(ts) // 3600000000 * 3600000000", more=""))(
    lambda spark, sf: _plain(stream_pages.windowed_four(_typed(spark, sf)))
)
query(
    "window_sliding_extrema",
    "SELECT event_type AS series_id, (epoch_us(ts) // 900000000 - k) * 900000000 AS start_us, min(value) AS min_v, max(value) AS max_v, count(*) AS n FROM events, range(4) r(k) GROUP BY ALL",
)(lambda spark, sf: _plain(stream_pages.windowed_four(_typed(spark, sf), "1 hour", "15 minutes")).select("series_id", "start_us", "min_v", "max_v", "n"))
query(
    "session_counts",
    "SELECT series_id, min(t) AS start_us, count(*) AS n, max(v) AS max_v FROM (SELECT *, sum(fresh) OVER (PARTITION BY series_id ORDER BY t) AS s FROM (SELECT event_type AS series_id, epoch_us(ts) AS t, value AS v, "
    "coalesce(epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY event_type ORDER BY ts) >= 1800000000, true)::INTEGER AS fresh FROM events)) GROUP BY series_id, s",
)(lambda spark, sf: _plain(stream_pages.sessions(_typed(spark, sf))))


@query("stream_equals_batch", _FOUR.format(w="epoch_us(ts) // 3600000000 * 3600000000", more=""))
def stream_equals_batch(spark, sf):
    """The tumbling windows again, drained from a file stream into memory."""
    import uuid

    schema = spark.read.parquet(f"{sf}/events.parquet").schema
    source = spark.readStream.schema(schema).parquet(f"{sf}/events.parquet*")
    t = series.time_column(source, F.col("ts"))
    typed = source.select(F.col("event_type").alias("series_id"), F.timestamp_micros(t).alias("ts"), F.col("value").alias("v"))
    name = "four_" + uuid.uuid4().hex
    done = stream_pages.windowed_four(typed).writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    done.awaitTermination()
    return _plain(spark.table(name))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from . import experiments  # noqa: F401  adds its own

    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    from . import experiments  # noqa: F401

    return dict(ORACLES)
