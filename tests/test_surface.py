"""Caches, ranks, SQL functions, data source, streams, and the entry module."""

import time
import uuid

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from linechart_spark import workloads
from linechart_spark.functions import sql
from linechart_spark.operators import cache, extrema, ranks, refine, series
from linechart_spark.sources import line_series
from linechart_spark.streaming import pages


@pytest.fixture(scope="module")
def database(sf):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def rows_of(frame):
    frame = frame[sorted(frame.columns)]
    return sorted(str([None if x is None or x != x else float(x) if isinstance(x, (float, int, np.number)) and not isinstance(x, (bool, np.bool_)) else str(x) for x in r]) for r in frame.itertuples(index=False))


QUICK = [
    "bucket_compact_sparse", "iter_k4_type_m50", "iter_random_init", "iter_index_equals_direct", "iter_index_range", "iter_index_interval", "iter_sql_interval",
    "iter_sql_function", "page_hull_quick", "page_hull_sides", "page_hull_count", "page_bitmap_bits", "minmax_type", "four_user", "preselect_spike", "pyramid_coefs",
    "pyramid_query_w", "cache_view_after_ops", "cache_pan_gap_rows", "pixels_raw_equals_four", "similarity_small_canvas", "asof_vertical_error", "session_counts",
    "long_series", "stream_equals_batch", "elimination_small", "slope_window_monthly", "grouped_segments_weekly", "fourier_monthly", "principal_pairs",
    "exact_optimum", "area_ratio_monthly", "ablation_counts_a", "early_stop_pass", "sampler_pair_tests", "sampler_area_ranks", "dups_last_of_hour", "selectivity_sweep", "worked_series_m8",
]


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, sf, database, name):
    got = workloads.queries()[name](spark, sf).toPandas()
    want = database.execute(workloads.oracle_sql()[name]).df()
    assert rows_of(got) == rows_of(want)


def test_entry(spark):
    assert entry.entry(spark).count() == 100
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_gaps():
    assert cache.uncovered(0, 10, [(2, 4), (6, 20)]) == [(0, 2), (4, 6)]
    assert cache.uncovered(0, 10, []) == [(0, 10)] and cache.uncovered(3, 5, [(0, 9)]) == []


def test_cache_answers_equal_fresh_ones(spark, sf):
    df = series.catalog(spark, sf, "spike").withColumn("t", F.col("t") - 1704067200000000)
    held = cache.ExtremaCache(spark, df)
    wide = 64 * (1 << 35)
    held.view(0, wide, 64)
    got = held.pan(wide // 4, wide + wide // 4, 64)
    fresh = df.where((F.col("t") >= wide // 4) & (F.col("t") < wide + wide // 4)).groupBy(F.floor((F.col("t") - wide // 4) / (1 << 35)).cast("int").alias("bucket")).agg(F.min("v").alias("minv"), F.max("v").alias("maxv"))
    assert rows_of(got.toPandas()) == rows_of(fresh.toPandas())
    held.view(0, wide, 64)
    assert held.log[1].gaps <= 1 and held.log[2].fetched == 0
    tri = cache.TriangleCache(spark, df)
    tri.view(0, wide, 20)
    tri.zoom(0, wide, 20)
    assert tri.log[0].fetched > 0 and tri.log[1].fetched == 0


def test_extrema_cache_raises_its_factor(spark, sf):
    df = series.catalog(spark, sf, "spike").withColumn("t", F.col("t") - 1704067200000000)
    held = cache.ExtremaCache(spark, df, error=0.05, af=1)
    held.view(1000, 30 * 86_400_000_000, 37)
    assert held.log[0].af > 1 and held.log[0].error <= 0.05


def test_signed_rank_by_hand(spark):
    data = [("d%d" % i, "a", float(x)) for i, x in enumerate([5, 7, 3, 9, 4])] + [("d%d" % i, "b", float(x)) for i, x in enumerate([4, 5, 3, 12, 3])]
    r = ranks.signed_rank(spark.createDataFrame(data, "dataset string, method string, score double")).first()
    assert (r.n, r.w_plus, r.w_minus) == (4, 6.0, 4.0)
    tested = ranks.holm(ranks.signed_rank(spark.createDataFrame(data, "dataset string, method string, score double")))
    assert not tested[0][3]
    assert ranks.cliques({"x": 1.0, "y": 2.0, "z": 3.0}, [("x", "z", 0.001, True), ("x", "y", 0.5, False), ("y", "z", 0.5, False)]) == [["x", "y"], ["y", "z"]]


def test_sql_functions(spark, sf):
    sql.register(spark)
    assert spark.sql("SELECT tri_area(0, 0, 1, 2, 2, 0) AS a, bucket_of(10, 0, 100, 12) AS b").first() == (2.0, 2)
    series.catalog(spark, sf, "type").createOrReplaceTempView("surface_series")
    four = spark.sql("SELECT * FROM four_sample(40, TABLE(surface_series) PARTITION BY series_id)").toPandas()
    assert rows_of(four) == rows_of(extrema.bucket_four(series.catalog(spark, sf, "type"), 40).toPandas())
    two = spark.sql("SELECT * FROM extrema_sample(40, TABLE(surface_series) PARTITION BY series_id)").toPandas()
    assert rows_of(two) == rows_of(extrema.bucket_extrema(series.catalog(spark, sf, "type"), 40).toPandas())
    assert {(r.x, r.y) for r in spark.sql("SELECT * FROM pixel_line(0, 0, 2, 2)").collect()} >= {(0, 0), (1, 1), (2, 2)}


def test_data_source(spark):
    line_series.register(spark)
    got = spark.read.format("line_series").option("n", 33).option("shift", 2).load()
    assert rows_of(got.toPandas()) == rows_of(series.triangle_wave(spark, 33, 8).toPandas())


def test_page_stream_covers_every_point(spark, sf, tmp_path):
    df = series.catalog(spark, sf, "type").withColumn("ts", F.timestamp_micros("t"))
    src, sink = str(tmp_path / "in"), str(tmp_path / "out")
    df.repartition(3).write.parquet(src)
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(src)
    q = pages.page_stream(stream, c=16, idle_ms=1, late="400 days").writeStream.foreachBatch(pages.appended(sink)).outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(processingTime="1 second").start()
    total, deadline = 0, time.time() + 90
    while time.time() < deadline and total < df.count():
        time.sleep(3)
        try:
            total = spark.read.parquet(sink).agg(F.sum("n")).first()[0] or 0
        except Exception:
            pass
    q.stop()
    got = spark.read.parquet(sink)
    assert got.agg(F.sum("n")).first()[0] == df.count() and got.where("n > 16").count() == 0
    assert got.agg(F.max("v_max")).first()[0] == df.agg(F.max("v")).first()[0]


def test_files_of_other_formats(spark, tmp_path):
    from linechart_spark.sources import files

    rows = [("a", 1, 2.5), ("a", 2, 3.5), ("b", 1, -1.0)]
    df = spark.createDataFrame(rows, "s string, t long, v double")
    df.write.option("header", "true").csv(str(tmp_path / "c"))
    df.write.json(str(tmp_path / "j"))
    (tmp_path / "t").mkdir()
    (tmp_path / "t" / "x.txt").write_text("a@1=2.5\nnoise\na@2=3.5\nb@1=-1\n")
    schema = "s string, t long, v double"
    for got in (
        files.from_csv(spark, str(tmp_path / "c"), schema, "t", "v", "s"), files.from_json(spark, str(tmp_path / "j"), schema, "t", "v", "s"),
        files.from_text(spark, str(tmp_path / "t"), r"^(\w+)@(\d+)=(-?[0-9.]+)$"),
    ):
        assert sorted(tuple(r) for r in got.collect()) == rows


def test_late_points_are_counted_and_streams_meet_tables(spark, tmp_path):
    """Points behind the watermark are dropped and counted; the others carry what a table says of their series."""
    src, hour = str(tmp_path / "in"), 3_600_000_000
    make = lambda ts: spark.createDataFrame([("a", t, 1.0) for t in ts], "series_id string, t long, v double").withColumn("ts", F.timestamp_micros("t")).coalesce(1)
    make([100 * hour, 101 * hour]).write.parquet(src)
    names = spark.createDataFrame([("a", "first series")], "series_id string, label string")
    schema = make([0]).schema

    def drain():
        stream = pages.described(spark.readStream.schema(schema).parquet(src), names).withWatermark("ts", "1 hour")
        counts = stream.groupBy("label", F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
        q = counts.writeStream.foreachBatch(pages.appended(str(tmp_path / "out"))).outputMode("update").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        q.awaitTermination()
        return q

    drain()
    make([3 * hour, 4 * hour, 101 * hour + 5]).write.mode("append").parquet(src)
    assert pages.late_rows(drain()) == 2
    got = spark.read.parquet(str(tmp_path / "out"))
    assert got.where("label <> 'first series'").count() == 0 and got.where("w.start < timestamp_micros(360000000000)").count() == 0


def test_plans(spark, sf):
    """Filters reach the scan; baselines stay in the JVM; the sampler has one shuffle of points."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    scan = plan(series.from_table(events.where("event_id < 10"), "ts", "value"))
    assert "LessThan(event_id,10)" in scan.split("PushedFilters")[1] and "props" not in scan
    four = plan(extrema.bucket_four(series.catalog(spark, sf, "type"), 100))
    assert "Python" not in four and "Cartesian" not in four and "NestedLoop" not in four
    own = plan(refine.iterative_triangle(series.catalog(spark, sf, "type"), 50))
    assert own.count("FlatMapGroupsInPandas") == 1 and own.count("MapInArrow") == 1 and "NestedLoop" not in own


def test_other_modules_do_not_need_the_corpus_package():
    import pathlib

    root = pathlib.Path(workloads.__file__).parent
    for p in root.rglob("*.py"):
        if "llm" not in p.parts:
            assert "llm" not in p.read_text(), p
    assert uuid is not None and F is not None


def test_timing_offers_only_the_sweeps_it_has(spark, sf):
    from linechart_spark import timing

    offered = timing.__doc__.split("[")[1].split("]")[0].split("|")
    assert tuple(offered) == timing.MODES
    with pytest.raises(ValueError):
        timing.sweep(spark, sf, "nothing")
    rows = timing.sweep(spark, sf, "split")
    assert {r[2] for r in rows} >= {"indexed read", "indexed whole", "four read"}
    assert {r[2].split()[0] for r in timing.sweep(spark, sf, "levels", (1,))} == set("abcd")


def test_sampling_statement(spark, sf):
    S = series.catalog(spark, sf, "type")
    S.createOrReplaceTempView("statement_series")
    day = 86_400_000_000
    lo, hi = 1704067200000000, 1704067200000000 + 9 * day
    text = f"select {{}} from statement_series group by ([{lo}, {hi}), {day})"
    got = sql.statement(spark, text.format("one_pass(v)"), scale=100.0).collect()
    want = refine.one_pass_triangle(S, 0, scale=100.0, interval=(lo, hi, day)).collect()
    assert sorted(got) == sorted(want) and want
    ends = sql.statement(spark, text.format("extrema(v)"))
    plain = S.where((F.col("t") >= lo) & (F.col("t") < hi)).groupBy("series_id", F.floor((F.col("t") - lo) / day).alias("d")).agg(F.min("v").alias("a"), F.max("v").alias("b"))
    assert ends.groupBy("series_id", "bucket").agg(F.min("v").alias("a"), F.max("v").alias("b")).join(plain.withColumn("bucket", F.col("d").cast("int") + 1), ["series_id", "bucket", "a", "b"]).count() == plain.count()
    for bad in ("SELECT iterative(v) FROM statement_series", text.format("other(v)"), text.format("iterative(v)").replace(str(hi), str(lo))):
        with pytest.raises(ValueError):
            sql.statement(spark, bad)
