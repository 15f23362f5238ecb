"""Canonical series (series_id, t, v) from any table, and the catalog of the given ones.

``t`` is a 64-bit integer (microseconds for timestamps, days or an index
otherwise), ``v`` a double.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.storage import stored

SERIES = T.StructType(
    [T.StructField("series_id", T.StringType()), T.StructField("t", T.LongType()), T.StructField("v", T.DoubleType())]
)


def time_column(df: DataFrame, column: Column) -> Column:
    kind = df.select(column.alias("t")).schema["t"].dataType
    if isinstance(kind, T.TimestampNTZType):
        return _ntz_micros(column)
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(column)
    if isinstance(kind, T.DateType):
        return F.unix_date(column).cast("long")
    return column.cast("long")


def _ntz_micros(column: Column) -> Column:
    """Microseconds of a zone-less timestamp, whatever the session's zone."""
    days = F.datediff(column, F.lit("1970-01-01").cast("date")).cast("long")
    inside = F.extract(F.lit("HOUR"), column).cast("long") * 3_600_000_000 + F.extract(F.lit("MINUTE"), column).cast("long") * 60_000_000
    inside = inside + (F.extract(F.lit("SECOND"), column) * 1_000_000).cast("long")
    return days * 86_400_000_000 + inside


def from_table(
    df: DataFrame, t: Column | str, v: Column | str, series: Column | str | None = None,
    nulls: str = "drop_points", dups: str | None = None, order: Column | str | None = None,
) -> DataFrame:
    """Canonical series.  ``nulls``: drop_points, drop_series or fail (null or NaN in t or v).
    ``dups``: last, first or avg where several rows may share a time (one shuffle);
    last and first go by ``order``, which they need, and of equal orders by value."""
    t, v = (F.col(c) if isinstance(c, str) else c for c in (t, v))
    name = F.lit("all") if series is None else (F.col(series) if isinstance(series, str) else series).cast("string")
    if dups in ("last", "first") and order is None:
        raise ValueError("last and first need the column that orders rows of one time")
    place = F.lit(None) if order is None else (F.col(order) if isinstance(order, str) else order)
    out = df.select(name.alias("series_id"), time_column(df, t).alias("t"), v.cast("double").alias("v"), place.alias("place"))
    bad = F.col("t").isNull() | F.col("v").isNull() | F.isnan("v")
    if nulls == "drop_points":
        out = out.where(~bad)
    elif nulls == "drop_series":
        out = out.join(out.where(bad).select("series_id").distinct(), "series_id", "left_anti")
    elif nulls == "fail":
        out = out.withColumn("v", F.when(bad, F.raise_error(F.lit("null in series")).cast("double")).otherwise(F.col("v")))
    else:
        raise ValueError(f"nulls={nulls!r}")
    if dups:
        rank = F.struct("place", "v")
        pick = {"last": F.max_by("v", rank), "first": F.min_by("v", rank), "avg": F.avg("v")}[dups]
        out = out.groupBy("series_id", "t").agg(pick.alias("v"))
    return out.select("series_id", "t", "v")


def index_by(df: DataFrame, order: list[str], value: Column) -> DataFrame:
    """Series over the row number in ``order``, without a global window.

    Range partitions are sorted and written once, then shifted by the counts of
    the partitions before them (one number per partition).
    """
    placed = df.repartitionByRange(*order).sortWithinPartitions(*order)
    local = stored(placed.select(value.cast("double").alias("v"), F.monotonically_increasing_id().alias("mid")))
    local = local.select("v", F.shiftright("mid", 33).alias("part"), F.col("mid").bitwiseAND(F.lit((1 << 33) - 1)).alias("pos"))
    counts = local.groupBy("part").agg(F.max("pos").alias("top"))
    before = counts.select("part", (F.sum(F.col("top") + 1).over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, 0)) - F.col("top") - 1).alias("base"))
    return local.join(F.broadcast(before), "part").select(F.lit("all").alias("series_id"), (F.col("base") + F.col("pos")).alias("t"), "v")


def _positions(batches):
    """Position of each row among its series' rows of this partition (rows sorted)."""
    last, count = None, 0
    for batch in batches:
        pdf = batch.to_pandas()
        if not len(pdf):
            continue
        names = pdf["series_id"].to_numpy()
        change = np.flatnonzero(np.r_[names[0] != last, names[1:] != names[:-1]])
        start = np.zeros(len(pdf), np.int64)
        start[change] = change
        start = np.maximum.accumulate(start)
        pos = np.arange(len(pdf)) - start
        head = len(pdf) if not len(change) else (change[0] if change[0] else (change[1] if len(change) > 1 else len(pdf)))
        if names[0] == last:
            pos[:head] += count
        last, count = names[-1], int(pos[-1]) + 1
        yield pa.RecordBatch.from_pandas(pdf.assign(pos=pos), preserve_index=False)


def positions(df: DataFrame) -> DataFrame:
    """(series_id, t, v, i): place of every point in its series, from 0.

    One range sort, written once; places inside partitions are shifted by the
    counts of the series' earlier partitions, a small table.  No task holds a series.
    """
    placed = df.select("series_id", "t", "v").repartitionByRange("series_id", "t").sortWithinPartitions("series_id", "t", "v")
    placed = placed.select("series_id", "t", "v", F.spark_partition_id().alias("part"))
    local = stored(placed.mapInArrow(_positions, "series_id string, t bigint, v double, part int, pos bigint"))
    counts = local.groupBy("series_id", "part").agg(F.count("*").alias("k"))
    run = Window.partitionBy("series_id").orderBy("part").rowsBetween(Window.unboundedPreceding, 0)
    base = counts.select("series_id", "part", (F.sum("k").over(run) - F.col("k")).alias("base"))
    return local.join(base, ["series_id", "part"]).select("series_id", "t", "v", (F.col("base") + F.col("pos")).alias("i"))


def by_series(df: DataFrame, kernel, ddl: str) -> DataFrame:
    """Rows of ``kernel(name, t, v)``, which gives the columns of ``ddl`` after series_id, over whole series by time.

    For methods that need all points of a series in order: a task holds two numbers a
    point, and takes and gives its rows in batches.
    """
    names = [x.split()[0] for x in ddl.split(", ")]

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ts, vs = [], []
        for batch in batches:
            ts.append(batch.column("t").to_numpy().copy())
            vs.append(batch.column("v").to_numpy(zero_copy_only=False).copy())
        t, v = np.concatenate(ts), np.concatenate(vs)
        del ts, vs
        order = np.lexsort((v, t))
        t, v = t[order], v[order]
        del order
        columns = kernel(key[0].as_py(), t, v)
        for at in range(0, len(columns[0]), 100_000):
            part = [pa.array(c[at : at + 100_000]) for c in columns]
            yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()] * len(part[0]), pa.string()), *part], names=names)

    return df.select("series_id", "t", "v").groupBy("series_id").applyInArrow(run, ddl)


# ---------------------------------------------------------------- catalog on the given tables

#: DuckDB text of each catalog series; columns series_id, t, v.
CATALOG_SQL = {
    "spike": "SELECT 'all' AS series_id, epoch_us(ts) AS t, value AS v FROM events",
    "type": "SELECT event_type AS series_id, epoch_us(ts) AS t, value AS v FROM events",
    "user": "SELECT cast(user_id AS VARCHAR) AS series_id, epoch_us(ts) AS t, value AS v FROM events",
    "walk": "SELECT 'all' AS series_id, epoch_us(ts) AS t, cast(sum(cast(round(value * 100) AS BIGINT) - 5000) OVER (ORDER BY ts) AS DOUBLE) AS v FROM events",
    "daily": "SELECT 'all' AS series_id, epoch_us(l_shipdate) AS t, sum(cast(round(l_extendedprice * 100) AS BIGINT)) / 100.0 AS v FROM lineitem GROUP BY l_shipdate",
    "orders": "SELECT 'all' AS series_id, epoch_us(o_orderdate) AS t, sum(cast(round(o_totalprice * 100) AS BIGINT)) / 100.0 AS v FROM orders GROUP BY o_orderdate",
    "long": "SELECT 'all' AS series_id, row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) - 1 AS t, l_extendedprice AS v FROM lineitem",
    "weekly": "SELECT 'all' AS series_id, epoch_us(l_shipdate) // 604800000000 AS t, sum(cast(round(l_extendedprice * 100) AS BIGINT)) / 100.0 AS v FROM lineitem GROUP BY ALL",
    "monthly": "SELECT 'all' AS series_id, (year(o_orderdate) * 12 + month(o_orderdate))::BIGINT AS t, sum(cast(round(o_totalprice * 100) AS BIGINT)) / 100.0 AS v FROM orders GROUP BY ALL",
    "part": "SELECT 'part' AS series_id, p_partkey AS t, p_retailprice AS v FROM part",
}
LONG_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]


def _cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def catalog(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    """One of the catalog series as (series_id, t, v)."""
    read = lambda n: spark.read.parquet(f"{sf_dir}/{n}.parquet")
    if key in ("spike", "type", "user"):
        return from_table(read("events"), "ts", "value", {"spike": None, "type": "event_type", "user": "user_id"}[key])
    if key == "walk":
        # a running sum by day and inside days: the window never holds more than a day
        one = from_table(read("events"), "ts", (_cents("value") - 5000)).withColumn("day", F.expr("t div 86400000000"))
        inner = Window.partitionBy("day").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
        days = one.groupBy("day").agg(F.sum(F.col("v").cast("long")).alias("total"))
        base = days.select("day", (F.sum("total").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, 0)) - F.col("total")).alias("base"))
        sums = one.withColumn("s", F.sum(F.col("v").cast("long")).over(inner)).join(base, "day")
        return sums.select("series_id", "t", (F.col("s") + F.col("base")).cast("double").alias("v"))
    if key == "daily":
        return from_table(read("lineitem").groupBy("l_shipdate").agg((F.sum(_cents("l_extendedprice")) / 100.0).alias("x")), "l_shipdate", "x")
    if key == "orders":
        return from_table(read("orders").groupBy("o_orderdate").agg((F.sum(_cents("o_totalprice")) / 100.0).alias("x")), "o_orderdate", "x")
    if key == "weekly":
        week = F.call_function("div", _ntz_micros(F.col("l_shipdate")), F.lit(604_800_000_000).cast("long"))
        return from_table(read("lineitem").groupBy(week.alias("w")).agg((F.sum(_cents("l_extendedprice")) / 100.0).alias("x")), "w", "x")
    if key == "monthly":
        month = (F.year("o_orderdate") * 12 + F.month("o_orderdate")).cast("long")
        return from_table(read("orders").groupBy(month.alias("w")).agg((F.sum(_cents("o_totalprice")) / 100.0).alias("x")), "w", "x")
    if key == "long":
        return index_by(read("lineitem"), LONG_ORDER, F.col("l_extendedprice"))
    if key == "part":
        return from_table(read("part"), "p_partkey", "p_retailprice", F.lit("part"))
    if key == "class":
        # vectors of a label end to end: place = rank of the vector inside its label
        e = read("embeddings").select("label", "vec_id", "embedding")
        ranked = e.withColumn("at", F.row_number().over(Window.partitionBy("label").orderBy("vec_id")) - 1)
        flat = ranked.select("label", "at", F.size("embedding").alias("d"), F.posexplode("embedding").alias("i", "v"))
        return from_table(flat, F.col("at") * F.col("d") + F.col("i"), "v", "label")
    raise KeyError(key)


def triangle_wave(spark: SparkSession, n: int, period: int, aligned: bool = True) -> DataFrame:
    """Synthetic wave over t = 2 i; ``aligned`` puts its turns inside buckets."""
    shift = period // 4 if aligned else 0
    v = F.abs(F.pmod(F.col("id") + shift, F.lit(period)) - period / 2)
    return spark.range(n).select(F.lit("wave").alias("series_id"), (F.col("id") * 2).alias("t"), v.cast("double").alias("v"))


def repeated(df: DataFrame, times: int) -> DataFrame:
    """A series laid end to end ``times`` times, for size sweeps."""
    spark = df.sparkSession
    span = df.groupBy("series_id").agg((F.max("t") - F.min("t") + 1).alias("span"))
    copies = spark.range(times).withColumnRenamed("id", "copy")
    return df.join(span, "series_id").crossJoin(copies).select("series_id", (F.col("t") + F.col("copy") * F.col("span")).alias("t"), "v")


def profile(df: DataFrame) -> DataFrame:
    """Count, range, moments and time-value correlation of each series."""
    return df.groupBy("series_id").agg(
        F.count("*").alias("n"), F.min("t").alias("t_min"), F.max("t").alias("t_max"), F.min("v").alias("v_min"), F.max("v").alias("v_max"),
        F.avg("v").alias("v_mean"), F.stddev("v").alias("v_std"), F.skewness("v").alias("v_skew"), F.corr("t", "v").alias("corr"),
    )
