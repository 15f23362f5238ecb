"""Small helpers shared by the corpus operators."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Characters a document may have at most inside one Arrow batch is governed by
#: Spark (``spark.sql.execution.arrow.maxBytesPerBatch``); rows per kernel call
#: are cut again here so that a run of very long texts stays small in Python.
KERNEL_CHARS = 8_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; on one machine, where none is set, a temporary one."""
    context = spark.sparkContext
    found = context.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not context.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir names no folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="linechart-checkpoint-")
    if not context.getCheckpointDir():
        context.setCheckpointDir(found)
    return spark.conf.get("spark.checkpoint.dir", None) or found


#: Tables written by ``stored`` and not yet deleted.
_WRITTEN: list[str] = []


def stored(df: DataFrame) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back.

    Cuts lineage the way ``checkpoint()`` does, survives lost executors, and
    keeps columns compressed and prunable.
    """
    spark = df.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/stored-{uuid.uuid4().hex}"
    _WRITTEN.append(path)
    schema = df.schema
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(schema).parquet(path)


#: Rows of a narrow table in one file, about.
FILE_ROWS = 100_000


def gathered(df: DataFrame, rows: int) -> DataFrame:
    """``df``, a narrow table of about ``rows`` rows, dealt evenly into as few parts as they need, before it is written.

    The tasks that make the rows stay as they are.  Where a store's files have to be
    set up one by one (a local folder starts processes for each), hundreds of files
    of a few rows cost more than the rows.
    """
    parts = -(-max(1, rows) // FILE_ROWS)
    return df.repartition(parts) if parts < int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")) else df


def written() -> set[str]:
    """Tables of ``stored`` that are still there, for ``release``."""
    return set(_WRITTEN)


def release(spark: SparkSession, paths: set[str]) -> None:
    """Delete tables of ``stored`` that no frame in use reads any more."""
    for path in paths & set(_WRITTEN):
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
        _WRITTEN.remove(path)


#: Rows and bytes under one key that never count as hot.
LEAST_ROWS, LEAST_BYTES = 64, 4 << 20


def hot_shares(rows: DataFrame, keys: list[str], size: str | None = None) -> DataFrame | None:
    """(*keys, shares): keys that hold more than 1 / (2 P) of the rows or of the bytes, for P shuffle partitions.

    There are fewer than 4 P of them, whatever the data, so the table may be
    broadcast.  ``shares`` says into how many parts such a key should be dealt.
    None if no key is hot.  ``size`` names a column of bytes.
    """
    parts = 2 * max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    sums = [F.count(F.lit(1)).alias("hot_rows"), (F.sum(size) if size else F.lit(0)).alias("hot_bytes")]
    total = rows.agg(*sums).first()
    most, heavy = max(LEAST_ROWS, total["hot_rows"] / parts), max(LEAST_BYTES, (total["hot_bytes"] or 0) / parts)
    found = rows.groupBy(*keys).agg(*sums).where((F.col("hot_rows") > most) | (F.col("hot_bytes") > heavy))
    shares = F.ceil(F.greatest(F.col("hot_rows") / most, F.col("hot_bytes") / heavy)).cast("int")
    hot = stored(found.where("hot_rows > 1").select(*keys, shares.alias("shares")))
    return None if hot.isEmpty() else hot


def spread_join(left: DataFrame, right: DataFrame, keys: list[str], hot: DataFrame | None, how: str = "inner") -> DataFrame:
    """``left`` joined with ``right``, which has few rows a key, where ``left`` may hold hot keys.

    ``hot`` comes from ``hot_shares`` over some of the ``keys``: rows of a hot key
    are dealt over its shares and the right side's row goes to every share.
    """
    if hot is None:
        return left.join(right, keys, how)
    some = [c for c in hot.columns if c != "shares"]
    dealt = left.withColumn("hot_place", F.monotonically_increasing_id()).join(F.broadcast(hot), some, "left")
    dealt = dealt.withColumn("hot_share", F.coalesce(F.pmod(F.xxhash64("hot_place"), F.col("shares")), F.lit(0)).cast("int")).drop("hot_place", "shares")
    every = F.explode(F.sequence(F.lit(0), F.coalesce("shares", F.lit(1)) - 1))
    copies = right.join(F.broadcast(hot), some, "left").withColumn("hot_share", every).drop("shares")
    return dealt.join(copies, [*keys, "hot_share"], how).drop("hot_share")


def text_of(df: DataFrame, column: str = "text") -> Column:
    return F.coalesce(df[column].cast("string"), F.lit(""))


def fold(doc_id: Column, modulus: int) -> Column:
    """crc32 of the identifier written as text, modulo ``modulus`` (null: 0)."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % modulus, F.lit(0))


def sliced(ids, texts, limit: int = KERNEL_CHARS):
    """Cut parallel lists so that each part holds about ``limit`` characters."""
    start, load = 0, 0
    for i, text in enumerate(texts):
        load += len(text)
        if load >= limit:
            yield ids[start : i + 1], texts[start : i + 1]
            start, load = i + 1, 0
    if start < len(texts):
        yield ids[start:], texts[start:]


def least_hashes(df: DataFrame, most: int, seed: int) -> DataFrame:
    """The ``most`` rows with the least hash of all their columns, ties to the smaller row.

    A threshold on the hash, from the row count, leaves about three times that
    many rows before they are ordered, so what meets does not grow with the
    number of tasks; where repeated rows leave too few, all rows are ordered.
    """
    mark = F.xxhash64(F.lit(seed), *df.columns)
    rows = df.count()
    if rows > most:
        near = df.where(mark < F.lit(int(-(2**63) + 2**64 * min(1 - 2**-30, 3 * most / rows))).cast("long"))
        if near.limit(most).count() == most:
            df = near
    return df.orderBy(mark, *df.columns).limit(most)


#: Characters of labelled texts a model is fitted on at most.
SAMPLE_CHARS = 60_000_000


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, keep: Column, most: int, seed: int, chars: int = SAMPLE_CHARS) -> list:
    """At most ``most`` labelled texts of ``chars`` characters in all, chosen by a hash of identifier and label.

    Only the chosen identifiers (at most ``most``, hence safe to broadcast) meet
    the document table, so no other text is shuffled.  Of rows that share an
    identifier the least text stands for all.  ``keep`` filters the rows from
    which labels may be learnt and refers to column ``doc_id``.
    """
    spark = docs.sparkSession
    usable = (
        labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull())
        .select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y"))
        .where(keep)
        .groupBy("doc_id").agg(F.max("y").alias("y"))
    )
    picked = [(r.doc_id, r.y, n) for n, r in enumerate(least_hashes(usable, most, seed).collect())]
    chosen = spark.createDataFrame(picked, "doc_id long, y int, place int")
    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    found = stored(slim.join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "y", "place").agg(F.min("text").alias("text")))
    fits, held = [], 0
    for r in found.select("place", F.length("text").alias("n")).orderBy("place").collect():
        if held + r.n <= chars:
            held += r.n
            fits.append((r.place,))
    rows = found.join(F.broadcast(spark.createDataFrame(fits, "place int")), "place").collect()
    return sorted(((r.doc_id, r.text, r.y) for r in rows), key=lambda r: (r[0], r[1]))
