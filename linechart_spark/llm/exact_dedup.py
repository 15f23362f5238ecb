"""Exact duplicates by content sort, in DataFrame functions only.

Sampled splitters over (leading characters, digest) range-partition the texts, an
external sort by (leading characters, digest, whole text, identifier) places equal
texts next to one another, and the window over the sorted rows closes a run where
a whole text differs from its neighbour.  Equal texts share all splitter columns,
so no run crosses the edge of a partition; the digest only keeps splitters small
and spreads texts that begin alike, and never decides that two texts are equal.

A text that holds more than its share of rows or of bytes is sorted in several
shares, and one whole text of each share is compared in a second, small content
sort.  The list of such texts is bounded: each holds more than 1 / (2 P) of the
rows or the bytes, for P shuffle partitions, so there are fewer than 4 P.

Edge cases: null counts as empty; rows that repeat in every column are told
apart and one of them stays; null identifiers lose against any other; an empty
table gives an empty result; extra columns, whatever their names, are carried
only by ``deduplicated``.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import hot_shares, text_of

#: Characters of a text in a splitter, so that a sample of splitters is small.
PREFIX = 24
_KEYS = ["prefix", "digest"]


def _runs(rows: DataFrame, keys: list[str], keep: str, text: Column | None = None) -> DataFrame:
    """Rows sorted by content with ``lead`` (the identifier that stays), ``size`` and ``first`` of their run.

    ``text`` rebuilds the whole text after the shuffle where rows carry it inside a struct.
    """
    placed = rows.repartitionByRange(*keys)
    if text is not None:
        placed = placed.withColumn("text", text)
    run = Window.partitionBy(*keys, "text")
    order = run.orderBy(F.desc_nulls_last("id") if keep == "largest" else F.asc_nulls_last("id"))
    weight = F.sum("weight") if "weight" in rows.columns else F.count(F.lit(1))
    return placed.withColumns({
        "first": F.row_number().over(order) == 1, "lead": F.first("id").over(order), "size": weight.over(run).cast("long"),
    })


def _parts(rows: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """Rows of ordinary texts, and those of hot texts with their share."""
    hot = hot_shares(rows, _KEYS, "bytes")
    if hot is None:
        return rows.drop("bytes"), None
    cold = rows.join(F.broadcast(hot), _KEYS, "left_anti")
    dealt = rows.withColumn("place", F.monotonically_increasing_id()).join(F.broadcast(hot), _KEYS)
    share = F.pmod(F.xxhash64("place"), F.col("shares")).cast("int")
    return cold.drop("bytes"), dealt.withColumn("share", share).drop("place", "shares", "bytes")


def _splitters(text: Column, digest: Callable[[Column], Column]) -> list[Column]:
    return [F.substring(text, 1, PREFIX).alias("prefix"), digest(text).alias("digest"), F.octet_length(text).cast("long").alias("bytes")]


def _check(keep: str) -> None:
    if keep not in ("smallest", "largest"):
        raise ValueError("keep is 'smallest' or 'largest'")


def exact_groups(
    docs: DataFrame, keep: str = "smallest", id_col: str = "doc_id", normalise: Callable[[Column], Column] = lambda c: c,
    digest: Callable[[Column], Column] = F.xxhash64,
) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256): one row per document.

    ``normalise`` maps the text column to what is compared; ``digest`` spreads
    texts with the same beginning and has no say in the result.
    """
    _check(keep)
    text = normalise(text_of(docs))
    cold, hot = _parts(docs.select(docs[id_col].alias("id"), text.alias("text"), *_splitters(text, digest)))
    sha = F.sha2(F.col("text").cast("binary"), 256).alias("text_sha256")
    out = _runs(cold, _KEYS, keep).select(F.col("id").alias("doc_id"), F.col("lead").alias("keep_id"), F.col("size").alias("group_size"), F.col("first").alias("kept"), sha)
    if hot is None:
        return out
    # a text's place among those of its share names it there, since digests may meet
    place = Window.partitionBy(*_KEYS, "share").orderBy("text")
    shares = _runs(hot, [*_KEYS, "share"], keep).withColumn("run", F.dense_rank().over(place))
    heads = shares.where("first").select("id", "text", *_KEYS, "share", "run", F.col("size").alias("weight"))
    merged = _runs(heads, _KEYS, keep).select(
        *_KEYS, "share", "run", F.col("lead").alias("keep_id"), F.col("size").alias("group_size"), F.col("first").alias("best")
    )
    joined = shares.select("id", "text", *_KEYS, "share", "run", "first").join(merged, [*_KEYS, "share", "run"])
    return out.unionByName(joined.select(F.col("id").alias("doc_id"), "keep_id", "group_size", (F.col("first") & F.col("best")).alias("kept"), sha))


def deduplicated(
    docs: DataFrame, keep: str = "smallest", id_col: str = "doc_id", normalise: Callable[[Column], Column] = lambda c: c,
    digest: Callable[[Column], Column] = F.xxhash64,
) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns, one of each text.

    Whole rows go through the sort, so nothing is joined afterwards.
    """
    _check(keep)
    text = normalise(text_of(docs))
    row = F.struct(*[docs[c] for c in docs.columns]).alias("row")
    cold, hot = _parts(docs.select(docs[id_col].alias("id"), row, *_splitters(text, digest)))
    again = normalise(F.coalesce(F.col("row")["text"].cast("string"), F.lit("")))
    stay = _runs(cold, _KEYS, keep, again).where("first").select("row")
    if hot is not None:
        heads = _runs(hot, [*_KEYS, "share"], keep, again).where("first").select("id", "text", *_KEYS, "row")
        stay = stay.unionByName(_runs(heads, _KEYS, keep).where("first").select("row"))
    return stay.select("row.*")
