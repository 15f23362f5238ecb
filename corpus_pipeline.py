"""Corpus cleaning pipeline: five stages, each over all that the one before kept.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the
last return the columns of ``docs``.  Nulls, empty texts, repeated rows, empty
tables and further columns, whatever their names, are handled as the operators'
docstrings say: stages carry whole rows in one column of their own.
"""

from __future__ import annotations

from linechart_spark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linechart_spark.llm import exact_dedup, packing, pii, quality, shingle_dedup
from linechart_spark.llm.common import release, stored, table, text_of, written


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score reaches the threshold."""
    model = quality.learnt(docs, table(spark, sf_dir, "labels"))
    return docs.where(quality.score_column(text_of(docs), model) >= quality.ACCEPT)


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the smallest identifier."""
    return exact_dedup.deduplicated(docs, keep="smallest")


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of texts linked by shingle similarity: the smallest identifier.

    SimHash blocks bring together the closest pairs; a search by shingles completes
    them to all pairs of five-word shingles at a similarity of 0.8 or more.
    """
    return shingle_dedup.representatives(docs)


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with personal data replaced by its kind."""
    return pii.redacted(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences of at most 2048 tokens, along the curve."""
    pieces = packing.packed(docs, _tokenizer_assets.path("word_bpe_49k.json"))
    return pieces.select(
        "doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset"
    )


STAGES = [
    ("quality", drop_low_quality),
    ("exact_dedup", drop_exact_copies),
    ("simhash_near_dedup", drop_near_copies),
    ("personal_data", mask_personal_data),
    ("packing", pack_sequences),
]

#: Learnt scores, components of near copies and token ids are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn; what a stage wrote for its own use goes once its result is written."""
    docs, others = table(spark, sf_dir, "documents"), written()
    for number, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if number < len(STAGES) - 1:
            spent = written() - others
            docs = stored(docs)
            release(spark, spent)
    return docs
