"""The ten corpus operators bound to the test tables, and their SQL."""

from __future__ import annotations

from linechart_spark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, bpe, exact_dedup, licenses, packing, pii, quality, secret_scan, simhash, toxicity
from .common import table


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return licenses.licenses(docs, licenses.learnt(docs))


def op2_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", simhash.hex_digits(F.col("fp")).alias("fingerprint"), "component_id")


def op3_curve_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.packed(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    return pieces.select(
        "doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset"
    )


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(table(spark, sf_dir, "documents"), keep="largest")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    return bpe.encode_digests(table(spark, sf_dir, "documents"), path, _tokenizer_assets.PATTERN)


def op7_prefix_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings"), F.col("vid") % 20 == 0)


def op8_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.personal_data(table(spark, sf_dir, "documents"))
    order = {k: i for i, k in enumerate((*pii.KINDS, *pii.MORE))}
    rank = F.create_map(*[x for k, i in order.items() for x in (F.lit(k), F.lit(i))])
    line = lambda c: F.array_join(F.transform(c, lambda f: F.concat_ws(":", f["kind"], f["start"].cast("string"), f["end"].cast("string"))), ",")
    ranked = F.array_sort(F.transform(F.concat("base", "extra"), lambda f: F.struct(F.element_at(rank, f["kind"]).alias("rank"), f["start"].alias("start"), f["end"].alias("end"), f["kind"].alias("kind"))))
    count = lambda k: F.size(F.filter("base", lambda f: f["kind"] == k)).cast("long").alias(f"n_{k}")
    return found.select(
        "doc_id", *[count(k) for k in pii.KINDS],
        F.sha2(line(F.col("base")).cast("binary"), 256).alias("base_sha256"), line(ranked).alias("spans"),
    )


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secret_scan.secrets(table(spark, sf_dir, "documents"))
    kinds = {k: i for i, k in enumerate(secret_scan.KINDS)}
    rank = F.create_map(*[x for k, i in kinds.items() for x in (F.lit(k), F.lit(i))])
    line = lambda c: F.array_join(F.transform(c, lambda f: F.concat_ws(":", f["kind"], f["start"].cast("string"), f["end"].cast("string"))), ",")
    ranked = F.array_sort(F.transform(F.concat("base", "extra"), lambda f: F.struct(f["start"].alias("start"), F.coalesce(F.element_at(rank, f["kind"]), F.lit(9)).alias("rank"), f["end"].alias("end"), f["kind"].alias("kind"))))
    count = lambda k: F.size(F.filter("base", lambda f: f["kind"] == k)).cast("long").alias(f"n_{k}")
    return found.select(
        "doc_id", *[count(k) for k in secret_scan.KINDS],
        F.sha2(line(F.col("base")).cast("binary"), 256).alias("base_sha256"), line(ranked).alias("spans"),
        F.array_join(F.transform("base", lambda f: F.round(f["p"], 6).cast("string")), ",").alias("base_p"),
    )


def queries() -> dict:
    return {f.__name__: f for f in (
        op1_license_scan, op2_simhash_near_dedup, op3_curve_packing, op4_exact_dedup, op5_toxicity,
        op6_byte_bpe, op7_prefix_forest, op8_personal_data, op9_quality, op10_secret_scan,
    )}


def oracle_sql() -> dict[str, str]:
    return {
        "op4_exact_dedup": """
            WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
                 g AS (SELECT t, max(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY t)
            SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id AS kept, sha256(d.t) AS text_sha256
            FROM d JOIN g ON d.t = g.t""",
    }
