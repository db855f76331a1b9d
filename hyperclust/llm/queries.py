"""Queries ``opN_<name>`` over the given tables, and their SQL where there is any."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperclust.sources.tables import load


def op1_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust.llm.near_dedup import near_duplicates

    return near_duplicates(load(spark, sf_dir, "documents")).select(
        F.col("id").alias("doc_id"), "n_shingles", F.col("component").alias("component_id"), "kept"
    )


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust.llm.line_dedup import LinePlan, line_report

    return line_report(load(spark, sf_dir, "documents"), LinePlan(short_copies=True)).select(
        F.col("id").alias("doc_id"), "n_lines", "n_removed", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256")
    )


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust import _tokenizer_assets

    from hyperclust.llm.bpe import round_trip_digests

    return round_trip_digests(load(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json")).withColumnRenamed("id", "doc_id")


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust.llm.exact_dedup import exact_groups

    return exact_groups(load(spark, sf_dir, "documents"), keep="max").select(
        F.col("id").alias("doc_id"), "keep_id", "group_size", "kept", "text_sha256"
    )


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust.llm.substring_dedup import removal_report

    return removal_report(load(spark, sf_dir, "documents")).withColumnRenamed("id", "doc_id")


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust.llm.labelled import fold
    from hyperclust.llm.quality import fit_quality, score_documents

    docs = load(spark, sf_dir, "documents")
    model = fit_quality(docs, load(spark, sf_dir, "labels"), use=fold("doc_id", 3) != 1)
    return score_documents(docs, model).select(
        F.col("id").alias("doc_id"), (fold("id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted")
    )


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust.llm.sharding import stratified_shards

    return stratified_shards(load(spark, sf_dir, "documents"), n_shards=16).select(
        F.col("id").alias("doc_id"), "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot",
        F.lit(None).cast("int").alias("grown_shard"),
    )


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust.llm.labelled import fold
    from hyperclust.llm.toxicity import fit_toxicity, score_documents

    docs = load(spark, sf_dir, "documents")
    model = fit_toxicity(docs, load(spark, sf_dir, "labels"), use=fold("doc_id", 4) != 2)
    return score_documents(docs, model).select(
        F.col("id").alias("doc_id"), (fold("id", 4) == 2).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted")
    )


def op9_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust.llm.fingerprint import edited_fingerprints, likeness

    return edited_fingerprints(load(spark, sf_dir, "documents")).select(
        F.col("id").alias("doc_id"), "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint",
        likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"),
        likeness(F.col("fingerprint"), F.col("next_fingerprint")).alias("near_next"),
    )


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hyperclust import _tokenizer_assets

    from hyperclust.llm.packing import pack

    pieces = pack(load(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), window=4096, end_id=2)
    return pieces.select(
        F.col("id").alias("doc_id"), "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset"
    )


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_near_dedup": op1_near_dedup,
    "op2_line_dedup": op2_line_dedup,
    "op3_bpe": op3_bpe,
    "op4_exact_dedup": op4_exact_dedup,
    "op5_substring_dedup": op5_substring_dedup,
    "op6_quality": op6_quality,
    "op7_sharding": op7_sharding,
    "op8_toxicity": op8_toxicity,
    "op9_fingerprint": op9_fingerprint,
    "op10_packing": op10_packing,
}

ORACLE_SQL: dict[str, str] = {
    "op4_exact_dedup": """
        WITH t AS (
            SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS norm
            FROM documents
        ), g AS (SELECT norm, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY norm)
        SELECT t.doc_id, g.keep_id, g.group_size, t.doc_id IS NOT DISTINCT FROM g.keep_id AS kept, sha256(t.norm) AS text_sha256
        FROM t JOIN g ON t.norm = g.norm
    """,
}
