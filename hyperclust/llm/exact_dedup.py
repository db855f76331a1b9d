"""Exact deduplication by a tree merge of sorted digest runs."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hyperclust.llm.buckets import fresh, possible
from hyperclust.plans.materialize import cut

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Runs that meet in one merge: a level of the tree joins 2**_FAN_BITS runs.
_FAN_BITS = 3
_KEY = ("digest", "n_bytes")


def lower_ascii(text: Column) -> Column:
    """Lower-case A-Z and leave every other character, in JVM code."""
    plain = F.length(text) == F.octet_length(text)
    return F.when(plain, F.lower(text)).otherwise(F.translate(text, _UPPER, _LOWER))


def _rows(docs: DataFrame, id_col: str, text_col: str, digest_bytes: int) -> DataFrame:
    """``(id, run, norm, digest, n_bytes)``; a run is the partition a row was read in."""
    norm = lower_ascii(F.coalesce(F.col(text_col), F.lit("")))
    rows = docs.select(F.col(id_col).alias("id"), F.spark_partition_id().alias("run"), norm.alias("norm"))
    digest = F.unhex(F.substring(F.sha2(F.col("norm").cast("binary"), 256), 1, 2 * digest_bytes))
    return rows.select("id", "run", "norm", digest.alias("digest"), F.octet_length("norm").cast("long").alias("n_bytes"))


def digest_runs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest_bytes: int = 32) -> DataFrame:
    """Per row: the id, the input run it came from, the SHA-256 of its text and its length in bytes."""
    return _rows(docs, id_col, text_col, digest_bytes).drop("norm")


def merge_runs(rows: DataFrame, n_runs: int, keep: str = "max") -> DataFrame:
    """One row per digest: key columns, ``keep_id`` and ``n``, by binomial rounds.

    Each input run is first reduced by itself (map-side, so a text that makes up
    a third of a run leaves it as one row).  In every round, runs whose numbers
    agree above the lowest bits come together; their rows are dealt by ranges of
    the digest, sorted by digest, and equal neighbours are merged as the sorted
    runs are read in order: a window over the sorted rows keeps the first of
    each digest and adds up the counts.  The result of a round is one sorted run
    for each group of runs.  No task sees more than one range of one merge, and
    ranges are as many as there were runs.
    """
    best, order = {"max": (F.max, F.col("keep_id").desc_nulls_last()), "min": (F.min, F.col("keep_id").asc_nulls_last())}[keep]
    spread = max(1, n_runs)
    # ranges of the first two bytes, in digest order
    span = (F.conv(F.hex(F.substring("digest", 1, 2)), 16, 10).cast("long") * spread / 65536).cast("int")
    runs = rows.groupBy("run", *_KEY).agg(best("id").alias("keep_id"), F.count(F.lit(1)).alias("n")).withColumn("span", span)
    for _ in range(max(1, math.ceil(math.log2(max(2, n_runs)) / _FAN_BITS))):
        met = runs.withColumn("run", F.shiftright("run", _FAN_BITS)).repartition("run", "span")
        equal = Window.partitionBy("run", "span", *_KEY)
        merged = met.withColumns({"_first": F.row_number().over(equal.orderBy(order)), "n": F.sum("n").over(equal.orderBy(order).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))})
        runs = merged.where("_first = 1").drop("_first")
    return runs.select(*_KEY, "keep_id", "n")


def _verified(docs: DataFrame, groups: DataFrame, keep: str, id_col: str, text_col: str, digest_bytes: int) -> tuple[DataFrame, DataFrame]:
    """Groups by text of the digests that several rows have, and the digests that unlike texts share.

    Texts are counted before they are shuffled, so copies meet as one row a task.
    """
    best = {"max": F.max, "min": F.min}[keep]
    several = cut(groups.where("n > 1").select(F.col("digest").alias("_digest"), F.col("n_bytes").alias("_bytes")), "several")
    rows = possible(_rows(docs, id_col, text_col, digest_bytes), "digest", several, "_digest")
    same = (F.col("digest") == F.col("_digest")) & (F.col("n_bytes") == F.col("_bytes"))
    texts = rows.groupBy(*_KEY, "norm").agg(best("id").alias("keep_id"), F.count(F.lit(1)).alias("n")).join(several.hint("merge"), same, "left_semi")
    texts = cut(texts, "texts")
    return texts, cut(texts.groupBy(*_KEY).agg(F.count(F.lit(1)).alias("texts")).where("texts > 1").select(*_KEY), "collisions")


def exact_groups(docs: DataFrame, keep: str = "max", id_col: str = "doc_id", text_col: str = "text", digest_bytes: int = 32) -> DataFrame:
    """``(id, keep_id, group_size, kept, text_sha256)``, one row per input row.

    Texts are equal when identical after lower-casing A-Z only: rows of one
    digest are held against each other's texts, and texts that share a digest
    without being equal are told apart.  Null text counts as empty.  A null id
    is never kept unless its whole group has none.  A repeated id counts once
    per row; all its rows of one text carry the same ``keep_id``.  An empty
    table gives an empty result; further columns are not read.
    """
    rows = cut(digest_runs(docs, id_col, text_col, digest_bytes), "digests")
    groups = cut(merge_runs(rows, docs.rdd.getNumPartitions(), keep), "groups")
    texts, collisions = _verified(docs, groups, keep, id_col, text_col, digest_bytes)
    found = rows.drop("run")
    if collisions.isEmpty():
        out = found.join(groups, list(_KEY))
    else:
        alone = found.join(collisions, list(_KEY), "left_anti").join(groups, list(_KEY))
        mixed = _rows(docs, id_col, text_col, digest_bytes).drop("run").join(collisions, list(_KEY)).join(texts, [*_KEY, "norm"])
        out = alone.unionByName(mixed.select(*alone.columns))
    sha = F.lower(F.hex("digest")) if digest_bytes == 32 else F.lit(None).cast("string")
    return out.select("id", "keep_id", F.col("n").alias("group_size"), F.col("id").eqNullSafe(F.col("keep_id")).alias("kept"), sha.alias("text_sha256"))


def exact_dedup(docs: DataFrame, keep: str = "max", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns; those of equal id and text stay or go together."""
    of, sha, mine = fresh(docs, 3)
    stay = exact_groups(docs, keep, id_col, text_col).where("kept").select("id", "text_sha256").distinct().toDF(of, sha)
    keyed = docs.withColumn(mine, F.sha2(lower_ascii(F.coalesce(F.col(text_col), F.lit(""))).cast("binary"), 256))
    return keyed.join(stay, F.col(id_col).eqNullSafe(F.col(of)) & (F.col(mine) == F.col(sha)), "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns])
