"""Bounded samples of labelled documents for fitting classifiers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fold(id_col: str, of: int) -> Column:
    """crc32 of the id as text, modulo ``of``; a null id counts as empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")), F.lit(of))


def labelled_sample(
    docs: DataFrame, labels: DataFrame, label: str, bound: int, use: Column | None = None, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """``(_id, text, label)`` of at most ``bound`` labelled rows, in a seeded order of their ids.

    ``use`` is a condition on the labels' id; a row without a label is not
    used, and an id with several labels counts once, with the greater one.  At
    most ``bound`` ids are broadcast.
    """
    rows = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull())
    if use is not None:
        rows = rows.where(use)
    picked = (
        rows.groupBy("doc_id").agg(F.max(F.col(label).cast("int")).alias("label"))
        .orderBy(F.xxhash64(F.lit(29), "doc_id"), "doc_id").limit(bound)
        .select(F.col("doc_id").alias("_of"), "label")
    )
    thin = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("text"))
    return thin.join(F.broadcast(picked), F.col("_id") == F.col("_of")).select("_id", "text", "label")
