"""Shards that repeat the mixture of sources: proportional stratified interleaving."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperclust.llm.buckets import fresh
from hyperclust.plans.materialize import cut

_ROW_BITS = (1 << 33) - 1


def ordered_index(df: DataFrame, order: list[str], name: str, parts: int, group: str | None = None) -> DataFrame:
    """Add ``position``: the 0-based rank of each row in ``order``, or within ``group``.

    Rows are range-partitioned and sorted, so no key meets in one task.  The
    numbers within a partition come from the row counter of that partition; the
    table is written before they are used, so a later retry reads the same
    numbers.  Only one row per partition (and group) is gathered for offsets.
    """
    keys = [group, *order] if group else order
    ranged = df.repartitionByRange(parts, *keys).sortWithinPartitions(*keys)
    stamp = F.monotonically_increasing_id()
    rows = cut(ranged.withColumns({"_at": stamp}), name)
    rows = rows.withColumns({"_part": F.shiftright("_at", 33), "_row": F.col("_at").bitwiseAND(F.lit(_ROW_BITS))})
    by = [F.col("_part").alias("_p"), *([F.col(group).alias("_g")] if group else [])]
    runs = rows.groupBy(*by).agg(F.count(F.lit(1)).alias("_n"), F.min("_row").alias("_first"))
    before = Window.partitionBy(*(["_g"] if group else [])).orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    runs = runs.withColumn("_before", F.coalesce(F.sum("_n").over(before), F.lit(0)))
    condition = F.col("_part") == F.col("_p")
    if group:
        condition = condition & F.col(group).eqNullSafe(F.col("_g"))
    return rows.join(runs, condition).select(*df.columns, (F.col("_before") + F.col("_row") - F.col("_first")).alias("position"))


def stratified_shards(
    docs: DataFrame, n_shards: int = 16, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source"
) -> DataFrame:
    """``(id, size, text_crc32, shard, slot)`` for every row.

    Rows of a source are shuffled by a seeded hash of their id and ranked; the
    rank divided by the source's size orders all rows, so any contiguous cut
    holds each source in its share.  The cuts give counts at most one apart.
    Null text has size 1 and checksum 0; a null source is a source of its own; a
    null id is ordered first.  Ties of the hash fall back to the id; repeated
    rows are placed one by one.  An empty table gives an empty result.
    """
    text = F.coalesce(F.col(text_col), F.lit(""))
    thin = docs.select(
        F.col(id_col).alias("id"), F.coalesce(F.col(source_col).cast("string"), F.lit("\x00null")).alias("source"),
        (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"),
        F.xxhash64(F.lit(seed), F.col(id_col)).alias("mix"),
    )
    thin = cut(thin, "shard-rows")
    parts = max(docs.rdd.getNumPartitions(), int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ranked = ordered_index(thin, ["mix", "id", "text_crc32", "size"], "shard-ranks", parts, group="source").withColumnRenamed("position", "rank")
    sizes = thin.groupBy("source").agg(F.count(F.lit(1)).alias("of"))
    keyed = ranked.join(sizes, "source").select(
        "id", "size", "text_crc32", "mix", ((F.col("rank") + 0.5) / F.col("of")).alias("share")
    )
    total = thin.count()
    placed = ordered_index(keyed, ["share", "mix", "id", "text_crc32", "size"], "shard-order", parts)
    # shard s holds the positions p with p * n_shards // total == s; the first is ceil(s * total / n_shards)
    placed = placed.withColumn("shard", F.expr(f"cast((position * {n_shards}) div {max(1, total)} as int)"))
    first = F.expr(f"(shard * {total}L + {n_shards - 1}) div {n_shards}")
    return placed.select("id", "size", "text_crc32", "shard", (F.col("position") - first).cast("long").alias("slot"))


def write_shards(
    docs: DataFrame, path: str, n_shards: int = 16, seed: int = 17, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", files: int = 64
) -> None:
    """Write the rows of ``docs`` below ``path``, one folder per shard of ``files`` files, each in slot order.

    A shard's slots are cut into ``files`` stretches, each written by a task of
    its own.  Rows are matched to their places by a number, so repeated rows are
    written once each and rows with a null id stay.  The folder column is
    ``shard``; a column of that name in ``docs`` is written as ``shard_``.
    """
    n, place, slot, part = fresh(docs, 4)
    rows = cut(docs.withColumn(n, F.monotonically_increasing_id()), "rows-to-shard")
    numbered = rows.select(F.col(n).alias("id"), F.col(text_col).alias("text"), F.col(source_col).alias("source"))
    places = stratified_shards(numbered, n_shards, seed, "id", "text", "source").select(F.col("id").alias(place), F.col("shard").alias("_shard"), F.col("slot").alias(slot))
    tops = places.agg(F.max(slot)).first()[0] or 0
    kept = [F.col(f"`{c}`").alias("shard_" if c.lower() == "shard" else c) for c in docs.columns]
    out = rows.join(places, F.col(n) == F.col(place)).withColumn(part, F.floor(F.col(slot) * files / (tops + 1)))
    out = out.select(*kept, F.col("_shard").alias("shard"), slot, part).repartition(n_shards * files, "shard", part).sortWithinPartitions("shard", slot)
    out.drop(slot, part).write.partitionBy("shard").parquet(path)
