"""Connected components of an edge table, in DataFrame joins only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperclust.plans.materialize import cut


def _signature(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(
        F.count(F.lit(1)).alias("n"),
        F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)")).alias("h"),
    ).first()
    return int(row["n"]), int(row["h"])


def _both_ways(edges: DataFrame) -> DataFrame:
    ends = F.array(F.struct(F.col("u").alias("u"), F.col("v").alias("v")), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))
    return edges.select(F.explode(ends).alias("e")).select("e.u", "e.v")


def _hook(pairs: DataFrame, up: bool) -> DataFrame:
    """Re-attach neighbours of every ``u`` to the least id around it.

    ``up`` takes neighbours above ``u`` (large star); else ``u`` and the
    neighbours below it (small star).  The least id is a map-side combined
    aggregate, so a hub of any degree never meets in one task.
    """
    least = pairs.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    moved = pairs.join(least, "u")
    if up:
        moved = moved.where("v > u").select(F.col("v").alias("a"), "m")
    else:
        moved = moved.select(F.col("v").alias("a"), "m").union(least.select(F.col("u").alias("a"), "m"))
    return moved.where("a <> m").select(F.col("m").alias("u"), F.col("a").alias("v")).distinct()


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``(id, component)`` for every end of ``edges(u, v)``; the component is its least id.

    Alternates large-star and small-star rounds until the edges form stars, in
    a number of rounds logarithmic in the longest path.  Null ends and
    self-loops are ignored; an empty table gives an empty result.
    """
    clean = edges.select("u", "v").where("u is not null and v is not null and u <> v")
    now = cut(clean.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct(), "edges")
    seen = _signature(now)
    for _ in range(max_rounds):
        if seen[0] == 0:
            break
        large = _hook(_both_ways(now), up=True)
        # in (m, a) rows m < a: the row read from a's side gives its smaller neighbours
        small = _hook(large.select(F.col("v").alias("u"), F.col("u").alias("v")), up=False)
        now = cut(small, "edges")
        new = _signature(now)
        if new == seen:
            break
        seen = new
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select(F.col("v").alias("id"), F.col("u").alias("component")).union(
        now.select(F.col("u").alias("id"), F.col("u").alias("component")).distinct()
    )
