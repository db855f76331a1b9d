"""Hypergraphs with planted clusters, and features that follow them."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperclust.hypergraph import Hypergraph


def _unit(seed: int, *keys: Column | int) -> Column:
    """A uniform number in [0, 1) made from seed and keys."""
    parts = [F.lit(seed), *[k if isinstance(k, Column) else F.lit(k) for k in keys]]
    return F.pmod(F.xxhash64(*parts), F.lit(1 << 40)).cast("double") / float(1 << 40)


def cluster_bounds(n: int, k: int, seed: int) -> list[int]:
    """Ends of the clusters: sizes vary by up to half a share about n / k; the last takes the rest."""
    shares = np.random.default_rng(seed).uniform(0, 1, k)
    sizes = [max(1, int(n / k * (1.5 - d))) for d in shares[:-1]]
    ends = np.minimum(np.cumsum(sizes), n - 1).tolist()
    return [*map(int, ends), n]


def planted(spark: SparkSession, k: int, n: int, m: int, features: int, seed: int = 0, inside: float = 0.6, separation: float = 4.0) -> tuple[Hypergraph, DataFrame, DataFrame]:
    """``(hypergraph, truth(v, t), feature view)``.

    Edges have 2 to 10 draws; the share ``inside`` of them falls in one cluster,
    the rest anywhere.  Features are normal with one mean per cluster and
    feature, shifted to be nonnegative.  Every row is made from hashes of its
    key, so the tables grow with the cluster and no driver list is needed.
    """
    ends = cluster_bounds(n, k, seed)
    starts = [0, *ends[:-1]]
    at = lambda column, values: F.get(F.array(*[F.lit(int(x)) for x in values]), column)
    edges = spark.range(m).select(
        F.col("id").alias("e"), (F.floor(_unit(seed, 1, F.col("id")) * 9) + 2).cast("int").alias("draws"),
        (_unit(seed, 2, F.col("id")) < inside).alias("own"), F.floor(_unit(seed, 3, F.col("id")) * k).cast("int").alias("c"),
    )
    drawn = edges.select("*", F.explode(F.sequence(F.lit(1), F.col("draws"))).alias("d"))
    u = _unit(seed, 4, F.col("e"), F.col("d"))
    low, high = at(F.col("c"), starts), at(F.col("c"), ends)
    v = F.when(F.col("own"), low + F.floor(u * (high - low))).otherwise(F.floor(u * n))
    hg = Hypergraph.from_incidence(drawn.select("e", v.cast("long").alias("v")), "e", "v")
    cluster = sum(((F.col("v") >= e).cast("int") for e in ends[:-1]), F.lit(0))
    truth = spark.range(n).select(F.col("id").alias("v"), (sum(((F.col("id") >= e).cast("int") for e in ends[:-1]), F.lit(0))).cast("int").alias("t"))
    means = np.random.default_rng(seed + 1).permuted(np.tile(np.arange(k) * separation, (features, 1)), axis=1)
    mean = F.get(F.get(F.array(*[F.array(*[F.lit(float(x)) for x in row]) for row in means[: min(features, 64)]]), F.pmod(F.col("feature"), F.lit(min(features, 64))).cast("int")), cluster.cast("int"))
    radius = F.sqrt(-2 * F.log(1 - _unit(seed, 5, F.col("v"), F.col("feature"))))
    noise = radius * F.cos(2 * np.pi * _unit(seed, 6, F.col("v"), F.col("feature")))
    grid = spark.range(n).select(F.col("id").alias("v"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(features - 1).cast("long"))).alias("feature"))
    view = grid.select("v", "feature", F.greatest(mean + noise + 4.0, F.lit(0.0)).alias("x"))
    return hg, truth, view
