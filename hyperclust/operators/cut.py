"""Hyperedge boundaries, cuts, volumes and the normalized cut of a partition.

A partition is ``assign(v, c)``, one row per vertex.  All measures follow from
how many members each cluster has in each edge, so their work is proportional to
the incidences and sums are combined before they are shuffled.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperclust.hypergraph import Hypergraph


def edge_cluster_counts(hg: Hypergraph, assign: DataFrame) -> DataFrame:
    """``(e, c, cnt, f, size)`` for each cluster with a member in an edge."""
    counts = hg.incidence.join(assign.select("v", "c"), "v").groupBy("e", "c").agg(F.sum("a").alias("cnt"))
    return counts.join(hg.edges, "e")


def boundary(hg: Hypergraph, assign: DataFrame) -> DataFrame:
    """``(e, c)``: edges with members inside and outside the cluster."""
    return edge_cluster_counts(hg, assign).where("cnt < size").select("e", "c")


def cluster_stats(hg: Hypergraph, assign: DataFrame, counts: DataFrame | None = None) -> DataFrame:
    """``(c, hcut, within, vol)`` per cluster: one pass over counts and one over degrees."""
    counts = edge_cluster_counts(hg, assign) if counts is None else counts
    inner = counts.groupBy("c").agg(
        F.sum(F.col("f") * F.col("cnt") * (F.col("size") - F.col("cnt")) / F.col("size")).alias("hcut"),
        F.sum(F.col("f") * F.col("cnt") * F.col("cnt") / F.col("size")).alias("within"),
    )
    return inner.join(volume(hg, assign), "c").select("c", "hcut", "within", "vol")


def hcut(hg: Hypergraph, assign: DataFrame) -> DataFrame:
    return cluster_stats(hg, assign).select("c", "hcut")


def volume(hg: Hypergraph, assign: DataFrame) -> DataFrame:
    return hg.vertices.join(assign.select("v", "c"), "v").groupBy("c").agg(F.sum("deg").alias("vol"))


def hncut(hg: Hypergraph, assign: DataFrame) -> DataFrame:
    """One row ``hncut``: the sum over clusters of cut over volume."""
    return cluster_stats(hg, assign).agg(F.sum(F.col("hcut") / F.col("vol")).alias("hncut"))


def hncut_trace(hg: Hypergraph, assign: DataFrame) -> DataFrame:
    """One row ``trace``; the normalized cut is the number of clusters less this."""
    return cluster_stats(hg, assign).agg(F.sum(F.col("within") / F.col("vol")).alias("trace"))


def kernel_objective(hg: Hypergraph, assign: DataFrame) -> DataFrame:
    """One row ``objective`` of weighted kernel K-Means: the kernel's weighted diagonal less the trace."""
    diagonal = hg.incidence.join(hg.edges, "e").groupBy("v").agg(F.sum(F.col("f") * F.col("a") * F.col("a") / F.col("size")).alias("d"))
    total = diagonal.join(hg.vertices, "v").agg(F.sum(F.col("d") / F.col("deg")).alias("diagonal"))
    return total.join(hncut_trace(hg, assign), how="cross").select((F.col("diagonal") - F.col("trace")).alias("objective"))


def cluster_sizes(assign: DataFrame) -> DataFrame:
    return assign.groupBy("c").agg(F.count(F.lit(1)).alias("n"))


def cut_value(hg: Hypergraph, assign: DataFrame) -> float:
    """The normalized cut as a number."""
    value = hncut(hg, assign).first()["hncut"]
    return 0.0 if value is None else float(value)
