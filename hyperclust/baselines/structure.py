"""Comparison methods that see the hypergraph alone."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperclust.hypergraph import Hypergraph
from hyperclust.operators.arrays import coarsen_arrays, relation_of, spectral_base
from hyperclust.operators.base import DRIVER_VERTICES, base_partition, dense_relation, spectral_partition
from hyperclust.operators.coarsen import PAIR_CAP, coarsen, project
from hyperclust.operators.cut import edge_cluster_counts
from hyperclust.operators.kernel import init_assign, links
from hyperclust.operators.multilevel import TASK_INCIDENCES, array_graph
from hyperclust.plans.materialize import cut


def spectral_hypergraph(hg: Hypergraph, k: int, iters: int = 30, seed: int = 0) -> DataFrame:
    """Top eigenvectors of the scaled relation, then K-Means on their rows."""
    return spectral_partition(hg, k, iters, seed)


def _bisect(relation: np.ndarray, weight: np.ndarray, at: np.ndarray, k: int, first: int, out: np.ndarray) -> None:
    if k == 1 or len(at) <= 1:
        out[at] = first
        return
    part = relation[np.ix_(at, at)]
    deg = np.maximum(part.sum(1), 1e-12)
    order = np.argsort(np.linalg.eigh(part / np.sqrt(np.outer(deg, deg)))[1][:, -2] / np.sqrt(deg), kind="stable")
    half = k // 2
    split = int(np.searchsorted(np.cumsum(weight[at][order]), weight[at].sum() * half / k)) + 1
    split = min(max(split, 1), len(at) - 1)
    _bisect(relation, weight, at[order[:split]], half, first, out)
    _bisect(relation, weight, at[order[split:]], k - half, first + half, out)


def even_sizes(hg: Hypergraph, assign: DataFrame, k: int, ub: float) -> DataFrame:
    """Move the least attached vertices of full clusters into clusters with room."""
    n = hg.vertices.count()
    most = int(np.floor(n / k * (1 + ub / 100))) if n / k * ub / 100 >= 1 else -(-n // k)
    own = links(hg, edge_cluster_counts(hg, assign)).join(assign, ["v", "c"])
    place = F.row_number().over(Window.partitionBy("c").orderBy(F.col("link").desc(), "v"))
    ranked = cut(own.withColumn("place", place), "ranked")
    held = {r["c"]: r["n"] for r in assign.groupBy("c").agg(F.count(F.lit(1)).alias("n")).collect()}
    # free places in arrays: there may be as many as vertices
    room = np.repeat(np.arange(k, dtype=np.int32), [max(0, most - held.get(c, 0)) for c in range(k)])
    over = ranked.where(F.col("place") > most).select("v", (F.row_number().over(Window.orderBy("v")) - 1).alias("at"))
    spots = hg.vertices.sparkSession.createDataFrame(pa.table({"at": pa.array(np.arange(len(room), dtype=np.int32)), "to": pa.array(room)}))
    moved = over.join(spots, "at").select("v", F.col("to").alias("c"))
    return ranked.where(F.col("place") <= most).select("v", "c").unionByName(moved)


def _bisected(relation: np.ndarray, k: int) -> np.ndarray:
    np.fill_diagonal(relation, 0)
    labels = np.zeros(len(relation), int)
    _bisect(relation, np.ones(len(relation)), np.arange(len(relation)), k, 0, labels)
    return labels


def _bisected_parts(hg: Hypergraph, k: int, task_incidences: int, seed: int = 0) -> DataFrame:
    """Coarsening, bisection of the coarsest level and projection: on arrays if ``multilevel_cut`` would run on them too.

    Heavy matchings can stall, or leave many vertices without a partner: a
    coarsest level too large for a dense relation is parted by the spectral base.
    """
    spark, graph = hg.vertices.sparkSession, array_graph(hg, task_incidences, PAIR_CAP)
    if graph is not None:
        steps = coarsen_arrays(graph, k, matching="heavy", stop="absolute", absolute=400)
        last = steps[-1].graph
        labels = _bisected(relation_of(last), k) if len(last.ids) <= DRIVER_VERTICES else spectral_base(last, k, seed)
        for step in steps[:0:-1]:
            labels = labels[step.onto]
        return spark.createDataFrame(pa.table({"v": pa.array(graph.ids, pa.int64()), "c": pa.array(labels, pa.int32())}))
    levels = coarsen(hg, k, matching="heavy", stop="absolute", absolute=400, ready=True)
    if levels[-1].n <= DRIVER_VERTICES:
        ids, _, relation = dense_relation(levels[-1].hg)
        assign = spark.createDataFrame([(int(v), int(c)) for v, c in zip(ids, _bisected(relation, k), strict=True)], "v long, c int")
    else:
        assign = base_partition(levels[-1].hg, k, "spectral", seed)
    for level in levels[:0:-1]:
        assign = project(assign, level.to)
    return assign


def balanced_multilevel(
    hg: Hypergraph, k: int, ub: float = 1.0, seed: int = 0, rounds: int = 5, task_incidences: int = TASK_INCIDENCES, ready: bool = False,
) -> DataFrame:
    """Near-equal parts with few cut edges: coarsen, bisect recursively, project, then swap.

    A round of swaps takes, for each pair of clusters, equally many vertices in
    both directions, those that gain most; sizes stay within ``ub`` percent.
    """
    base = hg if ready else hg.saved("level0")
    assign = cut(even_sizes(base, cut(_bisected_parts(base, k, task_incidences, seed), "bisected"), k, ub), "balanced")
    for _ in range(rounds):
        pull = links(base, edge_cluster_counts(base, assign))
        own = pull.join(assign, ["v", "c"]).select("v", F.col("c").alias("mine"), F.col("link").alias("have"))
        gain = pull.join(own, "v").where("c <> mine").select("v", "mine", "c", (F.col("link") - F.col("have")).alias("gain"))
        best = gain.groupBy("v").agg(F.max(F.struct("gain", (-F.col("c")).alias("o"), "c", "mine")).alias("b")).select("v", "b.gain", "b.c", "b.mine").where("gain > 0")
        ranked = cut(best.withColumn("place", F.row_number().over(Window.partitionBy("mine", "c").orderBy(F.col("gain").desc(), "v"))), "swaps")
        flow = ranked.groupBy("mine", "c").agg(F.count(F.lit(1)).alias("n"))
        back = flow.select(F.col("c").alias("mine"), F.col("mine").alias("c"), F.col("n").alias("m"))
        chosen = ranked.join(F.broadcast(flow.join(back, ["mine", "c"])), ["mine", "c"]).where("place <= least(n, m)").select("v", F.col("c").alias("to"))
        if chosen.isEmpty():
            break
        assign = cut(assign.join(chosen, "v", "left").select("v", F.coalesce("to", "c").cast("int").alias("c")), "balanced")
    return assign


def large_edge_cluster(hg: Hypergraph, k: int, iters: int = 10, edge_size: int = 20, seed: int = 0) -> DataFrame:
    """Sample large groups around the present clusters, gather every vertex's link to them, cluster the links.

    Each iteration draws ``edge_size`` vertices of each cluster by seeded hash;
    their links to all vertices, one product along the incidences, become k more
    columns of an accumulated graph whose parts are the next clusters.
    """
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    hg = hg.saved("large")
    assign = cut(init_assign(hg.vertices, k, "hash", seed), "large-assign")
    gathered: DataFrame | None = None
    for step in range(iters):
        place = F.row_number().over(Window.partitionBy("c").orderBy(F.xxhash64(F.lit(seed), F.lit(step), "v")))
        drawn = assign.withColumn("place", place).where(F.col("place") <= edge_size).select("v", "c")
        marks = F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.when(i == F.col("c"), 1.0).otherwise(0.0))
        factor = hg.vertices.join(drawn, "v", "left").select("v", F.when(F.col("c").isNull(), F.array(*[F.lit(0.0)] * k)).otherwise(marks).alias("h"))
        new = hg.apply(factor, k, "half").select("v", F.col("h").alias("g"))
        gathered = cut(new.select("v", F.col("g").alias("h")) if gathered is None else gathered.join(new, "v").select("v", F.concat("h", "g").alias("h")), "gathered")
        norm = F.sqrt(F.aggregate("h", F.lit(0.0), lambda a, x: a + x * x))
        rows = gathered.select("v", array_to_vector(F.transform("h", lambda x: x / F.greatest(norm, F.lit(1e-12)))).alias("features"))
        model = KMeans(k=k, seed=seed + step, maxIter=15).fit(rows)
        assign = cut(model.transform(rows).select("v", F.col("prediction").cast("int").alias("c")), "large-assign")
    return assign
