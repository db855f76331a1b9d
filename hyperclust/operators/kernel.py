"""Weighted kernel K-Means: the hypergraph form and the general one."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperclust.functions.sums import RowSums, each, ones
from hyperclust.hypergraph import Hypergraph
from hyperclust.operators.cut import cluster_stats, edge_cluster_counts
from hyperclust.plans.materialize import cut, made, remove


@dataclass
class RefineResult:
    """Assignment, its normalized cut and the trace of ``(step, hncut, moved)``."""

    assign: DataFrame
    hncut: float
    history: list[tuple[int, float, int]] = field(default_factory=list)


def links(hg: Hypergraph, counts: DataFrame) -> DataFrame:
    """``(v, c, link)``: a vertex's relation to each cluster it shares an edge with."""
    shares = counts.select("e", "c", (F.col("f") * F.col("cnt") / F.col("size")).alias("share"))
    return hg.incidence.join(shares, "e").groupBy("v", "c").agg(F.sum(F.col("a") * F.col("share")).alias("link"))


def _ranked(dist: Column, digits: int | None) -> Column:
    """What distances are compared by: themselves, or whole units of the last of ``digits`` decimals."""
    return dist if digits is None else F.round(dist * F.lit(10.0**digits))


def cut_distance(hg: Hypergraph, assign: DataFrame, counts: DataFrame | None = None, stats: DataFrame | None = None, digits: int | None = None) -> DataFrame:
    """``(v, c, dist)`` to each linked cluster, and to the nearest of the others.

    The distance leaves out the part that is the same for all clusters of a
    vertex.  A cluster without a shared edge has distance within / vol**2, so
    only the least of those can win; it comes from the table of clusters.  With
    ``digits`` the others are compared as rounded, the least number of equals.
    """
    counts = edge_cluster_counts(hg, assign) if counts is None else counts
    stats = (cluster_stats(hg, assign, counts) if stats is None else stats).select("c", "within", "vol")
    linked = links(hg, counts).join(F.broadcast(stats), "c").join(hg.vertices, "v")
    linked = linked.select("v", "c", (F.col("within") / (F.col("vol") * F.col("vol")) - 2 * F.col("link") / (F.col("deg") * F.col("vol"))).alias("dist"))
    alone = F.col("within") / (F.col("vol") * F.col("vol"))
    ranked = stats.agg(F.sort_array(F.collect_list(F.struct(_ranked(alone, digits).alias("rank"), "c", alone.alias("dist")))).alias("rest"))
    seen = linked.groupBy("v").agg(F.collect_set("c").alias("seen"))
    # one row of k pairs beside each vertex
    other = seen.join(F.broadcast(ranked), how="cross").select("v", F.filter("rest", lambda x: ~F.array_contains("seen", x["c"])).alias("o"))
    other = other.select("v", F.get("o", F.lit(0)).alias("o")).where("o is not null").select("v", F.col("o.c").alias("c"), F.col("o.dist").alias("dist"))
    return linked.unionByName(other)


def _nearest(distances: DataFrame, digits: int | None = None) -> DataFrame:
    """The nearest cluster of each vertex, the least number of equals; ``digits`` rounds the distances first."""
    return distances.groupBy("v").agg(F.min(F.struct(_ranked(F.col("dist"), digits).alias("rank"), "c")).alias("best")).select("v", F.col("best.c").alias("c"))


def kernel_step(
    hg: Hypergraph, assign: DataFrame, self_link: str = "keep", counts: DataFrame | None = None, stats: DataFrame | None = None, digits: int | None = None,
) -> DataFrame:
    """One batch step: every vertex goes to its nearest cluster.

    ``self_link="drop"`` takes a vertex's relation to itself out of its link to
    its own cluster; the objective may then rise.  ``counts`` and ``stats`` of
    ``assign`` are made here unless they are given.  With ``digits`` distances
    that agree to so many decimals are equal, and the least number wins.
    """
    counts = edge_cluster_counts(hg, assign) if counts is None else counts
    stats = cluster_stats(hg, assign, counts) if stats is None else stats
    distances = cut_distance(hg, assign, counts, stats, digits)
    if self_link == "drop":
        own = hg.incidence.join(hg.edges, "e").groupBy("v").agg(F.sum(F.col("f") * F.col("a") * F.col("a") / F.col("size")).alias("own"))
        held = stats.select(F.col("c").alias("mine"), F.col("vol").alias("held"))
        extra = assign.select("v", F.col("c").alias("mine")).join(own, "v").join(hg.vertices, "v").join(F.broadcast(held), "mine")
        extra = extra.select("v", F.col("mine").alias("c"), (2 * F.col("own") / (F.col("deg") * F.col("held"))).alias("less"))
        distances = distances.join(extra, ["v", "c"], "left").select("v", "c", (F.col("dist") + F.coalesce("less", F.lit(0.0))).alias("dist"))
    elif self_link != "keep":
        raise ValueError(f"unknown self_link {self_link!r}")
    return _nearest(distances, digits)


#: Incidences that the driver takes at a time: 24 bytes each.
_SLICE = 4_000_000


def numbered(ids: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """The places of keys in the sorted ``ids`` that hold them all; by a table where the ids lie close."""
    if len(ids) and int(ids[-1]) - int(ids[0]) < 4 * len(ids):
        place = np.zeros(int(ids[-1]) - int(ids[0]) + 1, np.int32)
        place[ids - ids[0]] = np.arange(len(ids))
        return place[keys - ids[0]]
    parts = each(lambda part: np.searchsorted(ids, part).astype(np.int32), np.array_split(keys, max(1, len(keys) // 500_000)))
    return np.concatenate(parts)


@dataclass
class TaskGraph:
    """A hypergraph in arrays, for refinement where a distributed step would cost more than its work.

    Vertices and edges are numbered in the order of their ids.
    """

    ids: np.ndarray
    deg: np.ndarray
    v: np.ndarray
    e: np.ndarray
    a: np.ndarray
    f: np.ndarray
    size: np.ndarray

    @classmethod
    def of(cls, hg: Hypergraph, most: int) -> TaskGraph | None:
        """The arrays, or nothing if there are more than ``most`` incidences: they are counted first.

        Incidences come a range of edges at a time and are kept by their places,
        in the order of edge and vertex.
        """
        n = hg.incidence.count()
        if n > most:
            return None
        edges, vertices = hg.edges.select("e", "f", "size").toArrow(), hg.vertices.select("v", "deg").toArrow()
        e, ids = edges.column("e").to_numpy(), vertices.column("v").to_numpy()
        order, by = np.argsort(e), np.argsort(ids)
        e, ids = e[order], ids[by]
        size = edges.column("size").to_numpy()[order]
        # a merged edge has fewer members than its size
        borders = np.searchsorted(np.cumsum(size), np.arange(_SLICE, size.sum(), _SLICE)) + 1 if n > _SLICE else []
        borders = [b for b in np.unique(borders).astype(int).tolist() if b < len(e)]
        parts: list[tuple[np.ndarray, ...]] = [(np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0))]
        for low, high in zip([0, *borders], [*borders, len(e)], strict=True):
            rows = hg.incidence.select("e", "v", "a")
            if borders:
                rows = rows.where((F.col("e") >= int(e[low])) & (F.col("e") <= int(e[high - 1])))
            rows = rows.toArrow()
            at, v, a = numbered(e, rows.column("e").to_numpy()), numbered(ids, rows.column("v").to_numpy()), rows.column("a").to_numpy()
            place = np.argsort(at * np.int64(max(len(ids), 1)) + v)
            parts.append((v[place], at[place], ones(len(a)) if (a == 1).all() else a[place]))
        plain = not any(any(part[2].strides) for part in parts[1:])
        a = ones(sum(len(part[2]) for part in parts)) if plain else np.concatenate([part[2] for part in parts])
        return cls(
            ids, vertices.column("deg").to_numpy()[by], np.concatenate([part[0] for part in parts]), np.concatenate([part[1] for part in parts]),
            a, edges.column("f").to_numpy()[order], size,
        )

    @cached_property
    def by_edge(self) -> RowSums:
        return RowSums(self.e, self.v, self.a, len(self.f))

    @cached_property
    def by_vertex(self) -> RowSums:
        return RowSums(self.v, self.e, self.a, len(self.ids))

    def forget(self) -> None:
        """Drop what was made for sums over edges and vertices."""
        for name in ("by_edge", "by_vertex"):
            self.__dict__.pop(name, None)

    def counts(self, c: np.ndarray, k: int) -> np.ndarray:
        """Members of each cluster in each edge."""
        return self.by_edge.times(np.equal.outer(c, np.arange(k)).astype(float))

    def stats(self, c: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Weight within and volume of each cluster."""
        k, share = counts.shape[1], self.f / self.size
        return np.array([float((counts[:, g] ** 2 * share).sum()) for g in range(k)]), np.bincount(c, self.deg, k)

    def value(self, c: np.ndarray, k: int, counts: np.ndarray | None = None) -> float:
        """The normalized cut, with 1 for each cluster that is lost."""
        within, vol = self.stats(c, self.counts(c, k) if counts is None else counts)
        there = vol > 0
        return float(((vol - within)[there] / vol[there]).sum()) + k - int(there.sum())

    def step(self, c: np.ndarray, k: int, self_link: str, counts: np.ndarray | None = None) -> np.ndarray:
        """The nearest cluster of each vertex, the least number of equals."""
        counts = self.counts(c, k) if counts is None else counts
        within, vol = self.stats(c, counts)
        there = np.flatnonzero(vol > 0)
        share, best, out = self.f / self.size, np.full(len(c), np.inf), np.zeros(len(c), np.int64)
        own = np.bincount(self.v, share[self.e] * self.a * self.a, len(c)) if self_link == "drop" else None
        links = self.by_vertex.times(counts * share[:, None])
        for g in there.tolist():
            link = links[:, g]
            if own is not None:
                link = link - np.where(c == g, own, 0)
            distance = within[g] / vol[g] ** 2 - 2 * link / (self.deg * vol[g])
            nearer = distance < best
            best[nearer], out[nearer] = distance[nearer], g
        return out


def refine_arrays(
    graph: TaskGraph, now: np.ndarray, k: int, tol: float = 1e-4, max_iter: int = 20, self_link: str = "keep", moved_share: float = 0.0,
) -> tuple[np.ndarray, float, list[tuple[int, float, int]]]:
    """The steps of ``kernel_refine`` on arrays: the best labels met, their value and the trace."""
    counts = graph.counts(now, k)
    value = graph.value(now, k, counts)
    best, lowest, history = now, value, [(0, value, 0)]
    for step in range(1, max_iter + 1):
        after = graph.step(now, k, self_link, counts)
        counts = graph.counts(after, k)
        moved, new = int((after != now).sum()), graph.value(after, k, counts)
        history.append((step, new, moved))
        if new < lowest:
            best, lowest = after, new
        if moved == 0 or abs(value - new) <= tol * max(abs(value), 1e-12) or moved < moved_share * len(now):
            break
        now, value = after, new
    return best, lowest, history


def _refine_in_task(graph: TaskGraph, assign: DataFrame, tol: float, max_iter: int, self_link: str, moved_share: float, k: int | None) -> RefineResult:
    given = assign.select("v", F.col("c").cast("long").alias("c")).toArrow()
    order = np.argsort(given.column("v").to_numpy())
    held = np.isin(given.column("v").to_numpy()[order], graph.ids)
    names, now = np.unique(given.column("c").to_numpy()[order][held], return_inverse=True)
    best, lowest, history = refine_arrays(graph, now, max(len(names), k or 0), tol, max_iter, self_link, moved_share)
    rows = pa.table({"v": pa.array(graph.ids, pa.int64()), "c": pa.array(names[best], pa.int32())})
    return RefineResult(assign.sparkSession.createDataFrame(rows), lowest, history)


def kernel_refine(
    hg: Hypergraph, assign: DataFrame, tol: float = 1e-4, max_iter: int = 20, self_link: str = "keep", moved_share: float = 0.0, k: int | None = None,
    graph: TaskGraph | None = None,
) -> RefineResult:
    """Batch steps until the objective changes by less than ``tol`` of itself.

    With the vertex's own link kept the objective cannot rise; the best
    partition met is returned in any case.  A cluster that is lost counts as a
    cut of 1, as in the trace form: without that, one cluster for all would win.
    ``k`` is the number of clusters asked for, by default that of the start.
    Each step and its counts are written to the shared folder once; the driver
    sees k rows and a number a step.  With ``graph`` the same steps run on its
    arrays.
    """
    if graph is not None:
        return _refine_in_task(graph, assign, tol, max_iter, self_link, moved_share, k)
    spark = assign.sparkSession
    now, last = cut(assign.select("v", "c"), "assign"), made()[-1]
    k = now.select("c").distinct().count() if k is None else k
    counts, stats, value = _stats(hg, now, k)
    best, lowest, kept, history = now, value, last, [(0, value, 0)]
    total = now.count() if moved_share else 0
    for step in range(1, max_iter + 1):
        moves = kernel_step(hg, now, self_link, counts[0], stats).join(now.select("v", F.col("c").alias("was")), "v")
        after, path = cut(moves, "assign"), made()[-1]
        moved = after.where("c <> was").count()
        after = after.select("v", "c")
        new_counts, new_stats, new = _stats(hg, after, k)
        remove(spark, [counts[1]])
        history.append((step, new, moved))
        done = moved == 0 or abs(value - new) <= tol * max(abs(value), 1e-12) or moved < moved_share * total
        old = {last, kept, path}
        if new < lowest:
            best, lowest, kept = after, new, path
        remove(spark, [p for p in old if p not in (kept, path)])
        now, value, counts, stats, last = after, new, new_counts, new_stats, path
        if done:
            break
    remove(spark, [counts[1], *({last} - {kept})])
    return RefineResult(best, lowest, history)


def _stats(hg: Hypergraph, assign: DataFrame, k: int) -> tuple[tuple[DataFrame, str], DataFrame, float]:
    """Counts of a partition as a written table with its path, its clusters, and the value: one aggregate over the counts."""
    counts = cut(edge_cluster_counts(hg, assign), "counts")
    rows = cluster_stats(hg, assign, counts).collect()  # k rows
    stats = assign.sparkSession.createDataFrame(rows, "c int, hcut double, within double, vol double")
    return (counts, made()[-1]), stats, sum(r["hcut"] / r["vol"] for r in rows) + max(0, k - len(rows))


def init_assign(vertices: DataFrame, k: int, how: str = "hash", seed: int = 0) -> DataFrame:
    """A first partition: ``modulo`` of the id, or ``hash`` of seed and id by md5 (alike in other engines)."""
    if how == "modulo":
        return vertices.select("v", F.pmod("v", F.lit(k)).cast("int").alias("c"))
    if how in ("hash", "random"):
        digest = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("v").cast("string")).cast("binary")), 1, 8), 16, 10).cast("long")
        return vertices.select("v", F.pmod(digest, F.lit(k)).cast("int").alias("c"))
    raise ValueError(f"unknown start {how!r}")


def weighted_kernel_kmeans(kernel: DataFrame, weights: DataFrame, assign: DataFrame, tol: float = 1e-4, max_iter: int = 20) -> RefineResult:
    """Kernel K-Means with any weights ``(v, w)`` and any kernel ``(i, j, w)``.

    The kernel is a table of entries; a step joins it once.  The objective is
    the weighted distance of all points to their means.
    """
    kernel, weights = cut(kernel, "kernel"), cut(weights.select("v", F.col("w").alias("pi")), "weights")
    now = cut(assign.select("v", "c"), "assign")
    best, history, value = RefineResult(now, float("inf")), [], float("inf")
    for step in range(max_iter + 1):
        held = weights.join(now, "v")
        mass = held.groupBy("c").agg(F.sum("pi").alias("s"))
        to = kernel.join(held.select(F.col("v").alias("j"), "c", "pi"), "j").groupBy("i", "c").agg(F.sum(F.col("w") * F.col("pi")).alias("t"))
        inner = to.join(held.select(F.col("v").alias("i"), F.col("c").alias("mine"), "pi"), "i").where("c = mine").groupBy("c").agg(F.sum(F.col("pi") * F.col("t")).alias("q"))
        clusters = cut(mass.join(inner, "c", "left").select("c", "s", F.coalesce("q", F.lit(0.0)).alias("q")), "kernel-clusters")
        diagonal = kernel.where("i = j").join(weights.withColumnRenamed("v", "i"), "i").agg(F.coalesce(F.sum(F.col("w") * F.col("pi")), F.lit(0.0)).alias("d")).first()["d"]
        new = float(diagonal) - float(clusters.agg(F.sum(F.col("q") / F.col("s")).alias("x")).first()["x"] or 0.0)
        history.append((step, new, 0))
        if new < best.hncut:
            best = RefineResult(now, new)
        if step == max_iter or value - new <= tol * max(abs(value), 1e-12) if value != float("inf") else False:
            break
        value = new
        grid = weights.select("v").join(F.broadcast(clusters), how="cross")  # k rows beside each vertex
        distances = grid.join(to.withColumnRenamed("i", "v"), ["v", "c"], "left").select(
            "v", "c", (F.col("q") / (F.col("s") * F.col("s")) - 2 * F.coalesce("t", F.lit(0.0)) / F.col("s")).alias("dist")
        )
        now = cut(_nearest(distances), "assign")
    best.history = history
    return best
