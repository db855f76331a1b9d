"""Multilevel clustering by the normalized cut: coarsen, cluster, refine."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from hyperclust.functions.sums import room
from hyperclust.hypergraph import Hypergraph
from hyperclust.operators.arrays import coarsen_arrays, member_pairs, spectral_base, uncoarsen_arrays
from hyperclust.operators.base import base_partition
from hyperclust.operators.coarsen import PAIR_CAP, Level, coarsen, project
from hyperclust.operators.kernel import TaskGraph, init_assign, kernel_refine

#: Incidences up to which a level is refined in arrays: 16 bytes each, and as many again for each level and while it is refined.
TASK_INCIDENCES = 40_000_000
#: Pairs of members up to which all levels are made in arrays.
TASK_MEMBER_PAIRS = 120_000_000
#: Bytes at the driver that all levels take at most, for each incidence and each pair; twice as many must be free.
LEVEL_BYTES, PAIR_BYTES = 100, 40


@dataclass
class ClusterResult:
    """``assign(v, c)``, its normalized cut and one trace row a level: (level, vertices, before, after)."""

    assign: DataFrame
    hncut: float
    trace: list[tuple[int, int, float, float]] = field(default_factory=list)


def uncoarsen(levels: list[Level], assign: DataFrame, k: int, tol: float = 1e-4, max_iter: int = 20, escape: int = 3, task_incidences: int = TASK_INCIDENCES) -> ClusterResult:
    """Refine at the coarsest level, then project and refine down to the given hypergraph.

    A level at which next to no vertex moves any more is tried again for a few
    steps with each vertex's link to itself left out; the better partition stays.
    Levels of at most ``task_incidences`` incidences are refined by the same
    steps on arrays, larger ones by distributed steps; 0 distributes all.
    """
    trace: list[tuple[int, int, float, float]] = []
    result = None
    for depth in range(len(levels) - 1, -1, -1):
        level = levels[depth]
        if depth < len(levels) - 1:
            assign = project(assign, levels[depth + 1].to)
        graph = TaskGraph.of(level.hg, task_incidences) if task_incidences else None
        result = kernel_refine(level.hg, assign, tol, max_iter, k=k, graph=graph)
        before = result.history[0][1]
        if escape and result.history[-1][2] <= max(1, 0.001 * level.n):
            freed = kernel_refine(level.hg, result.assign, tol, escape, self_link="drop", k=k, graph=graph)
            if freed.hncut < result.hncut:
                result = kernel_refine(level.hg, freed.assign, tol, max_iter, k=k, graph=graph)
        assign = result.assign
        trace.append((depth, level.n, before, result.hncut))
    return ClusterResult(assign, result.hncut, trace)


def array_graph(hg: Hypergraph, most: int, cap: int | None) -> TaskGraph | None:
    """The arrays of a hypergraph that is small enough for all levels to be made on them, or nothing."""
    graph = TaskGraph.of(hg, most) if most else None
    if graph is None or not len(graph.ids):
        return None
    pairs, largest = member_pairs(graph)
    fits = pairs <= TASK_MEMBER_PAIRS and 2 * (LEVEL_BYTES * len(graph.v) + PAIR_BYTES * pairs) <= room()
    return graph if fits and (cap is None or largest <= cap) else None


def multilevel_cut(
    hg: Hypergraph, k: int, ratio: float = 0.1, base: str = "spectral", tol: float = 1e-4, max_iter: int = 20, seed: int = 0,
    matching: str = "hncut", stop: str = "ratio", absolute: int = 2000, max_levels: int = 30, driver_pairs: int = 0, cap: int | None = PAIR_CAP,
    task_incidences: int = TASK_INCIDENCES, ready: bool = False,
) -> ClusterResult:
    """Cluster the vertices; ``hg.dual()`` clusters the edges.

    ``max_levels=0`` gives the single-level method: refinement from a hashed
    start.  ``cap`` bounds the pairs that coarsening makes from one edge; None
    makes all of them.  A hypergraph of at most ``task_incidences`` incidences
    and ``TASK_MEMBER_PAIRS`` pairs of members, none of its edges above ``cap``,
    goes through the same steps on arrays; any other is coarsened by the engine.
    ``ready`` tells that the hypergraph is read from written tables.
    """
    if max_levels == 0:
        hg = hg if ready else hg.saved("single")
        graph = TaskGraph.of(hg, task_incidences) if task_incidences else None
        found = kernel_refine(hg, init_assign(hg.vertices, k, "hash", seed), tol, max_iter, k=k, graph=graph)
        return ClusterResult(found.assign, found.hncut, [(0, hg.vertices.count(), found.history[0][1], found.hncut)])
    hg = hg if ready else hg.saved("level0")
    graph = array_graph(hg, task_incidences, cap) if base == "spectral" and matching in ("hncut", "heavy") and not driver_pairs else None
    if graph is not None:
        steps = coarsen_arrays(graph, k, ratio, max_levels, matching, stop, absolute)
        labels, value, trace = uncoarsen_arrays(steps, spectral_base(steps[-1].graph, k, seed), k, tol, max_iter)
        rows = pa.table({"v": pa.array(graph.ids, pa.int64()), "c": pa.array(labels.astype(np.int32))})
        return ClusterResult(hg.vertices.sparkSession.createDataFrame(rows), value, trace)
    levels = coarsen(hg, k, ratio, max_levels, matching, stop, absolute, driver_pairs, cap=cap, ready=True)
    return uncoarsen(levels, base_partition(levels[-1].hg, k, base, seed), k, tol, max_iter, task_incidences=task_incidences)
