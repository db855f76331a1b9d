"""Coarsening: scores of vertex pairs, matchings and contraction."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperclust.hypergraph import Hypergraph
from hyperclust.plans.materialize import cut

#: Pairs made from one edge are bounded: larger edges are dealt into groups.
PAIR_CAP = 256


#: Scored pairs up to which a matching runs on arrays: 4 million rows take about 100 MB.
TASK_PAIRS = 4_000_000


@dataclass(frozen=True)
class Level:
    """A hypergraph of the hierarchy and the map ``(v, sv)`` from the level below it."""

    hg: Hypergraph
    to: DataFrame | None
    n: int


def merge_scores(hg: Hypergraph, how: str = "hncut", cap: int | None = PAIR_CAP) -> DataFrame:
    """``(i, j, score)``: the normalized cut between two vertices that share an edge.

    ``hncut`` adds the shared weight over either degree; ``heavy`` is the shared
    weight alone; ``random`` a hash of the pair, the same in both directions.
    """
    pairs = hg.vertex_relation(diag=False, cap=cap)
    if how == "heavy":
        return pairs.select("i", "j", F.col("w").alias("score"))
    if how == "random":
        return pairs.select("i", "j", F.pmod(F.xxhash64(F.least("i", "j"), F.greatest("i", "j")), F.lit(1 << 40)).cast("double").alias("score"))
    if how != "hncut":
        raise ValueError(f"unknown matching {how!r}")
    deg = hg.vertices
    left, right = deg.select(F.col("v").alias("i"), F.col("deg").alias("d_i")), deg.select(F.col("v").alias("j"), F.col("deg").alias("d_j"))
    return pairs.join(left, "i").join(right, "j").select("i", "j", (F.col("w") * (1 / F.col("d_i") + 1 / F.col("d_j"))).alias("score"))


def best_neighbour(scores: DataFrame) -> DataFrame:
    """``(i, j)``: for each vertex its best partner, the least id of equals."""
    best = scores.groupBy("i").agg(F.max(F.struct("score", (-F.col("j")).alias("order"))).alias("top"))
    return best.select("i", (-F.col("top.order")).alias("j"))


def mutual_pairs(scores: DataFrame) -> DataFrame:
    """``(v, mate)`` with v < mate, for vertices that are each other's best partner."""
    best = best_neighbour(scores)
    back = best.select(F.col("i").alias("j"), F.col("j").alias("i"))
    return best.join(back, ["i", "j"]).where("i < j").select(F.col("i").alias("v"), F.col("j").alias("mate"))


def _match_in_task(scores: DataFrame, max_rounds: int, least_share: float) -> DataFrame:
    """The rounds of ``match_rounds`` on arrays: pairs are sorted once, the best partner left is the first."""
    table = scores.select("i", "j", "score").toArrow()
    ids = np.unique(np.concatenate([table.column(x).to_numpy() for x in ("i", "j")]))
    i, j = (np.searchsorted(ids, table.column(x).to_numpy()) for x in ("i", "j"))
    order = np.lexsort((j, -table.column("score").to_numpy(), i))
    i, j = i[order], j[order]
    mate, have = np.full(len(ids), -1), 0
    for _ in range(max_rounds):
        first = np.flatnonzero(np.diff(i, prepend=-1))
        best = np.full(len(ids), -1)
        best[i[first]] = j[first]
        v = i[first][i[first] < j[first]]
        v = v[best[best[v]] == v]
        if not len(v):
            break
        mate[v], mate[best[v]] = best[v], v
        have += len(v)
        if len(v) < least_share * have:
            break
        open_ = (mate[i] < 0) & (mate[j] < 0)
        i, j = i[open_], j[open_]
    v = np.flatnonzero(mate > np.arange(len(ids)))
    return scores.sparkSession.createDataFrame(pa.table({"v": pa.array(ids[v], pa.int64()), "mate": pa.array(ids[mate[v]], pa.int64())}))


def match_rounds(scores: DataFrame, max_rounds: int = 12, least_share: float = 0.02, task_pairs: int = 0) -> DataFrame:
    """A matching by rounds of mutual best partners among vertices not yet matched.

    Each round costs two aggregates over the pairs left.  It ends when a round
    adds less than ``least_share`` of all matched so far.  Up to ``task_pairs``
    rows the same rounds run on arrays.
    """
    if task_pairs and scores.count() <= task_pairs:
        return _match_in_task(scores, max_rounds, least_share)
    left = cut(scores, "scores")
    found: DataFrame | None = None
    have = 0
    for _ in range(max_rounds):
        new = cut(mutual_pairs(left), "mates")
        n = new.count()
        if n == 0:
            break
        found = new if found is None else found.unionByName(new)
        have += n
        if n < least_share * have:
            break
        gone = new.select(F.explode(F.array("v", "mate")).alias("x"))
        left = cut(left.join(gone.withColumnRenamed("x", "i"), "i", "left_anti").join(gone.withColumnRenamed("x", "j"), "j", "left_anti"), "scores")
    if found is None:
        return scores.select(F.col("i").alias("v"), F.col("j").alias("mate")).limit(0)
    return found


def match_greedy(scores: DataFrame, order: np.ndarray | None = None, limit: int = 2_000_000) -> DataFrame:
    """The sequential matching on the driver: visit vertices, merge each with its best free partner.

    For at most ``limit`` scored pairs; a larger table is an error, and
    ``match_rounds`` is the way for it.
    """
    if scores.count() > limit:
        raise ValueError("too many pairs for the driver: use match_rounds")
    rows = scores.select("i", "j", "score").toPandas()
    partners: dict[int, list[tuple[float, int]]] = {}
    for i, j, score in rows.itertuples(index=False):
        partners.setdefault(int(i), []).append((-float(score), int(j)))
    taken: set[int] = set()
    pairs = []
    for v in order.tolist() if order is not None else sorted(partners):
        if v in taken:
            continue
        taken.add(v)
        for _, mate in sorted(partners.get(v, ())):
            if mate not in taken:
                taken.add(mate)
                pairs.append((min(v, mate), max(v, mate)))
                break
    return scores.sparkSession.createDataFrame(pairs, "v long, mate long")


def contract(hg: Hypergraph, matching: DataFrame, mode: str = "multiplicity") -> tuple[Hypergraph, DataFrame]:
    """The hypergraph with matched vertices merged, and the map ``(v, sv)``.

    ``multiplicity`` adds the incidences of merged vertices and leaves edge
    sizes, so cuts and volumes of any partition of the new vertices are those of
    its projection.  ``binary`` makes incidences 1 again and drops edges of one vertex.
    """
    mates = matching.select(F.col("mate").alias("v"), F.col("v").alias("sv"))
    to = hg.vertices.select("v").join(mates, "v", "left").select("v", F.coalesce("sv", "v").alias("sv"))
    merged = hg.incidence.join(to, "v").groupBy("e", "sv").agg(F.sum("a").alias("a")).select("e", F.col("sv").alias("v"), "a")
    if mode == "multiplicity":
        return Hypergraph._with_degrees(merged, hg.edges), to
    if mode != "binary":
        raise ValueError(f"unknown mode {mode!r}")
    sizes = merged.groupBy("e").agg(F.count(F.lit(1)).cast("double").alias("size")).where("size >= 2")
    edges = hg.edges.select("e", "f").join(sizes, "e")
    flat = merged.join(edges.select("e"), "e", "left_semi").select("e", "v", F.lit(1.0).alias("a"))
    small = Hypergraph._with_degrees(flat, edges)
    return small, to.join(small.vertices.select(F.col("v").alias("sv")), "sv", "left_semi").select("v", "sv")


def coarsen(
    hg: Hypergraph, k: int, ratio: float = 0.1, max_levels: int = 30, matching: str = "hncut", stop: str = "ratio", absolute: int = 2000,
    driver_pairs: int = 0, mode: str = "multiplicity", cap: int | None = PAIR_CAP, ready: bool = False,
) -> list[Level]:
    """Levels from the given hypergraph to the coarsest one.

    ``stop="ratio"`` ends below ``ratio`` of the first vertex count, ``absolute``
    below that many vertices, ``levels`` after ``max_levels``.  It also ends when
    a level shrinks by less than 5 % or the next could fall below 2k vertices.
    ``ready`` tells that the hypergraph is read from written tables.
    """
    hg = hg if ready else hg.saved("level0")
    levels = [Level(hg, None, hg.vertices.count())]
    target = {"ratio": ratio * levels[0].n, "absolute": absolute, "levels": 0}[stop]
    for depth in range(1, max_levels + 1):
        n = levels[-1].n
        if n < target or n < 4 * k:
            break
        scores = cut(merge_scores(levels[-1].hg, matching, cap), "scores")
        if driver_pairs and scores.count() <= driver_pairs:
            pairs = match_greedy(scores)
        else:
            pairs = match_rounds(scores, task_pairs=TASK_PAIRS)
        small, to = contract(levels[-1].hg, pairs, mode)
        to = cut(to, f"map{depth}")
        small = small.saved(f"level{depth}")
        m = small.vertices.count()
        if m > 0.95 * n:
            break
        levels.append(Level(small, to, m))
    return levels


def project(assign: DataFrame, to: DataFrame) -> DataFrame:
    """A partition of merged vertices, carried to the vertices merged into them."""
    return to.join(assign.select(F.col("v").alias("sv"), "c"), "sv").select("v", "c")
