"""Hyperedges, degrees and memberships of streams."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from hyperclust.hypergraph import Hypergraph
from hyperclust.operators.kernel import kernel_refine


def window_edges(events: DataFrame, user: str, ts: str, node: str, size: str, slide: str | None = None, late: str = "0 seconds") -> DataFrame:
    """``(start, user, members)`` per user and time window; the watermark drops what comes later than ``late``."""
    span = F.window(ts, size, slide) if slide else F.window(ts, size)
    marked = events.withWatermark(ts, late) if events.isStreaming else events
    return marked.groupBy(span.alias("w"), user).agg(F.collect_set(node).alias("members")).select(F.col("w.start").alias("start"), user, "members")


def session_edges(events: DataFrame, user: str, ts: str, node: str, gap: str, late: str = "0 seconds") -> DataFrame:
    """``(start, user, members)`` per session: events of a user with pauses below ``gap``."""
    marked = events.withWatermark(ts, late) if events.isStreaming else events
    return marked.groupBy(F.session_window(ts, gap).alias("w"), user).agg(F.collect_set(node).alias("members")).select(F.col("w.start").alias("start"), user, "members")


def distinct_incidence(rows: DataFrame, edge: str, node: str, ts: str, late: str) -> DataFrame:
    """Incidences once each, within the watermark's reach."""
    if rows.isStreaming:
        return rows.withWatermark(ts, late).dropDuplicatesWithinWatermark([edge, node])
    return rows.dropDuplicates([edge, node])


def running_degrees(incidence: DataFrame, node: str) -> DataFrame:
    """Degrees so far, for update mode."""
    return incidence.groupBy(node).agg(F.count(F.lit(1)).alias("deg"))


def with_assignment(incidence: DataFrame, assign: DataFrame, node: str) -> DataFrame:
    """Stream-static join with the present clusters; a new node has none."""
    return incidence.join(assign.select(F.col("v").alias(node), "c"), node, "left")


def edge_spread(rows: DataFrame, edge: str = "e", cluster: str = "c") -> DataFrame:
    """``(e, size, clusters)`` kept as state: how many members and clusters an edge has seen so far.

    Rows need ``edge`` and ``cluster``; a null cluster counts as -1.
    """

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        size, seen = state.get if state.exists else (0, "")
        clusters = set(filter(None, seen.split(",")))
        for batch in batches:
            size += len(batch)
            clusters |= {str(int(c)) for c in batch[cluster].fillna(-1)}
        state.update((size, ",".join(sorted(clusters))))
        yield pd.DataFrame({"e": [key[0]], "size": [size], "clusters": [len(clusters)]})

    return rows.groupBy(edge).applyInPandasWithState(update, "e long, size long, clusters long", "size long, seen string", "update", GroupStateTimeout.NoTimeout)


def refresh(assign: DataFrame, k: int, steps: int = 2):
    """A ``foreachBatch`` function that refines the partition on each batch's hypergraph of ``(e, v)`` rows.

    The last partition is in its ``assign`` attribute; vertices not met before start by hash.
    """

    def step(batch: DataFrame, number: int) -> None:
        hg = Hypergraph.from_incidence(batch, "e", "v").saved("batch")
        start = hg.vertices.select("v").join(step.assign, "v", "left").select("v", F.coalesce("c", F.pmod(F.xxhash64("v"), F.lit(k)).cast("int")).alias("c"))
        new = kernel_refine(hg, start, max_iter=steps).assign
        old = step.assign.join(new.select("v"), "v", "left_anti")
        step.assign = old.unionByName(new)

    step.assign = assign.select("v", "c")
    return step
