"""Comparison methods that learn from labels or pairs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperclust.baselines.multiview import as_frame, dense_view, object_ids
from hyperclust.functions.linalg import kmeans_rows
from hyperclust.operators.joint import hard_assign
from hyperclust.operators.views import Relation, degree_scale, unit_columns
from hyperclust.plans.materialize import cut


def label_propagation(relation: Relation, labels: DataFrame, objects: DataFrame, k: int, a: float = 0.99, iters: int = 30, tol: float = 1e-4) -> DataFrame:
    """Fixed point of ``a`` times the relation's mean of neighbours plus the rest of the label; then the greatest."""
    objects = cut(objects.select("v").distinct(), "objects")
    hot = F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.when(i == F.col("c"), 1.0).otherwise(0.0))
    zero = F.array(*[F.lit(0.0)] * k)
    start = cut(objects.join(labels.select("v", "c"), "v", "left").select("v", F.when(F.col("c").isNull(), zero).otherwise(hot).alias("y")), "labels")
    now = start.select("v", F.col("y").alias("h"))
    for _ in range(iters):
        both = start.join(relation.product(now, k), "v", "left").join(now.select("v", F.col("h").alias("old")), "v")
        new = F.zip_with(F.coalesce("s", zero), "y", lambda s, y: a * s + (1 - a) * y)
        after = cut(both.select("v", new.alias("h"), "old"), "spread")
        change = F.aggregate(F.zip_with("h", "old", lambda x, y: F.abs(x - y)), F.lit(0.0), lambda acc, x: acc + x)
        moved = after.agg(F.sum(change).alias("d")).first()["d"] or 0.0
        now = after.select("v", "h")
        if moved < tol:
            break
    return hard_assign(now)


def partition_level(view: DataFrame, labels: DataFrame, objects: DataFrame, k: int, lam: float = 1.0, iters: int = 15, seed: int = 0) -> DataFrame:
    """K-Means on features beside a block of known labels, which only labelled objects have.

    Distances come from sparse products with the centres: a centre is a row of
    sums per feature, and no dense matrix is made.
    """
    unit = cut(unit_columns(view), "unit")
    objects = cut(objects.select("v").distinct(), "objects")
    known = cut(labels.select("v", F.col("c").cast("int").alias("label")), "labels")
    near = F.pmod(F.xxhash64(F.lit(seed), "v"), F.lit(k)).cast("int")
    now = cut(objects.join(known, "v", "left").select("v", F.coalesce("label", near).alias("c")), "parts")
    for _ in range(iters):
        sizes = now.groupBy("c").agg(F.count(F.lit(1)).cast("double").alias("n"))
        centres = unit.join(now, "v").groupBy("feature", "c").agg(F.sum("x").alias("s")).join(F.broadcast(sizes), "c").select("feature", "c", (F.col("s") / F.col("n")).alias("m"))
        centres = cut(centres, "centres")
        size = centres.groupBy("c").agg(F.sum(F.col("m") * F.col("m")).alias("q"))
        side = known.join(now, "v").groupBy("c", "label").agg(F.count(F.lit(1)).alias("hits"))
        total = side.groupBy("c").agg(F.sum("hits").alias("of"))
        mean = side.join(total, "c").select("c", "label", (F.col("hits") / F.col("of")).alias("p"))
        norm = mean.groupBy("c").agg(F.sum(F.col("p") * F.col("p")).alias("pp"))
        grid = objects.join(F.broadcast(size), how="cross")  # k rows beside each object
        dots = unit.join(centres, "feature").groupBy("v", "c").agg(F.sum(F.col("x") * F.col("m")).alias("dot"))
        joined = grid.join(dots, ["v", "c"], "left").join(known, "v", "left").join(F.broadcast(mean), ["c", "label"], "left").join(F.broadcast(norm), "c", "left")
        pull = F.when(F.col("label").isNull() | F.col("pp").isNull(), 0.0).otherwise(lam * (1 + F.col("pp") - 2 * F.coalesce("p", F.lit(0.0))))
        scored = joined.select("v", "c", (F.col("q") - 2 * F.coalesce("dot", F.lit(0.0)) + pull).alias("d"))
        after = cut(scored.groupBy("v").agg(F.min(F.struct("d", "c")).alias("b")).select("v", "b.c"), "parts")
        moved = after.join(now.select("v", F.col("c").alias("was")), "v").where("c <> was").count()
        now = after
        if moved == 0:
            break
    return now


def max_margin_pairs(view: DataFrame, pairs: DataFrame, objects: DataFrame, k: int, c: float = 1.0, iters: int = 200, seed: int = 0) -> DataFrame:
    """Large-margin linear clusters that keep pairs together or apart and none empty."""
    ids = object_ids(objects)
    x = dense_view(unit_columns(view), ids)
    x = x - x.mean(0)  # nonnegative rows share a direction that no cluster may own
    x /= max(1e-12, float(np.linalg.norm(x, axis=1).mean()))
    at = {v: i for i, v in enumerate(ids)}
    rows = [(at[r["i"]], at[r["j"]], r["must"]) for r in pairs.collect() if r["i"] in at and r["j"] in at]
    rng = np.random.default_rng(seed)
    labels = kmeans_rows(x, k, seed)
    w = np.stack([x[labels == j].mean(0) if (labels == j).any() else rng.standard_normal(x.shape[1]) * 0.01 for j in range(k)], 1)
    i, j, must = (np.array(z) for z in zip(*rows, strict=True)) if rows else (np.zeros(0, int),) * 3
    for step in range(1, iters + 1):
        s = x @ w
        grad = w.copy() / c
        top = s.argmax(1)
        second = np.where(np.arange(k) == top[:, None], -np.inf, s).argmax(1)
        weak = s[np.arange(len(ids)), top] - s[np.arange(len(ids)), second] < 1
        push = np.zeros_like(s)
        push[np.flatnonzero(weak), top[weak]] -= 1
        push[np.flatnonzero(weak), second[weak]] += 1
        if len(i):
            both = s[i] + s[j]
            wrong = np.flatnonzero(must & (top[i] != top[j]))
            to = both[wrong].argmax(1)
            for e in (i, j):
                np.add.at(push, (e[wrong], to), -2.0)
                np.add.at(push, (e[wrong], top[e[wrong]]), 2.0)
            same = np.flatnonzero(~must.astype(bool) & (top[i] == top[j]))
            np.add.at(push, (j[same], top[j[same]]), 2.0)
            np.add.at(push, (j[same], second[j[same]]), -2.0)
        counts = np.bincount(top, minlength=k)
        for small in np.flatnonzero(counts < 0.2 * len(ids) / k):
            push[np.argsort(-s[:, small])[: len(ids) // (2 * k)], small] -= 2.0
        grad += x.T @ push / len(ids) * k
        w -= 0.5 / np.sqrt(step) * grad
    return as_frame(objects, ids, (x @ w).argmax(1))


def pair_completion(view: DataFrame, pairs: DataFrame, objects: DataFrame, k: int, c: float | None = None, rank: int = 60, iters: int = 100, seed: int = 0) -> DataFrame:
    """Fill in which objects go together from known pairs, inside the leading directions of the features.

    The filled matrix is a core between the directions, kept of low trace norm by
    shrinking its spectrum; ``c`` weighs the known pairs and is n / sqrt(k) by default.
    """
    ids = object_ids(objects)
    x = dense_view(unit_columns(view), ids)
    n = len(ids)
    c = n / k**0.5 if c is None else c
    u = np.linalg.svd(x, full_matrices=False)[0][:, : min(rank, *x.shape)]
    at = {v: i for i, v in enumerate(ids)}
    rows = [(at[r["i"]], at[r["j"]], float(r["must"])) for r in pairs.collect() if r["i"] in at and r["j"] in at]
    rows += [(i, i, 1.0) for i in range(n)]
    i, j, known = np.array([r[0] for r in rows]), np.array([r[1] for r in rows]), np.array([r[2] for r in rows])
    core = np.zeros((u.shape[1],) * 2)
    step = 1.0 / c
    for _ in range(iters):
        gap = (u[i] @ core * u[j]).sum(1) - known
        slope = (u[i] * gap[:, None]).T @ u[j]
        core = core - step * c * (slope + slope.T) / 2
        values, vectors = np.linalg.eigh((core + core.T) / 2)
        core = (vectors * np.maximum(values - step, 0)) @ vectors.T
    values, vectors = np.linalg.eigh(core)
    rows_ = u @ vectors[:, -k:] * np.sqrt(np.maximum(values[-k:], 0))
    if not np.isfinite(rows_).all():
        raise FloatingPointError("the completed matrix is not finite")
    return as_frame(objects, ids, kmeans_rows(rows_ / np.maximum(np.linalg.norm(rows_, axis=1, keepdims=True), 1e-12), k, seed))


def local_structure_multiview(views: list[DataFrame], labels: DataFrame, objects: DataFrame, k: int, neighbors: int = 10, iters: int = 3) -> DataFrame:
    """One graph of adaptive neighbours over all views, with weights the views set themselves; then labels spread on it.

    Candidates are objects that share a feature; each keeps its nearest ones,
    with the weights of the closest point of a simplex.
    """
    parts = []
    for number, view in enumerate(views):
        unit = unit_columns(view)
        x, y = unit.select(F.col("v").alias("i"), "feature", "x"), unit.select(F.col("v").alias("j"), "feature", F.col("x").alias("y"))
        parts.append(x.join(y, "feature").where("i <> j").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("dot")).withColumn("view", F.lit(number)))
    dots = parts[0]
    for part in parts[1:]:
        dots = dots.unionByName(part)
    wide = dots.groupBy("i", "j").agg(*[F.coalesce(F.max(F.when(F.col("view") == n, F.col("dot"))), F.lit(0.0)).alias(f"c{n}") for n in range(len(views))])
    wide = cut(wide, "cosines")
    weights = [1.0 / len(views)] * len(views)
    for _ in range(iters):
        far = sum((w * (2 - 2 * F.col(f"c{n}")) for n, w in enumerate(weights)), F.lit(0.0))
        place = F.row_number().over(Window.partitionBy("i").orderBy("d", "j"))
        near = wide.withColumn("d", far).withColumn("place", place).where(F.col("place") <= neighbors + 1)
        of = near.groupBy("i").agg(F.max("d").alias("last"), F.sum("d").alias("sum"), F.count(F.lit(1)).alias("n"))
        graph = near.join(of, "i").where("place < n or n = 1").select(
            "i", "j", *[f"c{n}" for n in range(len(views))],
            F.when(F.col("last") * (F.col("n") - 1) > F.col("sum") - F.col("last"), (F.col("last") - F.col("d")) / (F.col("last") * (F.col("n") - 1) - (F.col("sum") - F.col("last")))).otherwise(1.0 / F.col("n")).alias("w"),
        )
        graph = cut(graph, "neighbours")
        row = graph.agg(*[F.sum(F.col("w") * (2 - 2 * F.col(f"c{n}"))).alias(f"x{n}") for n in range(len(views))]).first()
        raw = [0.5 / max(row[f"x{n}"] or 0.0, 1e-9) ** 0.5 for n in range(len(views))]
        weights = [w / sum(raw) for w in raw]
    both = graph.select("i", "j", (F.col("w") / 2).alias("w")).unionByName(graph.select(F.col("j").alias("i"), F.col("i").alias("j"), (F.col("w") / 2).alias("w")))
    relation = degree_scale(both.groupBy("i", "j").agg(F.sum("w").alias("w")))
    return label_propagation(Relation(entries=cut(relation, "local")), labels, objects, k)
