"""Comparison methods that see several views."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperclust.functions.nnls import nnls_bpp, nnls_df
from hyperclust.operators.joint import JointModel, JointResult, gram_of, hard_assign, start_from, start_random
from hyperclust.operators.views import Relation, unit_columns
from hyperclust.plans.materialize import cut

#: Objects up to which methods that need dense matrices run on the driver.
DENSE_OBJECTS = 2500


class TooLarge(ValueError):
    """A method that keeps an n x n matrix was given too many objects."""


def dense_view(view: DataFrame, ids: list[int], most: int = 4000) -> np.ndarray:
    """Objects x features; the features of the greatest total are kept when there are more than ``most``."""
    top = view.groupBy("feature").agg(F.sum("x").alias("s")).orderBy(F.col("s").desc(), "feature").limit(most)
    rows = view.join(F.broadcast(top.select("feature")), "feature").toPandas()
    at, of = {v: i for i, v in enumerate(ids)}, {f: j for j, f in enumerate(sorted(rows["feature"].unique()))}
    out = np.zeros((len(ids), max(1, len(of))))
    keep = rows["v"].isin(at)
    out[rows["v"][keep].map(at), rows["feature"][keep].map(of)] = rows["x"][keep]
    return out


def dense_entries(entries: DataFrame, ids: list[int]) -> np.ndarray:
    if len(ids) > DENSE_OBJECTS:
        raise TooLarge(f"{len(ids)} objects")
    rows = entries.toPandas()
    at = {v: i for i, v in enumerate(ids)}
    keep = rows["i"].isin(at) & rows["j"].isin(at)
    out = np.zeros((len(ids), len(ids)))
    out[rows["i"][keep].map(at), rows["j"][keep].map(at)] = rows["w"][keep]
    return out


def object_ids(objects: DataFrame) -> list[int]:
    ids = [r["v"] for r in objects.select("v").distinct().orderBy("v").limit(DENSE_OBJECTS + 1).collect()]
    if len(ids) > DENSE_OBJECTS:
        raise TooLarge(f"more than {DENSE_OBJECTS} objects")
    return ids


def as_frame(objects: DataFrame, ids: list[int], labels: np.ndarray) -> DataFrame:
    return objects.sparkSession.createDataFrame([(int(v), int(c)) for v, c in zip(ids, labels, strict=True)], "v long, c int")


def link_content(objects: DataFrame, entries: DataFrame, view: DataFrame, k: int, start: DataFrame | None = None, iters: int = 30, seed: int = 0) -> DataFrame:
    """Links explained by memberships times popularity, memberships by content weights; EM.

    The membership of an object is a softmax of its features; a link from i to j
    goes through a cluster of i and picks j by membership times popularity.
    """
    ids = object_ids(objects)
    links, x = dense_entries(entries, ids), dense_view(unit_columns(view), ids)
    np.fill_diagonal(links, 0)
    rng = np.random.default_rng(seed)
    y = rng.dirichlet(np.ones(k), len(ids))
    if start is not None:
        given = {r["v"]: r["c"] for r in start.collect()}
        y = np.array([[0.9 if given.get(v) == c else 0.1 / max(1, k - 1) for c in range(k)] for v in ids])
    popular, weights = links.sum(0) + 1e-9, np.zeros((x.shape[1], k))
    for _ in range(iters):
        reach = y * popular[:, None]
        share = reach / np.maximum(reach.sum(0), 1e-12)
        explained = np.maximum(y @ share.T, 1e-300)
        ratio = links / explained
        source = y * (ratio @ share)
        target = share * (ratio.T @ y)
        popular = np.maximum(target.sum(1), 1e-9)
        want = source + target
        want /= np.maximum(want.sum(1, keepdims=True), 1e-12)
        for _ in range(20):  # content weights follow the memberships wanted
            z = x @ weights
            p = np.exp(z - z.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            weights += 4.0 / max(1, len(ids)) * (x.T @ (want - p)) * len(ids) ** 0.5 - 1e-4 * weights
        y = 0.5 * p + 0.5 * want
    return as_frame(objects, ids, y.argmax(1))


def joint_nmf(relation: Relation, view: DataFrame, k: int, init: DataFrame | str = "random", objects: DataFrame | None = None, max_iter: int = 10, seed: int = 0) -> JointResult:
    """One relation and one feature view with a shared factor, no labels."""
    return JointModel(k, max_iter=max_iter, seed=seed).fit([view], [relation], init=init, objects=objects)


def spectral_ensemble(partitions: list[DataFrame], k: int, seed: int = 0) -> DataFrame:
    """Consensus of partitions: spectral clustering of how often two objects meet.

    Solved without the n x n counts: K-Means over one-hot rows, each scaled and
    weighted by how many objects its clusters hold in all.
    """
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = None
    offset = 0
    for part in partitions:
        size = int(part.agg(F.max("c")).first()[0] or 0) + 1
        one = part.select("v", (F.col("c") + offset).alias("at"))
        rows, offset = one if rows is None else rows.unionByName(one), offset + size
    held = rows.groupBy("at").agg(F.count(F.lit(1)).alias("n"))
    sums = rows.join(F.broadcast(held), "at").groupBy("v").agg(F.collect_set("at").alias("on"), F.sum("n").cast("double").alias("weight"))
    hot = F.transform(F.sequence(F.lit(0), F.lit(offset - 1)), lambda i: F.when(F.array_contains("on", i), 1.0 / F.col("weight")).otherwise(0.0))
    data = cut(sums.select("v", hot.alias("h"), "weight"), "ensemble").select("v", array_to_vector("h").alias("features"), "weight")
    model = KMeans(k=k, seed=seed, weightCol="weight", maxIter=50).fit(data)
    return model.transform(data).select("v", F.col("prediction").cast("int").alias("c"))


def view_partitions(views: list[DataFrame], k: int, seeds: list[int]) -> list[DataFrame]:
    """Base partitions: K-Means on hashed features of each view and seed."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    out = []
    for view in views:
        bucket = F.pmod(F.xxhash64("feature"), F.lit(64)).cast("int")
        summed = unit_columns(view).groupBy("v", bucket.alias("b")).agg(F.sum("x").alias("x"))
        wide = summed.groupBy("v").agg(F.map_from_entries(F.collect_list(F.struct("b", "x"))).alias("m"))
        dense = cut(wide.select("v", F.transform(F.sequence(F.lit(0), F.lit(63)), lambda i: F.coalesce(F.col("m")[i], F.lit(0.0))).alias("h")), "dense")
        data = dense.select("v", array_to_vector("h").alias("features"))
        for seed in seeds:
            model = KMeans(k=k, seed=seed, maxIter=20).fit(data)
            out.append(cut(model.transform(data).select("v", F.col("prediction").cast("int").alias("c")), "base"))
    return out


def tensor_community(relations: list[Relation], labels: DataFrame, objects: DataFrame, k: int, lam: float = 1.0, iters: int = 10, init: DataFrame | None = None, seed: int = 0) -> DataFrame:
    """Nonnegative factors of the object x object x view tensor, coupled with the label matrix.

    The object factor is solved row by row from one product per view; view
    weights and the label map are k-sized problems on the driver.  A small
    threshold on the factor keeps it sparse.
    """
    objects = cut(objects.select("v").distinct(), "objects")
    known = cut(labels.select("v", F.col("c").cast("int").alias("label")), "labels")
    a = cut(start_from(init, objects, k, 0.1) if init is not None else start_random(objects, k, seed), "tensor")
    views = np.ones((len(relations), k))
    for _ in range(iters):
        gram = gram_of(a, "h", k)
        products = [cut(r.product(a, k), "product") for r in relations]
        for i, product in enumerate(products):
            both = a.join(product, "v")
            row = both.agg(*[F.sum(F.col("h")[c] * F.col("s")[c]).alias(f"x{c}") for c in range(k)]).first()
            views[i] = nnls_bpp(gram * gram, np.array([[row[f"x{c}"] or 0.0 for c in range(k)]]))[0] + 1e-6
        held = a.join(known, "v")
        to = np.zeros((k, k))
        for row in held.groupBy("label").agg(*[F.sum(F.col("h")[c]).alias(f"x{c}") for c in range(k)]).collect():
            to[row["label"]] = [row[f"x{c}"] for c in range(k)]
        classes = nnls_bpp(gram_of(held, "h", k), to)
        left = gram * (views.T @ views)
        table = objects.join(known, "v", "left")
        for i, product in enumerate(products):
            table = table.join(product.select("v", F.col("s").alias(f"s{i}")), "v", "left")
        zero = F.array(*[F.lit(0.0)] * k)
        rhs = zero
        for i in range(len(products)):
            scaled = F.zip_with(F.coalesce(f"s{i}", zero), F.array(*[F.lit(float(w)) for w in views[i]]), lambda s, w: s * w)
            rhs = F.zip_with(rhs, scaled, lambda x, y: x + y)
        rows = F.array(*[F.array(*[F.lit(lam * float(x)) for x in row]) for row in classes])
        rhs = F.when(F.col("label").isNotNull(), F.zip_with(rhs, F.get(rows, F.col("label")), lambda x, y: x + y)).otherwise(rhs)
        table = cut(table.select("v", "label", rhs.alias("r")), "tensor-sides")
        free = nnls_df(table.where("label is null"), left)
        tied = nnls_df(table.where("label is not null"), left + lam * classes.T @ classes)
        a = cut(free.unionByName(tied).select("v", F.transform("h", lambda x: F.when(x < 1e-6, 0.0).otherwise(x)).alias("h")), "tensor")
    return hard_assign(a)
