"""Base clusterings of the coarsest hypergraph."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperclust.functions.linalg import kmeans_rows
from hyperclust.hypergraph import Hypergraph
from hyperclust.operators.kernel import init_assign
from hyperclust.plans.materialize import cut

#: Vertices up to which the relation of the coarsest level is taken to the driver.
DRIVER_VERTICES = 2500


def dense_relation(hg: Hypergraph) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids, degrees and relation of a hypergraph of at most ``DRIVER_VERTICES`` vertices."""
    n = hg.vertices.count()
    if n > DRIVER_VERTICES:
        raise ValueError(f"{n} vertices are too many for the driver")
    table = hg.vertices.orderBy("v").toArrow()
    ids, deg = table.column("v").to_numpy(), table.column("deg").to_numpy()
    # pairs are summed in the engine: at most n * n / 2 numbers come, however many incidences there are
    pairs = hg.vertex_relation().where("i <= j").select("i", "j", "w").toArrow()
    i, j = (np.searchsorted(ids, pairs.column(x).to_numpy()) for x in ("i", "j"))
    out = np.zeros((n, n))
    out[i, j] = out[j, i] = pairs.column("w").to_numpy()
    return ids, deg, out


def dense_hncut(relation: np.ndarray, deg: np.ndarray, labels: np.ndarray, k: int) -> float:
    total = 0.0
    for c in range(k):
        at = labels == c
        if at.any():
            vol = deg[at].sum()
            total += (vol - relation[np.ix_(at, at)].sum()) / vol
    return total


def spectral_labels(relation: np.ndarray, deg: np.ndarray, k: int, seed: int, tries: int = 8) -> np.ndarray:
    """K-Means on the top eigenvectors, the best normalized cut of several seeds."""
    scale = 1 / np.sqrt(deg)
    values, vectors = np.linalg.eigh(relation * scale[:, None] * scale)
    rows = vectors[:, -k:]
    norms = np.linalg.norm(rows, axis=1, keepdims=True)
    best, found = np.inf, np.zeros(len(deg), np.int64)
    for number in range(tries):
        x = rows / np.maximum(norms, 1e-12) if number % 2 == 0 else rows * scale[:, None]
        labels = kmeans_rows(x, k, seed + number)
        value = dense_hncut(relation, deg, labels, k) + (k - len(np.unique(labels)))
        if value < best:
            best, found = value, labels
    return found


def region_labels(relation: np.ndarray, k: int, seed: int) -> np.ndarray:
    """Regions grown by strongest link from spread-out seeds."""
    n, rng = len(relation), np.random.default_rng(seed)
    seeds = [int(rng.integers(n))]
    while len(seeds) < k:
        near = relation[:, seeds].sum(1)
        near[seeds] = np.inf
        seeds.append(int(near.argmin()))
    labels = np.full(n, -1)
    labels[seeds] = np.arange(k)
    pull = np.stack([relation[:, s] for s in seeds], 1)
    for _ in range(n - k):
        open_ = np.where(labels < 0)[0]
        i, c = np.unravel_index(pull[open_].argmax(), (len(open_), k))
        labels[open_[i]] = c
        pull[:, c] += relation[:, open_[i]]
    return labels


def subspace(hg: Hypergraph, k: int, iters: int = 30, seed: int = 0, extra: int = 2) -> tuple[DataFrame, np.ndarray]:
    """Top ``k`` eigenvectors of the scaled relation by block iteration, never making the relation.

    ``(v, h)`` and the eigenvalues.  Each step is one product along the
    incidences; only k x k sums come to the driver.
    """
    width = k + extra
    draws = F.array(*[F.pmod(F.xxhash64(F.lit(seed), F.lit(i), "v"), F.lit(1 << 20)).cast("double") / (1 << 19) - 1.0 for i in range(width)])
    block = cut(hg.vertices.select("v", draws.alias("h")), "block")
    values = np.zeros(width)
    for _ in range(iters):
        gram = _gram(block, width)
        basis = np.linalg.inv(np.linalg.cholesky(gram + 1e-12 * np.trace(gram) * np.eye(width))).T
        block = cut(hg.apply(_rotate(block, basis), width), "block")
        new = np.sqrt(np.maximum(np.linalg.eigvalsh(_gram(block, width))[::-1], 0))
        if np.abs(new - values).max() < 1e-6:
            break
        values = new
    gram = _gram(block, width)
    basis = np.linalg.inv(np.linalg.cholesky(gram + 1e-12 * np.trace(gram) * np.eye(width))).T
    base = cut(_rotate(block, basis), "basis")
    image = hg.apply(base, width).select("v", F.col("h").alias("g"))
    both = base.join(image, "v")
    small = both.agg(*[F.sum(F.col("h")[i] * F.col("g")[j]).alias(f"s{i}_{j}") for i in range(width) for j in range(width)]).first()
    t = np.array([[small[f"s{i}_{j}"] for j in range(width)] for i in range(width)])
    lam, q = np.linalg.eigh((t + t.T) / 2)
    order = np.argsort(lam)[::-1][:k]
    return _rotate(base, q[:, order]), lam[order]


def _gram(block: DataFrame, width: int) -> np.ndarray:
    sums = block.agg(*[F.sum(F.col("h")[i] * F.col("h")[j]).alias(f"s{i}_{j}") for i in range(width) for j in range(i, width)]).first()
    out = np.zeros((width, width))
    for i in range(width):
        for j in range(i, width):
            out[i, j] = out[j, i] = sums[f"s{i}_{j}"]
    return out


def _rotate(block: DataFrame, by: np.ndarray) -> DataFrame:
    columns = [sum((F.col("h")[i] * float(by[i, j]) for i in range(by.shape[0])), F.lit(0.0)) for j in range(by.shape[1])]
    return block.select("v", F.array(*columns).alias("h"))


def spectral_partition(hg: Hypergraph, k: int, iters: int = 30, seed: int = 0, tries: int = 4) -> DataFrame:
    """Spectral clustering of a hypergraph of any size; K-Means runs in the engine."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    from hyperclust.operators.cut import cut_value

    rows, _ = subspace(hg, k, iters, seed)
    norm = F.sqrt(F.aggregate("h", F.lit(0.0), lambda a, x: a + x * x))
    rows = cut(rows.select("v", F.transform("h", lambda x: x / F.greatest(norm, F.lit(1e-12))).alias("h")), "rows").select("v", array_to_vector("h").alias("features"))
    best, found = np.inf, None
    for number in range(tries):
        model = KMeans(k=k, seed=seed + number, maxIter=30).fit(rows)
        assign = cut(model.transform(rows).select("v", F.col("prediction").cast("int").alias("c")), "spectral")
        value = cut_value(hg, assign) + k - assign.select("c").distinct().count()
        if value < best:
            best, found = value, assign
    return found


def base_partition(hg: Hypergraph, k: int, how: str = "spectral", seed: int = 0) -> DataFrame:
    """``(v, c)`` for the coarsest level: ``spectral``, ``region``, ``random`` or ``pic``."""
    spark, n = hg.vertices.sparkSession, hg.vertices.count()
    if how == "random":
        return init_assign(hg.vertices, k, "hash", seed)
    if how == "pic":
        from pyspark.ml.clustering import PowerIterationClustering

        pairs = hg.vertex_relation(diag=False).where("i < j").select(F.col("i").alias("src"), F.col("j").alias("dst"), F.col("w").alias("weight"))
        out = PowerIterationClustering(k=k, weightCol="weight", maxIter=20).assignClusters(pairs).select(F.col("id").alias("v"), F.col("cluster").cast("int").alias("c"))
        return hg.vertices.select("v").join(out, "v", "left").select("v", F.coalesce("c", F.lit(0)).alias("c"))
    if n > DRIVER_VERTICES:
        if how == "spectral":
            return spectral_partition(hg, k, seed=seed)
        raise ValueError(f"{how} needs at most {DRIVER_VERTICES} vertices; coarsen further")
    ids, deg, relation = dense_relation(hg)
    if how == "spectral":
        labels = spectral_labels(relation, deg, min(k, len(ids)), seed)
    elif how == "region":
        labels = region_labels(relation, min(k, len(ids)), seed)
    else:
        raise ValueError(f"unknown base {how!r}")
    return spark.createDataFrame([(int(v), int(c)) for v, c in zip(ids, labels, strict=True)], "v long, c int")
