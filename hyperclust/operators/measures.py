"""Agreement of a clustering with known classes, and summaries of runs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperclust.functions.linalg import hungarian


def contingency(truth: DataFrame, assign: DataFrame, key: str = "v") -> DataFrame:
    """``(t, c, n)`` counts of ``truth(key, t)`` against ``assign(key, c)``."""
    return truth.select(key, "t").join(assign.select(key, "c"), key).groupBy("t", "c").agg(F.count(F.lit(1)).alias("n"))


def table_of(cont: DataFrame) -> tuple[np.ndarray, list, list]:
    """Counts as classes x clusters, with both labels: classes times clusters numbers on the driver."""
    rows = cont.collect()
    ts, cs = sorted({r["t"] for r in rows}), sorted({r["c"] for r in rows})
    out = np.zeros((len(ts), len(cs)))
    for r in rows:
        out[ts.index(r["t"]), cs.index(r["c"])] = r["n"]
    return out, ts, cs


def best_match(counts: np.ndarray, objective: str = "count") -> list[tuple[int, int]]:
    """One-to-one pairs (class, cluster) of the greatest total count, or of the greatest sum of F1."""
    if objective == "f1":
        gain = 2 * counts / np.maximum(counts.sum(1, keepdims=True) + counts.sum(0, keepdims=True), 1e-12)
    else:
        gain = counts
    return hungarian(-gain)


def scores(counts: np.ndarray, average: str = "macro", norm: str = "sqrt", objective: str = "count") -> dict[str, float]:
    """Precision, recall, F1, accuracy and NMI, all 0 to 1.

    ``average``: ``macro`` mean of the classes' F1, ``harmonic`` mean of average
    precision and recall, ``weighted`` by class size, ``micro``.
    ``norm`` of NMI: ``sqrt``, ``mean``, ``max`` or ``min`` of the entropies.
    """
    pairs = best_match(counts, objective)
    total = counts.sum()
    hit = np.zeros(counts.shape[0])
    held = np.zeros(counts.shape[0])
    for t, c in pairs:
        hit[t], held[t] = counts[t, c], counts[:, c].sum()
    size = counts.sum(1)
    precision = np.divide(hit, held, out=np.zeros_like(hit), where=held > 0)
    recall = np.divide(hit, size, out=np.zeros_like(hit), where=size > 0)
    f1 = np.divide(2 * precision * recall, precision + recall, out=np.zeros_like(hit), where=precision + recall > 0)
    p, r = precision.mean(), recall.mean()
    combined = {
        "macro": f1.mean(), "harmonic": 2 * p * r / (p + r) if p + r else 0.0,
        "weighted": float((f1 * size).sum() / total), "micro": float(hit.sum() / total),
    }[average]
    return {"precision": float(p), "recall": float(r), "f1": float(combined), "accuracy": float(hit.sum() / total), "nmi": nmi(counts, norm)}


def nmi(counts: np.ndarray, norm: str = "sqrt") -> float:
    """Mutual information over a mean of both entropies; 1 if both are constant."""
    joint = counts / counts.sum()
    rows, columns = joint.sum(1), joint.sum(0)
    at = joint > 0
    shared = float((joint[at] * np.log(joint[at] / np.outer(rows, columns)[at])).sum())
    h, g = (float(-(x[x > 0] * np.log(x[x > 0])).sum()) for x in (rows, columns))
    scale = {"sqrt": (h * g) ** 0.5, "mean": (h + g) / 2, "max": max(h, g), "min": min(h, g)}[norm]
    return shared / scale if scale > 0 else float(h == g)


def evaluate(truth: DataFrame, assign: DataFrame, key: str = "v", **options) -> dict[str, float]:
    """All scores of a clustering; objects without a class are left out."""
    counts, _, _ = table_of(contingency(truth, assign, key))
    return scores(counts, **options) if counts.size else dict.fromkeys(("precision", "recall", "f1", "accuracy", "nmi"), 0.0)


def nmi_table(cont: DataFrame, norm: str = "sqrt") -> DataFrame:
    """One row ``nmi``, computed in the engine."""
    total = cont.agg(F.sum("n").alias("all"))
    t, c = cont.groupBy("t").agg(F.sum("n").alias("n_t")), cont.groupBy("c").agg(F.sum("n").alias("n_c"))
    joint = cont.join(t, "t").join(c, "c").join(F.broadcast(total), how="cross")
    info = joint.agg(F.sum(F.col("n") / F.col("all") * F.log(F.col("n") * F.col("all") / (F.col("n_t") * F.col("n_c")))).alias("i"))
    entropy = lambda d, n: d.join(F.broadcast(total), how="cross").agg((-F.sum(F.col(n) / F.col("all") * F.log(F.col(n) / F.col("all")))).alias("h_" + n))
    scale = {"sqrt": "sqrt(h_n_t * h_n_c)", "mean": "(h_n_t + h_n_c) / 2", "max": "greatest(h_n_t, h_n_c)", "min": "least(h_n_t, h_n_c)"}[norm]
    return info.join(entropy(t, "n_t"), how="cross").join(entropy(c, "n_c"), how="cross").select((F.col("i") / F.expr(scale)).alias("nmi"))


def summarize_runs(runs: DataFrame) -> DataFrame:
    """``(method, dataset, metric, mean, sd, runs)`` of finished runs; the spread is the sample's."""
    done = runs.where("status = 'ok'")
    return done.groupBy("method", "dataset", "metric").agg(F.avg("value").alias("mean"), F.stddev_samp("value").alias("sd"), F.count(F.lit(1)).alias("runs"))


def rank_methods(runs: DataFrame, ascending: bool = False) -> DataFrame:
    """Mean value and rank of each method within dataset and metric."""
    means = runs.where("status = 'ok'").groupBy("method", "dataset", "metric").agg(F.avg("value").alias("mean"))
    order = F.col("mean").asc() if ascending else F.col("mean").desc()
    return means.withColumn("rank", F.rank().over(Window.partitionBy("dataset", "metric").orderBy(order)))


def relative_gain(better: float, base: float) -> float:
    """Gain of one score over another, as a share of the other."""
    return (better - base) / base


def mean_gain(runs: DataFrame, better: str, base: str) -> DataFrame:
    """``(metric, gain, sets)``: one method's gain over another's, a mean over the data sets that have both."""

    def value_of(method: str):
        return F.avg(F.when(F.col("method") == method, F.col("value")))

    means = runs.where("status = 'ok'").groupBy("dataset", "metric").agg(value_of(better).alias("better"), value_of(base).alias("base"))
    gain = relative_gain(F.col("better"), F.col("base"))
    return means.where("better is not null and base <> 0").groupBy("metric").agg(F.avg(gain).alias("gain"), F.count(F.lit(1)).alias("sets"))


def nnls_flops(k: int, n: int, columns: int, nonzeros: int, rounds: int) -> float:
    """Bound on the operations of one block of nonnegative least squares."""
    return 4 * k * nonzeros + 2 * (n + columns) * k * k + rounds * (k**3 / 3 + 2 * (n + columns) * k * k)
