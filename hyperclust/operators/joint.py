"""The joint model: one nonnegative membership factor for all views of the objects."""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperclust.functions.nnls import nnls_bpp, nnls_df, nnls_own, rows_of
from hyperclust.functions.sums import room
from hyperclust.operators.arrays import relation_diagonal, relation_fro
from hyperclust.operators.joint_arrays import ArrayModel, Link, Pairs, View, places
from hyperclust.operators.kernel import TaskGraph
from hyperclust.operators.multilevel import array_graph
from hyperclust.operators.supervision import scale_pairs
from hyperclust.operators.views import Relation, coupling_weights, degree_scale, stack_views, unit_columns
from hyperclust.plans.materialize import cut, free, made, remove

#: Rows of representatives that may be broadcast, times k doubles each.
BROADCAST_NUMBERS = 4_000_000
#: Entries of all relations, or of the factor, up to which the blocks run in arrays; of all feature views four times as many.
TASK_ENTRIES = 40_000_000
#: Bytes at the driver for each entry of them, in the order of either end; twice as many must be free.
ENTRY_BYTES = 60


def gram_of(table: DataFrame, column: str, k: int, other: str | None = None) -> np.ndarray:
    """Sum over rows of the outer product of one array column with itself or another: k x k numbers."""
    b = other or column
    cells = [(i, j) for i in range(k) for j in range(k) if other or i <= j]
    row = table.agg(*[F.sum(F.col(column)[i] * F.col(b)[j]).alias(f"s{i}_{j}") for i, j in cells]).first()
    out = np.zeros((k, k))
    for i, j in cells:
        out[i, j] = row[f"s{i}_{j}"] or 0.0
        if not other:
            out[j, i] = out[i, j]
    return out


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)


def _weighted(a: Column, x: float, b: Column, y: float) -> Column:
    return F.zip_with(a, b, lambda u, w: x * u + y * w)


def _zeros(k: int) -> Column:
    return F.array(*[F.lit(0.0)] * k)


@dataclass
class JointResult:
    """``factor(v, h)``, hard ``assign(v, c)``, representatives, label map and the objective's history."""

    factor: DataFrame
    assign: DataFrame
    reps: DataFrame | None
    label_map: np.ndarray | None
    history: list[dict[str, float]] = field(default_factory=list)

    def soft(self) -> DataFrame:
        """Memberships that add up to 1 per object."""
        total = F.aggregate("h", F.lit(0.0), lambda a, x: a + x)
        return self.factor.select("v", F.transform("h", lambda x: F.when(total > 0, x / total).otherwise(1.0 / F.size("h"))).alias("h"))


def hard_assign(factor: DataFrame) -> DataFrame:
    """The place of the greatest membership, the first of equals."""
    return factor.select("v", (F.array_position("h", F.array_max("h")) - 1).cast("int").alias("c"))


def start_from(assign: DataFrame, objects: DataFrame, k: int, offset: float = 0.5) -> DataFrame:
    """One-hot rows of a partition plus ``offset``; objects outside it get the offset alone."""
    both = objects.select("v").join(assign.select("v", "c"), "v", "left")
    return both.select("v", F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.when(i == F.col("c"), 1.0 + offset).otherwise(F.lit(offset))).alias("h"))


def start_random(objects: DataFrame, k: int, seed: int) -> DataFrame:
    """Uniform numbers made from seed, id and place, so partitions don't matter."""
    return objects.select("v", F.array(*[(F.pmod(F.xxhash64(F.lit(seed), F.lit(i), "v"), F.lit(1 << 30)) + 1).cast("double") / float(1 << 30) for i in range(k)]).alias("h"))


@dataclass
class JointModel:
    """Block coordinate descent over representatives, helpers, label map and memberships.

    Every block is a set of nonnegative least-squares problems that share k x k
    Gram matrices: tables of objects and features stay in the engine, the driver
    sees k x k sums.  ``labels(v, c)`` or ``pairs(i, j, must)`` supervise;
    without both the model is unsupervised.  Relations of at most ``task_entries``
    entries and feature views of at most four times as many go through the same
    blocks on arrays, if there is room for them; 0 distributes all.
    """

    k: int
    alpha: list[float] | None = None
    beta: list[float] | None = None
    offset: float = 0.5
    normalize: bool = True
    tol: float = 1e-4
    max_iter: int = 20
    seed: int = 0
    norm_mode: str = "exact"
    task_entries: int = TASK_ENTRIES

    def fit(
        self, features: list[DataFrame] | None = None, relations: list[Relation | DataFrame] | None = None, labels: DataFrame | None = None,
        pairs: DataFrame | None = None, init: DataFrame | str = "random", objects: DataFrame | None = None,
    ) -> JointResult:
        features, relations = features or [], [r if isinstance(r, Relation) else Relation(entries=degree_scale(r) if self.normalize else r) for r in relations or []]
        if not features and not relations:
            raise ValueError("at least one view is needed")
        k, alpha, beta = self.k, self.alpha or [1.0] * len(features), self.beta or [1.0] * len(relations)
        if objects is None:
            ids = [f.select("v") for f in features] + [(r.hg.vertices if r.hg is not None else r.entries.select(F.col("i").alias("v"))).select("v") for r in relations]
            objects = reduce(DataFrame.unionByName, ids).distinct()
        objects = cut(objects.select("v"), "objects")
        n = objects.count()
        if self.normalize:
            features = [unit_columns(f, n) for f in features]
        graphs = [array_graph(r.hg, self.task_entries, None) if r.hg is not None else None for r in relations]
        exact = self.norm_mode == "exact"
        norms = [r.scale * relation_fro(g) if g is not None and exact else r.norm(self.norm_mode) for r, g in zip(relations, graphs, strict=True)]
        if self.normalize:
            relations = [replace(r, scale=r.scale * (n**0.5 / norm if norm else 1.0)) for r, norm in zip(relations, norms, strict=True)]
            norms = [n**0.5 if norm else 0.0 for norm in norms]
        x = cut(stack_views(features, alpha), "stacked") if features else None
        free(objects.sparkSession)
        held = x.agg(F.sum(F.col("x") * F.col("x")).alias("q"), F.count(F.lit(1)).alias("n")).first() if features else {"q": 0.0, "n": 0}
        x_norm, s_norm = float(held["q"] or 0.0), [norm**2 for norm in norms]
        gamma = [b * r.scale * float((relation_diagonal(g) / g.deg).max()) if g is not None else coupling_weights([r], [b])[0] for r, g, b in zip(relations, graphs, beta, strict=True)]
        linked = cut(scale_pairs(pairs), "pairs") if pairs is not None else None
        mu = float(linked.agg(F.max("s").alias("m")).first()["m"] or 0.0) if linked is not None else 0.0
        known = cut(labels.select("v", F.col("c").cast("int").alias("label")), "labels") if labels is not None else None

        h = start_random(objects, k, self.seed) if isinstance(init, str) else self._given(init, objects)
        h = cut(h, "factor")
        model = self._in_arrays(h, n, held["n"], x, relations, graphs, known, linked)
        if model is not None:
            return self._fit_arrays(h, *model, beta, gamma, mu, x_norm, s_norm)
        history: list[dict[str, float]] = []
        reps, label_map, before = None, None, set(made()[:-1])  # the last one is the factor
        for _ in range(self.max_iter):
            old = [p for p in made() if p not in before]
            gram = gram_of(h, "h", k)
            reps = self._reps(x, h, gram) if x is not None else None
            helpers = [self._helper(r, h, gram, b, g) for r, b, g in zip(relations, beta, gamma, strict=True)]
            label_map = self._label_map(known, h) if known is not None else None
            bar = self._pair_helper(linked, h, mu) if linked is not None else None
            table, left = self._right_sides(objects, x, reps, relations, helpers, beta, gamma, known, label_map, linked, bar, mu)
            h = self._memberships(table, left, label_map, known is not None, linked is not None)
            terms = self._objective(h, table, reps, helpers, x_norm, s_norm, beta, gamma, label_map, linked, bar, mu)
            history.append(terms)
            # tables and shuffles of the step before
            remove(objects.sparkSession, old)
            free(objects.sparkSession)
            if self._settled(history):
                break
        return JointResult(h, hard_assign(h), reps, label_map, history)

    def _settled(self, history: list[dict[str, float]]) -> bool:
        return len(history) > 1 and history[-2]["total"] - history[-1]["total"] <= self.tol * max(history[-2]["total"], 1e-12)

    def _in_arrays(self, h, n: int, entries: int, x, relations: list[Relation], graphs: list[TaskGraph | None], known, linked):
        """Ids and the views in arrays if they are small enough and no object has two rows or a label outside 0 to k - 1."""
        if not self.task_entries or n * self.k > self.task_entries or entries > 4 * self.task_entries:
            return None
        if any(r.hg is not None and g is None for r, g in zip(relations, graphs, strict=True)):
            return None
        pairs = sum(len(g.v) if g is not None else r.entries.count() for r, g in zip(relations, graphs, strict=True))
        pairs += linked.count() if linked is not None else 0
        if pairs > self.task_entries or 2 * ENTRY_BYTES * (n * self.k + entries + pairs) > room():
            return None
        ids = h.select("v").where("v is not null").orderBy("v").toArrow().column("v").to_numpy()
        if len(ids) != n or len(np.unique(ids)) != n:
            return None
        label = None
        if known is not None:
            if not known.where(f"label is null or label < 0 or label >= {self.k}").isEmpty() or known.count() > n:
                return None
            rows = known.toArrow()
            at = places(ids, rows.column("v").fill_null(-1).to_numpy())
            inside = at >= 0
            if len(np.unique(at[inside])) != int(inside.sum()):
                return None
            label = np.full(n, -1)
            label[at[inside]] = rows.column("label").to_numpy()[inside]
        links = [Link.of(r, g, ids) for r, g in zip(relations, graphs, strict=True)]
        return ids, View.of(x, ids, entries) if x is not None else None, links, label, Pairs.of(linked, ids) if linked is not None else None

    def _fit_arrays(self, h, ids, view, links, label, pairs, beta, gamma, mu, x_norm, s_norm) -> JointResult:
        spark, model = h.sparkSession, ArrayModel(self.k, view, links, label, pairs, beta, gamma, mu, x_norm, s_norm)
        now = np.stack([c.to_numpy() for c in h.orderBy("v").select(*[F.col("h")[c].alias(f"h{c}") for c in range(self.k)]).toArrow().columns], 1)
        history: list[dict[str, float]] = []
        reps, label_map = None, None
        for _ in range(self.max_iter):
            now, reps, label_map, terms = model.step(now)
            history.append(terms)
            if self._settled(history):
                break
        h = spark.createDataFrame(pa.table({"v": pa.array(ids, pa.int64()), "h": rows_of(now)}))
        if reps is not None:
            reps = spark.createDataFrame(view.names.append_column("w", rows_of(reps)))
        return JointResult(h, hard_assign(h), reps, label_map, history)

    def _given(self, init: DataFrame, objects: DataFrame) -> DataFrame:
        if "h" in init.columns:
            return objects.join(init.select("v", "h"), "v", "left").select("v", F.coalesce("h", F.array(*[F.lit(self.offset)] * self.k)).alias("h"))
        return start_from(init, objects, self.k, self.offset)

    # -- blocks

    def _sums(self, grouped, expr: list[Column]) -> DataFrame:
        return grouped.agg(*[F.sum(e).alias(f"x{c}") for c, e in enumerate(expr)])

    def _array(self) -> Column:
        return F.array(*[F.col(f"x{c}") for c in range(self.k)])

    def _reps(self, x: DataFrame, h: DataFrame, gram: np.ndarray) -> DataFrame:
        """Representatives ``(view, feature, w)``: one small problem per feature."""
        sums = self._sums(x.join(h, "v").groupBy("view", "feature"), [F.col("x") * F.col("h")[c] for c in range(self.k)])
        keyed = cut(sums.select("view", "feature", self._array().alias("r"), F.monotonically_increasing_id().alias("key")), "rep-sums")
        solved = nnls_df(keyed, gram, key="key", out="w")
        return cut(keyed.select("view", "feature", "key").join(solved, "key").select("view", "feature", "w"), "reps")

    def _helper(self, r: Relation, h: DataFrame, gram: np.ndarray, beta: float, gamma: float) -> DataFrame:
        rhs = h.join(r.product(h, self.k), "v", "left").select("v", F.zip_with(F.coalesce("s", _zeros(self.k)), "h", lambda s, y: beta * s + gamma * y).alias("r"))
        return cut(nnls_df(rhs, beta * gram + gamma * np.eye(self.k)), "helper")

    def _label_map(self, known: DataFrame, h: DataFrame) -> np.ndarray:
        """k x k: rows are classes.  Only labelled objects count."""
        held = h.join(known, "v")
        gram = gram_of(held, "h", self.k)
        rows = {r["label"]: [r[f"x{c}"] for c in range(self.k)] for r in self._sums(held.groupBy("label"), [F.col("h")[c] for c in range(self.k)]).collect()}
        return nnls_bpp(gram, np.array([rows.get(c, [0.0] * self.k) for c in range(self.k)], float))

    def _pair_sums(self, linked: DataFrame, h: DataFrame) -> DataFrame:
        """Per object with pairs: its own Gram ``g`` and right side ``q`` from its partners."""
        k = self.k
        to = linked.join(h.select(F.col("v").alias("j"), "h"), "j").groupBy(F.col("i").alias("v"))
        cells = [F.sum(F.col("h")[i] * F.col("h")[j]).alias(f"g{i}_{j}") for i in range(k) for j in range(k)]
        sums = to.agg(*cells, *[F.sum(F.col("s") * F.col("h")[c]).alias(f"x{c}") for c in range(k)])
        return sums.select("v", F.array(*[F.col(f"g{i}_{j}") for i in range(k) for j in range(k)]).alias("g"), self._array().alias("q"))

    def _pair_helper(self, linked: DataFrame, h: DataFrame, mu: float) -> DataFrame:
        own = h.join(self._pair_sums(linked, h), "v")
        rhs = own.select("v", F.zip_with("q", "h", lambda q, y: q + mu * y).alias("r"), "g")
        solved = nnls_own(rhs, mu * np.eye(self.k)).select("v", F.col("h").alias("b"))
        # without a pair only the coupling is left, and the helper equals the membership
        return cut(h.join(solved, "v", "left").select("v", F.coalesce("b", "h").alias("h")), "pair-helper")

    def _right_sides(self, objects, x, reps, relations, helpers, beta, gamma, known, label_map, linked, bar, mu):
        """Per object: ``xw``, ``s0..``, ``p0..`` (helper rows), label, pair sums; and the shared Gram matrix."""
        k = self.k
        left = np.zeros((k, k))
        table = objects
        if reps is not None:
            left += gram_of(reps, "w", k)
            small = reps.count() * k <= BROADCAST_NUMBERS
            sums = self._sums(x.join(F.broadcast(reps) if small else reps, ["view", "feature"]).groupBy("v"), [F.col("x") * F.col("w")[c] for c in range(k)])
            table = table.join(sums.select("v", self._array().alias("xw")), "v", "left")
        for number, (r, helper) in enumerate(zip(relations, helpers, strict=True)):
            left += beta[number] * gram_of(helper, "h", k) + gamma[number] * np.eye(k)
            table = table.join(r.product(helper, k).withColumnRenamed("s", f"s{number}"), "v", "left").join(helper.select("v", F.col("h").alias(f"p{number}")), "v", "left")
        if known is not None:
            table = table.join(known, "v", "left")
        if linked is not None:
            left += mu * np.eye(k)
            table = table.join(self._pair_sums(linked, bar), "v", "left").join(bar.select("v", F.col("h").alias("b")), "v", "left")
        zero = _zeros(k)
        parts = [F.coalesce("xw", zero)] if reps is not None else []
        for number in range(len(relations)):
            parts.append(_weighted(F.coalesce(f"s{number}", zero), beta[number], F.coalesce(f"p{number}", zero), gamma[number]))
        if linked is not None:
            parts.append(_weighted(F.coalesce("q", zero), 1.0, F.coalesce("b", zero), mu))
        rhs = reduce(lambda a, b: F.zip_with(a, b, lambda u, w: u + w), parts)
        if known is not None:
            rows = F.array(*[F.array(*[F.lit(float(v)) for v in row]) for row in label_map])
            rhs = F.when(F.col("label").isNotNull(), F.zip_with(rhs, F.get(rows, F.col("label")), lambda u, w: u + w)).otherwise(rhs)
        return cut(table.withColumn("r", rhs), "right-sides"), left

    def _memberships(self, table, left, label_map, has_labels, has_pairs) -> DataFrame:
        if has_pairs:
            return cut(nnls_own(table, left), "factor")
        if not has_labels:
            return cut(nnls_df(table, left), "factor")
        # two kinds of objects, two Gram matrices
        plain = nnls_df(table.where("label is null"), left)
        marked = nnls_df(table.where("label is not null"), left + label_map.T @ label_map)
        return cut(plain.unionByName(marked), "factor")

    def _objective(self, h, table, reps, helpers, x_norm, s_norm, beta, gamma, label_map, linked, bar, mu) -> dict[str, float]:
        """Each term from inner products; no residual matrix is made."""
        k = self.k
        gram = gram_of(h, "h", k)
        both = table.join(h.select("v", F.col("h").alias("new")), "v")
        sums = [F.sum(_dot(F.col("xw"), F.col("new"))).alias("xw")] if reps is not None else []
        for number in range(len(helpers)):
            sums += [F.sum(_dot(F.col(f"s{number}"), F.col("new"))).alias(f"s{number}"), F.sum(_dot(F.col(f"p{number}"), F.col("new"))).alias(f"p{number}")]
        if label_map is not None:
            fit = [(_dot(F.array(*[F.lit(float(v)) for v in row]), F.col("new")) - (F.col("label") == c).cast("double")) for c, row in enumerate(label_map)]
            sums.append(F.sum(F.when(F.col("label").isNotNull(), sum((f * f for f in fit), F.lit(0.0)))).alias("label"))
        if linked is not None:
            sums.append(F.sum(_dot(F.col("b"), F.col("new"))).alias("b"))
        row = both.agg(*sums).first()
        terms: dict[str, float] = {}
        if reps is not None:
            terms["features"] = max(0.0, x_norm - 2 * (row["xw"] or 0.0) + float((gram_of(reps, "w", k) * gram).sum()))
        for number, helper in enumerate(helpers):
            other = gram_of(helper, "h", k)
            terms[f"relation{number}"] = beta[number] * max(0.0, s_norm[number] - 2 * (row[f"s{number}"] or 0.0) + float((other * gram).sum()))
            terms[f"coupling{number}"] = gamma[number] * max(0.0, float(np.trace(other) + np.trace(gram)) - 2 * (row[f"p{number}"] or 0.0))
        if label_map is not None:
            terms["labels"] = float(row["label"] or 0.0)
        if linked is not None:
            ends = linked.join(bar.select(F.col("v").alias("i"), F.col("h").alias("x")), "i").join(h.select(F.col("v").alias("j"), F.col("h").alias("y")), "j")
            gap = F.col("s") - _dot(F.col("x"), F.col("y"))
            terms["pairs"] = float(ends.agg(F.sum(gap * gap).alias("q")).first()["q"] or 0.0)
            terms["pair_coupling"] = mu * max(0.0, float(np.trace(gram_of(bar, "h", k)) + np.trace(gram)) - 2 * (row["b"] or 0.0))
        terms["total"] = sum(terms.values())
        scale = x_norm + sum(b * s for b, s in zip(beta, s_norm, strict=True))
        terms["normalized"] = terms["total"] / scale if scale else 0.0
        return terms


def top_features(reps: DataFrame, k: int, top: int = 10) -> DataFrame:
    """``(view, c, place, feature, weight)``: the strongest features of each cluster."""
    from pyspark.sql import Window

    long = reps.select("view", "feature", F.posexplode("w").alias("c", "weight"))
    place = F.row_number().over(Window.partitionBy("view", "c").orderBy(F.col("weight").desc(), "feature"))
    return long.withColumn("place", place).where(F.col("place") <= top).select("view", "c", "place", "feature", "weight")


def fold_in(reps: DataFrame, features: DataFrame, k: int) -> DataFrame:
    """Memberships ``(v, h)`` of new objects from their feature rows ``(v, view, feature, x)``, representatives fixed."""
    gram = gram_of(reps, "w", k)
    sums = features.join(reps, ["view", "feature"]).groupBy("v").agg(*[F.sum(F.col("x") * F.col("w")[c]).alias(f"x{c}") for c in range(k)])
    return nnls_df(sums.select("v", F.array(*[F.col(f"x{c}") for c in range(k)]).alias("r")), gram)


def select_weights(fit, grid: list[dict], by: str = "objective", score=None) -> tuple[dict, list[tuple[dict, float]]]:
    """The best of a grid of parameters: least normalized objective, or greatest ``score(result)`` on known labels."""
    tried = []
    for options in grid:
        result = fit(**options)
        tried.append((options, result.history[-1]["normalized"] if by == "objective" else float(score(result))))
    best = min(tried, key=lambda t: t[1]) if by == "objective" else max(tried, key=lambda t: t[1])
    return best[0], tried


def svd_floor(view: DataFrame, k: int, limit: int = 2000) -> float:
    """Least squared error of any rank-k fit of a feature view of at most ``limit`` features."""
    ids = [r["feature"] for r in view.select("feature").distinct().orderBy("feature").collect()]
    if len(ids) > limit:
        raise ValueError("too many features for the driver")
    left, right = view.select("v", F.col("feature").alias("a"), F.col("x")), view.select("v", F.col("feature").alias("b"), F.col("x").alias("y"))
    at = {f: i for i, f in enumerate(ids)}
    gram = np.zeros((len(ids), len(ids)))
    for r in left.join(right, "v").groupBy("a", "b").agg(F.sum(F.col("x") * F.col("y")).alias("g")).collect():
        gram[at[r["a"]], at[r["b"]]] = r["g"]
    return float(np.maximum(np.linalg.eigvalsh(gram)[::-1][k:], 0).sum())


def save_model(result: JointResult, path: str) -> None:
    """Factor and representatives as Parquet, label map and history as JSON text."""
    result.factor.write.parquet(f"{path}/factor")
    if result.reps is not None:
        result.reps.write.parquet(f"{path}/reps")
    meta = {"label_map": None if result.label_map is None else result.label_map.tolist(), "history": result.history, "reps": result.reps is not None}
    result.factor.sparkSession.createDataFrame([(json.dumps(meta),)], "value string").coalesce(1).write.text(f"{path}/meta")


def load_model(spark: SparkSession, path: str) -> JointResult:
    meta = json.loads(spark.read.text(f"{path}/meta").first()["value"])
    factor = spark.read.parquet(f"{path}/factor")
    reps = spark.read.parquet(f"{path}/reps") if meta["reps"] else None
    return JointResult(factor, hard_assign(factor), reps, None if meta["label_map"] is None else np.array(meta["label_map"]), meta["history"])
