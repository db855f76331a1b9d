"""Feature and relation views of objects, and their scaling.

A feature view is ``(v, feature, x)`` in long form, nonnegative; a relation view
is ``(i, j, w)``, symmetric, or a hypergraph that is never multiplied out.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hyperclust.hypergraph import BROADCAST_KEYS, Hypergraph, repeated
from hyperclust.plans.materialize import cut


def array_view(df: DataFrame, obj: str, array: str, nonneg: str = "shift") -> DataFrame:
    """From an array column, one feature per place."""
    long = df.select(F.col(obj).cast("long").alias("v"), F.posexplode(array).alias("feature", "x")).select("v", F.col("feature").cast("long"), F.col("x").cast("double"))
    return nonnegative(long, nonneg)


def column_view(df: DataFrame, obj: str, columns: list[str], nonneg: str = "shift") -> DataFrame:
    """From numeric columns, one feature per column."""
    return array_view(df.select(F.col(obj), F.array(*[F.col(c).cast("double") for c in columns]).alias("_a")), obj, "_a", nonneg)


def nonnegative(view: DataFrame, how: str = "shift") -> DataFrame:
    """``shift`` by each feature's least value, ``split`` into positive and negative parts, ``clip`` or ``abs``."""
    if how == "shift":
        least = view.groupBy("feature").agg(F.min("x").alias("low"))
        return view.join(least, "feature").select("v", "feature", F.when(F.col("low") < 0, F.col("x") - F.col("low")).otherwise(F.col("x")).alias("x"))
    if how == "split":
        parts = F.array(
            F.struct((2 * F.col("feature")).alias("feature"), F.greatest("x", F.lit(0.0)).alias("x")),
            F.struct((2 * F.col("feature") + 1).alias("feature"), F.greatest(-F.col("x"), F.lit(0.0)).alias("x")),
        )
        return view.select("v", F.explode(parts).alias("p")).select("v", "p.feature", "p.x").where("x > 0")
    if how in ("clip", "abs"):
        return view.select("v", "feature", (F.greatest("x", F.lit(0.0)) if how == "clip" else F.abs("x")).alias("x")).where("x > 0")
    raise ValueError(f"unknown nonneg {how!r}")


def _runs_of(words: Column) -> Column:
    """``(feature, tf)`` of the sorted hashes ``words``, one for each that is there."""
    at = F.sequence(F.lit(1), F.size(words))
    first = F.when(F.size(words) > 0, F.filter(at, lambda i: (i == 1) | (F.element_at(words, i) != F.get(words, i - 2)))).otherwise(F.array().cast("array<int>"))
    after = F.concat(F.slice(first, F.lit(2), F.greatest(F.size(first), F.lit(1))), F.array(F.size(words) + 1))
    return F.zip_with(first, after, lambda i, j: F.when(i.isNotNull(), F.struct(F.element_at(words, i).alias("feature"), (j - i).cast("long").alias("tf"))))


def tfidf_view(docs: DataFrame, obj: str, text: str, low: int = 51, high: int | None = None) -> DataFrame:
    """Term frequency times log of inverse document frequency, for words in ``low`` or more documents.

    Texts are split once, into a table of terms.  Words are counted in their own
    row, so nothing is shuffled unless several rows are one object.
    """
    words = F.filter(F.split(F.lower(text), r"[^\p{L}]+"), lambda w: w != "")
    told = docs.select(F.col(obj).cast("long").alias("v"), F.sort_array(F.transform(words, lambda w: F.xxhash64(w))).alias("words")).where("words is not null")
    # a column of its own, as the lambdas ask for it once a word
    terms = told.select("v", F.explode(F.filter(_runs_of(F.col("words")), lambda t: t.isNotNull())).alias("t")).select("v", "t.feature", "t.tf")
    null = docs.where(F.col(obj).cast("long").isNull()).limit(2).count()
    if null > 1 or repeated(docs, obj):
        terms = terms.groupBy("v", "feature").agg(F.sum("tf").alias("tf"))
    tf = cut(terms, "terms")
    df = tf.groupBy("feature").agg(F.count(F.lit(1)).alias("df")).where(F.col("df") >= low)
    if high is not None:
        df = df.where(F.col("df") <= high)
    df = cut(df, "term-counts")
    total = docs.count()
    few = F.broadcast(df) if df.count() <= BROADCAST_KEYS else df
    return tf.join(few, "feature").select("v", "feature", (F.col("tf") * F.log(F.lit(float(total)) / F.col("df"))).alias("x")).where("x > 0")


def keyword_view(rows: DataFrame, obj: str, word: str) -> DataFrame:
    """0/1 features from (object, keyword) rows."""
    return rows.select(F.col(obj).cast("long").alias("v"), F.xxhash64(word).alias("feature")).distinct().withColumn("x", F.lit(1.0))


def bipartite_view(rows: DataFrame, obj: str, feature: str, count: bool = True) -> DataFrame:
    """Counts, or 0/1, of (object, feature) rows."""
    counts = rows.groupBy(F.col(obj).cast("long").alias("v"), F.col(feature).cast("long").alias("feature")).agg(F.count(F.lit(1)).cast("double").alias("x"))
    return counts if count else counts.withColumn("x", F.lit(1.0))


def link_view(rows: DataFrame, src: str, dst: str) -> DataFrame:
    """0/1 features: what an object points to."""
    return bipartite_view(rows, src, dst, count=False)


def unit_columns(view: DataFrame, objects: int | None = None) -> DataFrame:
    """Every object's features scaled to length 1; lengths are broadcast if ``objects`` tells that they are few."""
    norm = view.groupBy("v").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("norm"))
    return view.join(F.broadcast(norm) if objects is not None and objects <= BROADCAST_KEYS else norm, "v").where("norm > 0").select("v", "feature", (F.col("x") / F.col("norm")).alias("x"))


def stack_views(views: list[DataFrame], alpha: list[float]) -> DataFrame:
    """All feature views as one, each times the square root of its weight; features keep their view's number."""
    out = None
    for number, (view, weight) in enumerate(zip(views, alpha, strict=True)):
        part = view.select("v", F.lit(number).alias("view"), "feature", (F.col("x") * float(weight) ** 0.5).alias("x"))
        out = part if out is None else out.unionByName(part)
    return out


def relation_view(pairs: DataFrame, i: str = "i", j: str = "j", w: str = "w", symmetrize: str = "max") -> DataFrame:
    """A symmetric relation from one-way or two-way pairs."""
    one = pairs.select(F.col(i).cast("long").alias("i"), F.col(j).cast("long").alias("j"), F.col(w).cast("double").alias("w"))
    both = one.unionByName(one.select(F.col("j").alias("i"), F.col("i").alias("j"), "w").where("i <> j"))
    return both.groupBy("i", "j").agg((F.max if symmetrize == "max" else F.sum)("w").alias("w"))


def degree_scale(relation: DataFrame) -> DataFrame:
    """Entries over the square roots of both row sums; rows of sum 0 stay 0."""
    sums = relation.groupBy("i").agg(F.sum("w").alias("s"))
    left, right = sums.select("i", F.col("s").alias("s_i")), sums.select(F.col("i").alias("j"), F.col("s").alias("s_j"))
    scaled = F.when((F.col("s_i") > 0) & (F.col("s_j") > 0), F.col("w") / F.sqrt(F.col("s_i") * F.col("s_j"))).otherwise(0.0)
    return relation.join(left, "i").join(right, "j").select("i", "j", scaled.alias("w"))


def similarity_view(view: DataFrame, top: int = 10) -> DataFrame:
    """Cosine graph: each object's ``top`` most similar objects that share a feature, made symmetric."""
    unit = unit_columns(view)
    left, right = unit.select(F.col("v").alias("i"), "feature", "x"), unit.select(F.col("v").alias("j"), "feature", F.col("x").alias("y"))
    dots = left.join(right, "feature").where("i <> j").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("w"))
    best = F.row_number().over(Window.partitionBy("i").orderBy(F.col("w").desc(), "j"))
    return relation_view(dots.withColumn("_r", best).where(F.col("_r") <= top).drop("_r"))


def nearest_by_product(long: DataFrame, top: int, block: int = 2048) -> DataFrame:
    """``(i, j, w, r)``: each object's ``top`` others by inner product of the features ``(v, feature, x)``, the least id of equals.

    Blocks of objects meet each other, each pair of blocks in a task of its own,
    so all pairs are compared and only the best of each block are shuffled on.
    """
    whole = long.where("v is not null and x is not null").groupBy(F.col("v").cast("long").alias("v"), F.col("feature").cast("long").alias("feature")).agg(F.sum(F.col("x").cast("double")).alias("x"))
    whole = whole.groupBy("v").agg(F.collect_list("feature").alias("features"), F.collect_list("x").alias("xs"))
    whole = cut(whole, "objects-by-feature")
    parts = max(1, -(-whole.count() // block))
    dealt = whole.withColumn("b", F.pmod(F.xxhash64("v"), F.lit(parts)).cast("int"))
    others = F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("o")
    left = dealt.select(F.col("b").alias("p"), others, F.lit(True).alias("asks"), "v", "features", "xs").withColumnRenamed("o", "q")
    right = dealt.select(others, F.col("b").alias("q"), F.lit(False).alias("asks"), "v", "features", "xs").withColumnRenamed("o", "p")

    def best(table: pa.Table) -> pa.Table:
        asks, v = np.asarray(table.column("asks").to_pylist(), bool), table.column("v").to_numpy()
        features, xs = (table.column(c).combine_chunks() for c in ("features", "xs"))
        row = np.repeat(np.arange(len(v)), np.diff(features.offsets.to_numpy()))
        names, at = np.unique(features.flatten().to_numpy(), return_inverse=True)
        dense = np.zeros((len(v), len(names)))
        dense[row, at] = xs.flatten().to_numpy()
        i, j = v[asks], v[~asks]
        if not len(i) or not len(j):
            return pa.table({"i": pa.array([], pa.int64()), "j": pa.array([], pa.int64()), "w": pa.array([], pa.float64())})
        products = dense[asks] @ dense[~asks].T
        products[i[:, None] == j[None, :]] = -np.inf
        least = np.partition(products, -min(top, len(j)), axis=1)[:, -min(top, len(j))]
        x, y = np.nonzero((products >= least[:, None]) & (products > -np.inf))  # all equals of the last one
        return pa.table({"i": i[x], "j": j[y], "w": products[x, y]})

    met = left.unionByName(right).groupBy("p", "q").applyInArrow(best, "i long, j long, w double")
    place = F.row_number().over(Window.partitionBy("i").orderBy(F.col("w").desc(), "j"))
    return met.withColumn("r", place).where(F.col("r") <= top)


@dataclass(frozen=True)
class Relation:
    """A relation, by its entries or by a hypergraph, times a number.

    ``entries`` hold an already degree-scaled relation; a hypergraph's own
    relation is scaled by its degrees in products.
    """

    entries: DataFrame | None = None
    hg: Hypergraph | None = None
    scale: float = 1.0

    def product(self, factor: DataFrame, k: int) -> DataFrame:
        """``(v, s)``: the relation times ``factor(v, h)``."""
        if self.hg is not None:
            out = self.hg.apply(factor, k).select("v", F.col("h").alias("s"))
        else:
            to = self.entries.join(factor.select(F.col("v").alias("j"), "h"), "j").groupBy(F.col("i").alias("v"))
            sums = to.agg(*[F.sum(F.col("w") * F.col("h")[c]).alias(f"x{c}") for c in range(k)])
            out = sums.select("v", F.array(*[F.col(f"x{c}") for c in range(k)]).alias("s"))
        if self.scale == 1.0:
            return out
        return out.select("v", F.transform("s", lambda x: x * self.scale).alias("s"))

    def norm(self, mode: str = "exact") -> float:
        if self.hg is not None:
            return self.scale * self.hg.relation_fro(mode)
        return self.scale * float(self.entries.agg(F.sum(F.col("w") * F.col("w")).alias("q")).first()["q"] or 0.0) ** 0.5

    def largest(self) -> float:
        if self.hg is not None:
            return self.scale * float(self.hg.max_relation().first()["largest"] or 0.0)
        return self.scale * float(self.entries.agg(F.max("w").alias("m")).first()["m"] or 0.0)

    def balanced(self, n: int, mode: str = "exact") -> Relation:
        """Scaled so that the norm is the square root of ``n``."""
        norm = self.norm(mode)
        return Relation(self.entries, self.hg, self.scale * (n**0.5 / norm if norm else 1.0))


def coupling_weights(relations: list[Relation], beta: list[float]) -> list[float]:
    """How strongly each helper factor is held to the shared one."""
    return [b * r.largest() for r, b in zip(relations, beta, strict=True)]
