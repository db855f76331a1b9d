"""Hypergraphs as three DataFrames, and their algebra."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hyperclust.plans.materialize import cut, free

#: Keys of eight bytes that may be broadcast.
BROADCAST_KEYS = 2_000_000


@dataclass(frozen=True)
class Hypergraph:
    """``incidence(e, v, a)``, ``edges(e, f, size)`` and ``vertices(v, deg)``.

    ``a`` is 1 in a given hypergraph and a count after vertices were merged;
    ``size`` is the sum of ``a`` over an edge and ``deg`` the sum of ``f * a``
    over a vertex.
    """

    incidence: DataFrame
    edges: DataFrame
    vertices: DataFrame

    # -- construction

    @classmethod
    def from_incidence(cls, df: DataFrame, edge: str, node: str, weight: DataFrame | None = None, min_size: int = 2) -> Hypergraph:
        """From (edge, node) rows: repeated rows count once, edges below ``min_size`` nodes go.

        ``weight(e, f)`` gives edge weights; an edge without one weighs 1, one
        of weight 0 or less is left out.  Rows with a null end are left out.
        """
        rows = df.select(F.col(edge).cast("long").alias("e"), F.col(node).cast("long").alias("v")).where("e is not null and v is not null")
        # dealt by edge once, for the distinct rows, the sizes and the join of both
        rows = rows.repartition("e").distinct()
        sizes = rows.groupBy("e").agg(F.count(F.lit(1)).cast("double").alias("size")).where(F.col("size") >= min_size)
        if weight is None:
            edges = sizes.select("e", F.lit(1.0).alias("f"), "size")
        else:
            given = weight.select(F.col("e").cast("long").alias("e"), F.col("f").cast("double").alias("f")).groupBy("e").agg(F.max("f").alias("f"))
            edges = sizes.join(given, "e", "left").select("e", F.coalesce("f", F.lit(1.0)).alias("f"), "size").where("f > 0")
        incidence = rows.join(edges.select("e"), "e", "left_semi").select("e", "v", F.lit(1.0).alias("a"))
        return cls._with_degrees(incidence, edges)

    @classmethod
    def from_sets(cls, df: DataFrame, edge: str, members: str, min_size: int = 2) -> Hypergraph:
        """From one row per edge with an array of its members."""
        return cls.from_incidence(df.select(F.col(edge).alias("e"), F.explode(F.array_distinct(members)).alias("v")), "e", "v", min_size=min_size)

    @classmethod
    def from_sessions(cls, df: DataFrame, user: str, ts: str, node: str, gap_seconds: int, min_size: int = 2) -> Hypergraph:
        """Edges are runs of a user's events with pauses of at most ``gap_seconds``."""
        return cls.from_incidence(session_rows(df, user, ts, node, gap_seconds), "e", "v", min_size=min_size)

    @classmethod
    def from_neighbourhoods(cls, df: DataFrame, src: str, dst: str, min_size: int = 2) -> Hypergraph:
        """One edge per object: itself and all it points to."""
        links = df.select(F.col(src).alias("e"), F.col(dst).alias("v"))
        return cls.from_incidence(links.unionByName(links.select("e", F.col("e").alias("v"))), "e", "v", min_size=min_size)

    @classmethod
    def _with_degrees(cls, incidence: DataFrame, edges: DataFrame) -> Hypergraph:
        degrees = incidence.join(edges.select("e", "f"), "e").groupBy("v").agg(F.sum(F.col("f") * F.col("a")).alias("deg"))
        return cls(incidence, edges, degrees)

    def saved(self, name: str = "hypergraph") -> Hypergraph:
        """The same hypergraph, read from tables in the shared folder."""
        incidence, edges = cut(self.incidence, f"{name}-incidence"), cut(self.edges, f"{name}-edges")
        return Hypergraph(incidence, edges, cut(self._with_degrees(incidence, edges).vertices, f"{name}-vertices"))

    # -- measures of the hypergraph itself

    def vertex_degree(self) -> DataFrame:
        return self.vertices

    def edge_size(self) -> DataFrame:
        return self.edges.select("e", "size")

    def validate(self) -> DataFrame:
        """``(rule, n)``: how many rows break each rule of a hypergraph."""
        small = self.edges.where("size < 2").agg(F.count(F.lit(1)).alias("n")).select(F.lit("edge_below_two").alias("rule"), "n")
        light = self.edges.where("f <= 0 or f is null").agg(F.count(F.lit(1)).alias("n")).select(F.lit("weight_not_positive").alias("rule"), "n")
        bare = self.vertices.join(self.incidence, "v", "left_anti").agg(F.count(F.lit(1)).alias("n")).select(F.lit("vertex_uncovered").alias("rule"), "n")
        lost = self.incidence.join(self.edges, "e", "left_anti").agg(F.count(F.lit(1)).alias("n")).select(F.lit("incidence_without_edge").alias("rule"), "n")
        return small.unionByName(light).unionByName(bare).unionByName(lost)

    def profile(self) -> DataFrame:
        """One row: vertices, edges, incidences, largest edge and degree, mean size."""
        e = self.edges.agg(F.count(F.lit(1)).alias("edges"), F.sum("size").cast("long").alias("incidences"), F.max("size").alias("largest_edge"), F.avg("size").alias("mean_size"))
        v = self.vertices.agg(F.count(F.lit(1)).alias("vertices"), F.max("deg").alias("largest_degree"))
        return e.join(v, how="cross")

    # -- derived hypergraphs and relations

    def dual(self, weights: str = "unit") -> Hypergraph:
        """Vertices become edges and edges vertices.  ``weights`` is ``unit`` or ``renormalize``.

        With unit weights the dual's relation is the edge relation; with
        ``renormalize`` the weighted incidences count, and the degrees are the
        transposed incidence's own.
        """
        if weights == "unit":
            swapped = self.incidence.select(F.col("v").alias("e"), F.col("e").alias("v"), "a")
        elif weights == "renormalize":
            swapped = self.incidence.join(self.edges.select("e", "f"), "e").select(F.col("v").alias("e"), F.col("e").alias("v"), (F.col("a") * F.col("f")).alias("a"))
        else:
            raise ValueError(f"unknown weights {weights!r}")
        edges = swapped.groupBy("e").agg(F.sum("a").alias("size")).select("e", F.lit(1.0).alias("f"), "size")
        return self._with_degrees(swapped, edges)

    def vertex_relation(self, diag: bool = True, cap: int | None = None, seed: int = 13) -> DataFrame:
        """``(i, j, w)``: f * a_i * a_j / size summed over shared edges.

        ``cap`` bounds the pairs of one edge: a larger edge is dealt, by a seeded
        hash, into groups of about ``cap`` members, and its weight is spread
        over the pairs within groups.  Only coarsening asks for it; measures and
        refinement never do.
        """
        rows = self.incidence.join(self.edges, "e")
        if cap is None:
            rows = rows.withColumns({"g": F.lit(0), "spread": F.lit(1.0)})
        else:
            # by the members left, which contraction makes fewer; the size stays
            rows = rows.join(self.incidence.groupBy("e").agg(F.count(F.lit(1)).alias("m")), "e")
            groups = F.ceil(F.col("m") / cap)
            spread = F.when(F.col("m") > cap, (F.col("m") - 1) / F.greatest(F.col("m") / groups - 1, F.lit(1.0))).otherwise(1.0)
            rows = rows.withColumns({"g": F.when(F.col("m") > cap, F.pmod(F.xxhash64(F.lit(seed), "e", "v"), groups)).otherwise(0), "spread": spread})
        left = rows.select("e", "g", F.col("v").alias("i"), (F.col("f") * F.col("a") * F.col("spread") / F.col("size")).alias("x"))
        right = rows.select("e", "g", F.col("v").alias("j"), F.col("a").alias("y"))
        pairs = left.join(right, ["e", "g"])
        if not diag:
            pairs = pairs.where("i <> j")
        return pairs.groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("w"))

    def edge_relation(self) -> DataFrame:
        """``(i, j, w)`` over edges: 1 / deg summed over shared vertices."""
        rows = self.incidence.join(self.vertices, "v")
        left = rows.select("v", F.col("e").alias("i"), (F.col("a") / F.col("deg")).alias("x"))
        right = rows.select("v", F.col("e").alias("j"), F.col("a").alias("y"))
        return left.join(right, "v").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("w"))

    def _scaled(self, power: float) -> DataFrame:
        deg = self.vertices.select("v", F.pow("deg", F.lit(-power)).alias("s"))
        left, right = deg.select(F.col("v").alias("i"), F.col("s").alias("s_i")), deg.select(F.col("v").alias("j"), F.col("s").alias("s_j"))
        return self.vertex_relation().join(left, "i").join(right, "j").select("i", "j", (F.col("w") * F.col("s_i") * F.col("s_j")).alias("w"))

    def cut_relation(self) -> DataFrame:
        """The relation scaled by square roots of degrees on both sides."""
        return self._scaled(0.5)

    def kernel_relation(self) -> DataFrame:
        """The kernel: the relation divided by both degrees."""
        return self._scaled(1.0)

    def apply(self, factor: DataFrame, k: int, scaling: str = "half") -> DataFrame:
        """Product of the relation with ``factor(v, h)`` without making the relation.

        Sums go from vertices to edges and back, ``k`` columns at a time, so the
        work follows the incidences.  ``scaling`` is ``none``, ``half`` (both
        sides by square roots of degrees) or ``full``.
        """
        power = {"none": 0.0, "half": 0.5, "full": 1.0}[scaling]
        s = F.pow("deg", F.lit(-power))
        start = factor.join(self.vertices, "v").select("v", *[(F.col("h")[i] * s).alias(f"x{i}") for i in range(k)])
        up = self.incidence.join(start, "v").groupBy("e").agg(*[F.sum(F.col("a") * F.col(f"x{i}")).alias(f"x{i}") for i in range(k)])
        up = up.join(self.edges, "e").select("e", *[(F.col(f"x{i}") * F.col("f") / F.col("size")).alias(f"x{i}") for i in range(k)])
        down = self.incidence.join(up, "e").groupBy("v").agg(*[F.sum(F.col("a") * F.col(f"x{i}")).alias(f"x{i}") for i in range(k)])
        return down.join(self.vertices, "v").select("v", F.array(*[F.col(f"x{i}") * s for i in range(k)]).alias("h"))

    def max_relation(self) -> DataFrame:
        """Largest entry of the scaled relation, which lies on its diagonal since it is positive semidefinite."""
        diagonal = self.incidence.join(self.edges, "e").groupBy("v").agg(F.sum(F.col("f") * F.col("a") * F.col("a") / F.col("size")).alias("d"))
        return diagonal.join(self.vertices, "v").agg(F.max(F.col("d") / F.col("deg")).alias("largest"))

    def relation_fro(self, mode: str = "exact", probes: int = 32, seed: int = 7) -> float:
        """Frobenius norm of the scaled relation, from its entries or from products with random signs."""
        if mode == "exact":
            value = self.cut_relation().agg(F.sum(F.col("w") * F.col("w")).alias("q")).first()["q"]
            return float(value or 0.0) ** 0.5
        signs = F.array(*[F.when(F.pmod(F.xxhash64(F.lit(seed), F.lit(p), "v"), F.lit(2)) == 0, 1.0).otherwise(-1.0) for p in range(probes)])
        product = self.apply(self.vertices.select("v", signs.alias("h")), probes)
        squares = F.aggregate("h", F.lit(0.0), lambda acc, x: acc + x * x)
        return float(product.agg(F.sum(squares).alias("q")).first()["q"] / probes) ** 0.5


def session_rows(df: DataFrame, user: str, ts: str, node: str, gap_seconds: int) -> DataFrame:
    """``(e, v)``: a session id for each event; it starts anew after a pause above the gap.

    The id is made of the user and the number of the session, so it is the same
    however the rows are partitioned.  Times count as their nearest whole second,
    the even one of two equally near.
    """
    by = Window.partitionBy(user).orderBy(ts, node)
    seconds = F.rint(F.unix_micros(F.col(ts).cast("timestamp")) / 1e6)
    opened = F.when(seconds - F.lag(seconds).over(by) <= gap_seconds, 0).otherwise(1)
    marked = df.select(user, ts, node).withColumn("_open", opened)
    number = F.sum("_open").over(by.rowsBetween(Window.unboundedPreceding, 0))
    return marked.select((F.col(user).cast("long") * 1_000_000 + number).alias("e"), F.col(node).cast("long").alias("v"))


def word_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", low: int = 2, high: int | None = 50) -> DataFrame:
    """``(doc, word)`` rows for words that ``low`` to ``high`` documents hold."""
    words = docs.select(F.col(id_col).alias("doc"), F.explode(F.array_distinct(F.split(F.lower(text_col), r"[^\p{L}]+"))).alias("word")).where("word <> ''")
    held = words.groupBy("word").agg(F.count(F.lit(1)).alias("df")).where(F.col("df") >= low)
    if high is not None:
        held = held.where(F.col("df") <= high)
    return words.join(held.select("word"), "word", "left_semi").select("doc", "word")


def repeated(docs: DataFrame, id_col: str) -> bool:
    """Whether several rows have one id, which is not null."""
    ids = docs.select(F.col(id_col).cast("long").alias("v")).where("v is not null")
    return not ids.groupBy("v").agg(F.count(F.lit(1)).alias("n")).where("n > 1").isEmpty()


def word_hypergraph(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", low: int = 2, high: int = 50) -> Hypergraph:
    """Vertices are documents, edges the words they share, as hashes.

    Words are counted first, then those that make edges are written: frequent
    words are most of all, and are neither shuffled nor written.
    """
    words = F.split(F.lower(text_col), r"[^\p{L}]+")
    hashed = F.array_distinct(F.transform(F.filter(words, lambda w: w != ""), lambda w: F.xxhash64(w)))
    held = docs.select(F.col(id_col).cast("long").alias("v"), F.explode(hashed).alias("e")).where("v is not null")
    if repeated(docs, id_col):
        held = held.distinct()
    sizes = held.groupBy("e").agg(F.count(F.lit(1)).cast("double").alias("size")).where(F.col("size").between(max(2, low), high))
    edges = cut(sizes.select("e", F.lit(1.0).alias("f"), "size"), "word-edges")
    free(docs.sparkSession)
    wanted = edges.select("e")
    rows = held.join(F.broadcast(wanted) if wanted.count() <= BROADCAST_KEYS else wanted, "e", "left_semi")
    return Hypergraph._with_degrees(cut(rows.select("e", "v", F.lit(1.0).alias("a")), "words"), edges)
