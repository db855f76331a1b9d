"""Samples of labels and of must-link and cannot-link pairs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hyperclust.operators.components import connected_components
from hyperclust.plans.materialize import cut


def seeded(seed: int, *columns: str) -> Column:
    """A reproducible order: md5 of the seed and the columns, alike in other engines."""
    return F.md5(F.concat_ws(":", F.lit(str(seed)), *[F.col(c).cast("string") for c in columns]).cast("binary"))


def sample_labels(truth: DataFrame, rate: float, seed: int) -> DataFrame:
    """``(v, t)``: of each class the first ``ceil(rate * size)`` objects in seeded order."""
    place = F.row_number().over(Window.partitionBy("t").orderBy(seeded(seed, "v"), "v"))
    size = F.count(F.lit(1)).over(Window.partitionBy("t"))
    ranked = truth.select("v", "t", place.alias("_r"), size.alias("_n"))
    return ranked.where(F.col("_r") <= F.ceil(F.col("_n") * rate)).select("v", "t")


def label_mask(labels: DataFrame, objects: DataFrame) -> DataFrame:
    """``(v, observed)`` for all objects."""
    return objects.select("v").join(labels.select("v", F.lit(True).alias("seen")), "v", "left").select("v", F.coalesce("seen", F.lit(False)).alias("observed"))


def scale_labels(labels: DataFrame) -> DataFrame:
    """``(v, t, w)``: the labels of each object weighted so that they make a vector of length 1; a single label weighs 1."""
    labels = labels.select("v", "t").distinct()
    held = labels.groupBy("v").agg(F.count(F.lit(1)).alias("n"))
    return labels.join(held, "v").select("v", "t", (1 / F.sqrt("n")).alias("w"))


def numbered(df: DataFrame, key: str) -> DataFrame:
    """``df`` with ``at``, its rows' places 0, 1, ... in the order of ``key``.

    Rows are numbered within ranges of the key; only the ranges' sizes, one row
    each, meet in one task.
    """
    ranged = cut(df.repartitionByRange(key).withColumn("_range", F.spark_partition_id()), "ranges")
    sizes = ranged.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"))
    before = sizes.select("_range", (F.sum("_n").over(Window.orderBy("_range")) - F.col("_n")).alias("_before"))
    place = F.row_number().over(Window.partitionBy("_range").orderBy(key)) - 1
    return ranged.withColumn("_place", place).join(F.broadcast(before), "_range").select(*df.columns, (F.col("_place") + F.col("_before")).alias("at"))


def sample_pairs(truth: DataFrame, count: int, seed: int) -> DataFrame:
    """``(i, j, must)``, i < j: ``count`` draws of two objects by hashed places, repeats and self-pairs left out."""
    spark = truth.sparkSession
    places = cut(numbered(truth.select("v", "t"), "v"), "places")
    n = places.count()

    def draw(side: int) -> Column:
        return F.pmod(F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit(str(side)), F.col("id").cast("string")).cast("binary")), 1, 12), 16, 10).cast("long"), F.lit(n))

    draws = spark.range(count).select("id", draw(0).alias("a"), draw(1).alias("b"))
    one = places.select(F.col("at").alias("a"), F.col("v").alias("x"), F.col("t").alias("s"))
    two = places.select(F.col("at").alias("b"), F.col("v").alias("y"), F.col("t").alias("u"))
    drawn = draws.join(one, "a").join(two, "b").where("x <> y")
    return drawn.select(F.least("x", "y").alias("i"), F.greatest("x", "y").alias("j"), (F.col("s") == F.col("u")).alias("must")).distinct()


def pairs_from_labels(labels: DataFrame) -> DataFrame:
    """All pairs of labelled objects; the square of their number, so for small sets of labels."""
    x, y = labels.select(F.col("v").alias("i"), F.col("t").alias("s")), labels.select(F.col("v").alias("j"), F.col("t").alias("u"))
    return x.join(y, F.col("i") < F.col("j")).select("i", "j", (F.col("s") == F.col("u")).alias("must"))


def count_pairs_from_labels(labels: DataFrame) -> DataFrame:
    """``(must, n)``: how many of ``pairs_from_labels`` there are of each kind, from sizes of classes in place of pairs.

    Rows of one object make no pair; a pair with an unknown label has a null ``must``.
    """
    each = labels.where("v is not null").groupBy("v", "t").agg(F.count(F.lit(1)).alias("m"))
    known = F.col("t").isNotNull()

    def within(rows: DataFrame, *by: str) -> DataFrame:
        """Pairs of unlike objects in each group: half the square of its rows, less the squares of its objects'."""
        objects = rows.groupBy(*by, "v").agg(F.sum("m").alias("m"))
        groups = objects.groupBy(*by).agg(F.sum("m").cast("decimal(19,0)").alias("all"), F.sum((F.col("m") * F.col("m")).cast("decimal(19,0)")).alias("own"))
        return groups.select(((F.col("all") * F.col("all") - F.col("own")) / 2).alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n"))

    every, both, same = within(each), within(each.where(known)), within(each.where(known), "t")
    counts = every.withColumnRenamed("n", "every").join(both.withColumnRenamed("n", "both"), how="cross").join(same.withColumnRenamed("n", "same"), how="cross")
    kinds = F.array(*[F.struct(F.lit(must).cast("boolean").alias("must"), n.alias("n")) for must, n in ((True, F.col("same")), (False, F.col("both") - F.col("same")), (None, F.col("every") - F.col("both")))])
    return counts.select(F.explode(kinds).alias("k")).select("k.must", "k.n").where("n > 0")


def expand_pairs(pairs: DataFrame) -> DataFrame:
    """Both directions of each pair."""
    return pairs.select("i", "j", "must").unionByName(pairs.select(F.col("j").alias("i"), F.col("i").alias("j"), "must"))


def scale_pairs(pairs: DataFrame) -> DataFrame:
    """``(i, j, s)`` both ways: 1 or 0 by must, over square roots of the must-link degrees where both are positive."""
    both = expand_pairs(pairs).withColumn("s", F.col("must").cast("double"))
    deg = both.groupBy("i").agg(F.sum("s").alias("d"))
    left, right = deg.select("i", F.col("d").alias("d_i")), deg.select(F.col("i").alias("j"), F.col("d").alias("d_j"))
    return both.join(left, "i").join(right, "j").select("i", "j", F.when(F.col("s") > 0, F.col("s") / F.sqrt(F.col("d_i") * F.col("d_j"))).otherwise(0.0).alias("s"))


def close_pairs(pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Groups ``(id, component)`` of must-links, and the cannot-links inside a group."""
    groups = connected_components(pairs.where("must").select(F.col("i").alias("u"), F.col("j").alias("v")))
    a, b = groups.select(F.col("id").alias("i"), F.col("component").alias("g_i")), groups.select(F.col("id").alias("j"), F.col("component").alias("g_j"))
    return groups, pairs.where("not must").join(a, "i").join(b, "j").where("g_i = g_j").select("i", "j")


def run_plan(methods: dict[str, bool], masks: int = 5, per_mask: int = 3, unsupervised: int = 5) -> list[tuple[str, int, int]]:
    """``(method, mask, run)``: five masks times three runs if a method is supervised, else five runs."""
    out = []
    for name, supervised in methods.items():
        out += [(name, m, r) for m in range(masks) for r in range(per_mask)] if supervised else [(name, 0, r) for r in range(unsupervised)]
    return out
