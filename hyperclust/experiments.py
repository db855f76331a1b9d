"""The experiments, on the given tables and on planted data.

A run is a row ``(method, dataset, mask, run, metric, value, seconds, status)``.
A method that fails, runs out of its time or is too large gives a row that says so.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hyperclust.baselines import multiview, structure, supervised
from hyperclust.hypergraph import Hypergraph, word_hypergraph, word_rows
from hyperclust.operators import measures, views
from hyperclust.operators.cut import cut_value
from hyperclust.operators.joint import JointModel
from hyperclust.operators.multilevel import multilevel_cut
from hyperclust.operators.supervision import sample_labels, sample_pairs
from hyperclust.plans.materialize import cut, free, made, remove
from hyperclust.sources.planted import planted
from hyperclust.sources.tables import load

RUNS_SCHEMA = "method string, dataset string, mask int, run int, metric string, value double, seconds double, status string"


@dataclass
class Bundle:
    """One data set: hypergraph of the objects, feature views, further relations, classes."""

    name: str
    k: int
    hg: Hypergraph
    features: list[DataFrame]
    relations: list[DataFrame]
    truth: DataFrame  # (v, t), t from 0 to k - 1
    pairs: int = 500

    @property
    def objects(self) -> DataFrame:
        return self.truth.select("v")

    def labels(self, rate: float, seed: int) -> DataFrame:
        return sample_labels(self.truth, rate, seed).select("v", F.col("t").alias("c"))


def _classes(df: DataFrame, key: str, column: str) -> DataFrame:
    order = df.select(column).distinct().withColumn("t", (F.row_number().over(Window.orderBy(column)) - 1).cast("int"))
    return cut(df.join(F.broadcast(order), column).select(F.col(key).cast("long").alias("v"), "t"), "truth")


def documents_bundle(spark: SparkSession, d: str, similarity: bool = False) -> Bundle:
    """Documents and the words they share; tf-idf of frequent words; the language."""
    docs = load(spark, d, "documents")
    first = len(made())
    hg = word_hypergraph(docs).saved("documents")
    remove(spark, made()[first:-3])
    free(spark)
    tfidf = views.tfidf_view(docs, "doc_id", "text")
    free(spark)
    relations = [cut(views.similarity_view(tfidf), "similar")] if similarity else []
    truth = _classes(docs, "doc_id", "lang").join(hg.vertices.select("v"), "v", "left_semi")
    return Bundle("documents", 4, hg, [tfidf], relations, cut(truth, "truth"))


def baskets_bundle(spark: SparkSession, d: str) -> Bundle:
    """Parts and the orders that hold them; size and price; suppliers; the type of the part."""
    lines, part = load(spark, d, "lineitem"), load(spark, d, "part")
    hg = Hypergraph.from_incidence(lines, "l_orderkey", "l_partkey").saved("baskets")
    numbers = cut(views.column_view(part, "p_partkey", ["p_size", "p_retailprice"]), "numbers")
    clicks = cut(views.bipartite_view(lines, "l_partkey", "l_suppkey"), "suppliers")
    truth = _classes(part, "p_partkey", "p_type").join(hg.vertices.select("v"), "v", "left_semi")
    return Bundle("baskets", 6, hg, [numbers, clicks], [], cut(truth, "truth"))


def sessions_bundle(spark: SparkSession, d: str, k: int = 6) -> Bundle:
    """Keys of events and the days of users that hold them; hours and kinds of events; users.

    The classes are remainders of the keys, which no view tells: scores are those of chance.
    """
    events = load(spark, d, "events").select("ts", "user_id", "event_type", F.get_json_object("props", "$.k").cast("long").alias("key"))
    events = cut(events.where("key is not null"), "events")
    day = F.col("user_id") * 100_000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date"))
    hg = Hypergraph.from_incidence(events.select(day.alias("day"), "key"), "day", "key").saved("sessions")
    kinds = cut(views.bipartite_view(events.select("key", F.xxhash64("event_type", F.hour("ts")).alias("kind")), "key", "kind"), "kinds")
    users = cut(views.bipartite_view(events, "key", "user_id"), "users")
    truth = hg.vertices.select("v", F.pmod("v", F.lit(k)).cast("int").alias("t"))
    return Bundle("sessions", k, hg, [kinds, users], [], cut(truth, "truth"))


def pages_bundle(spark: SparkSession, d: str) -> Bundle:
    """Pages, as the edges of the words' hypergraph; counts of tags; hosts; the language of the markup."""
    pages = load(spark, d, "pages").select("page_id", "url", "html")
    plain = F.regexp_replace("html", r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->|<[^>]*>", " ")
    held = word_rows(pages.select("page_id", plain.alias("plain")), "page_id", "plain").select("doc", F.xxhash64("word").alias("word"))
    hg = Hypergraph.from_incidence(held, "doc", "word").dual().saved("pages")
    tags = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit(r"<([a-zA-Z][a-zA-Z0-9]*)"), F.lit(1))).alias("tag"))
    tags = cut(views.bipartite_view(tags.select("page_id", F.xxhash64(F.lower("tag")).alias("tag")), "page_id", "tag"), "tags")
    hosts = cut(views.keyword_view(pages.select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host")), "page_id", "host"), "hosts")
    truth = _classes(pages.select("page_id", F.regexp_extract("html", r"<html[^>]* lang=\"([a-zA-Z]+)", 1).alias("lang")), "page_id", "lang")
    return Bundle("pages", 4, hg, [tags, hosts], [], cut(truth.join(hg.vertices.select("v"), "v", "left_semi"), "truth"))


def vectors_bundle(spark: SparkSession, d: str, neighbours: int = 10) -> Bundle:
    """Vectors and their nearest neighbours; their parts by sign; the label."""
    emb = load(spark, d, "embeddings")
    view = cut(views.array_view(emb, "vec_id", "embedding", "split"), "vectors")
    near = views.nearest_by_product(emb.select(F.col("vec_id").alias("v"), F.posexplode("embedding").alias("feature", "x")), neighbours)
    hg = Hypergraph.from_neighbourhoods(near, "i", "j").saved("neighbours")
    return Bundle("vectors", 10, hg, [view], [], _classes(emb, "vec_id", "label"), pairs=5000)


def orders_bundle(spark: SparkSession, d: str, top: int = 5) -> Bundle:
    """Orders, as the edges of the parts' hypergraph; words of their parts; the customer's previous order; the nation."""
    lines, part = load(spark, d, "lineitem"), load(spark, d, "part")
    orders = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    best = orders.groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "c_nationkey").limit(top).select("c_nationkey")
    kept = cut(orders.join(F.broadcast(best), "c_nationkey").select("o_orderkey", "o_custkey", "o_orderdate", "c_nationkey"), "orders")
    own = lines.join(kept.select("o_orderkey"), F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")
    hg = Hypergraph.from_incidence(own, "l_orderkey", "l_partkey").dual().saved("orders")
    brands = own.join(part, F.col("l_partkey") == F.col("p_partkey"))
    x1 = cut(views.bipartite_view(brands.select("l_orderkey", F.xxhash64("p_brand").alias("b")), "l_orderkey", "b"), "brands")
    before = F.lag("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    x2 = cut(views.link_view(kept.select(F.col("o_orderkey").alias("src"), before.alias("dst")).where("dst is not null"), "src", "dst"), "previous")
    truth = _classes(kept, "o_orderkey", "c_nationkey").join(hg.vertices.select("v"), "v", "left_semi")
    return Bundle(f"orders{top}", top, hg, [x1, x2], [], cut(truth, "truth"))


def planted_bundle(spark: SparkSession, k: int, n: int, m: int, features: int, seed: int = 0) -> Bundle:
    hg, truth, view = planted(spark, k, n, m, features, seed)
    return Bundle(f"planted-{k}-{n}-{m}-{features}", k, hg.saved("planted"), [cut(view, "view")], [], cut(truth, "truth"))


#: Sizes of the eight planted sets: k, n, m, features.
PLANTED_SIZES = {
    "SYN1": (4, 10_000, 10_000, 2), "SYN2": (4, 50_000, 500_000, 10), "SYN3": (4, 100_000, 1_000_000, 10), "SYN4": (4, 500_000, 1_000_000, 1_000),
    "SYN5": (8, 100_000, 200_000, 10), "SYN6": (8, 100_000, 1_000_000, 10), "SYN7": (8, 500_000, 1_000_000, 10), "SYN8": (8, 500_000, 1_000_000, 1_000),
}


# -- methods: each takes a bundle and a seed and returns (v, c)


def _joint(b: Bundle, seed: int, labels: DataFrame | None = None, pairs: DataFrame | None = None, init: str = "cut", max_iter: int = 10, **options) -> DataFrame:
    start = _start(b, seed) if init == "cut" else "random"
    relations = [views.Relation(hg=b.hg), *[views.Relation(entries=views.degree_scale(r)) for r in b.relations]]
    return JointModel(b.k, seed=seed, max_iter=max_iter, **options).fit(b.features, relations, labels=labels, pairs=pairs, init=start, objects=b.objects).assign


def _every_view(b: Bundle) -> DataFrame:
    return views.stack_views([views.unit_columns(f) for f in b.features], [1.0] * len(b.features)).select("v", F.xxhash64("view", "feature").alias("feature"), "x")


def _start(b: Bundle, seed: int) -> DataFrame:
    return multilevel_cut(b.hg, b.k, seed=seed, ready=True).assign


METHODS: dict[str, Callable[..., DataFrame]] = {
    "multilevel_cut": lambda b, seed, **o: multilevel_cut(b.hg, b.k, seed=seed, **{k: v for k, v in o.items() if k in ("matching", "stop", "max_levels", "base", "absolute")}).assign,
    "balanced_multilevel": lambda b, seed, **o: structure.balanced_multilevel(b.hg, b.k, seed=seed, ready=True),
    "spectral_hypergraph": lambda b, seed, **o: structure.spectral_hypergraph(b.hg, b.k, seed=seed),
    "large_edge_cluster": lambda b, seed, **o: structure.large_edge_cluster(b.hg, b.k, iters=o.get("iters", 10), seed=seed),
    "link_content": lambda b, seed, **o: multiview.link_content(b.objects, b.hg.cut_relation(), _every_view(b), b.k, _start(b, seed), seed=seed),
    "joint_nmf": lambda b, seed, **o: multiview.joint_nmf(views.Relation(hg=b.hg), _every_view(b), b.k, _start(b, seed), b.objects, o.get("max_iter", 10), seed).assign,
    "spectral_ensemble": lambda b, seed, **o: multiview.spectral_ensemble([*multiview.view_partitions(b.features, b.k, [seed, seed + 1]), structure.spectral_hypergraph(b.hg, b.k, 15, seed)], b.k, seed),
    "max_margin_pairs": lambda b, seed, **o: supervised.max_margin_pairs(_every_view(b), sample_pairs(b.truth, o.get("pairs", b.pairs), seed), b.objects, b.k, seed=seed),
    "pair_completion": lambda b, seed, **o: supervised.pair_completion(_every_view(b), sample_pairs(b.truth, o.get("pairs", b.pairs), seed), b.objects, b.k, seed=seed),
    "label_propagation": lambda b, seed, **o: supervised.label_propagation(views.Relation(hg=b.hg), b.labels(o.get("rate", 0.3), seed), b.objects, b.k),
    "partition_level": lambda b, seed, **o: supervised.partition_level(_every_view(b), b.labels(o.get("rate", 0.3), seed), b.objects, b.k, seed=seed),
    "tensor_community": lambda b, seed, **o: multiview.tensor_community([views.Relation(hg=b.hg)], b.labels(o.get("rate", 0.3), seed), b.objects, b.k, init=None, seed=seed),
    "local_structure_multiview": lambda b, seed, **o: supervised.local_structure_multiview(b.features, b.labels(o.get("rate", 0.3), seed), b.objects, b.k),
    "joint_p": lambda b, seed, rate=0.3, **o: _joint(b, seed, labels=b.labels(rate, seed), **_model_options(o)),
    "joint_s": lambda b, seed, **o: _joint(b, seed, pairs=sample_pairs(b.truth, o.get("pairs", b.pairs), seed), **_model_options(o)),
    "joint_u": lambda b, seed, **o: _joint(b, seed, **_model_options(o)),
}
SUPERVISED = {"max_margin_pairs", "pair_completion", "label_propagation", "partition_level", "tensor_community", "local_structure_multiview", "joint_p", "joint_s"}


def _model_options(o: dict) -> dict:
    return {k: v for k, v in o.items() if k in ("alpha", "beta", "normalize", "init", "max_iter", "offset")}


def run_method(b: Bundle, method: str, mask: int, run: int, budget_s: float = 36_000.0, name: str | None = None, **options) -> list[tuple]:
    """Rows of one run: F1, accuracy, NMI, normalized cut and seconds, or its failure.

    Jobs of the run share a tag; what is still running at the budget is cancelled.
    """
    import threading

    spark, tag, label = b.truth.sparkSession, f"run-{method}-{b.name}-{mask}-{run}-{time.monotonic_ns()}", name or method
    timer = threading.Timer(budget_s, lambda: spark.sparkContext.cancelJobsWithTag(tag))
    began = time.perf_counter()
    spark.sparkContext.addJobTag(tag)
    timer.start()
    try:
        assign = cut(METHODS[method](b, 1000 * mask + run, **options), "result")
        seconds = time.perf_counter() - began
        found = measures.evaluate(b.truth, assign) | {"hncut": cut_value(b.hg, assign), "seconds": seconds}
        return [(label, b.name, mask, run, metric, float(value), seconds, "ok") for metric, value in found.items()]
    except multiview.TooLarge:
        status = "oom"
    except Exception:  # a method's failure is a result of the experiment
        status = "timeout" if time.perf_counter() - began >= budget_s else "error"
    finally:
        timer.cancel()
        spark.sparkContext.removeJobTag(tag)
    return [(label, b.name, mask, run, "seconds", time.perf_counter() - began, time.perf_counter() - began, status)]


def _bundles(spark: SparkSession, d: str) -> list[Callable[[], Bundle]]:
    return [lambda: documents_bundle(spark, d), lambda: baskets_bundle(spark, d), lambda: vectors_bundle(spark, d), lambda: orders_bundle(spark, d, 5), lambda: orders_bundle(spark, d, 10)]


def run_workload(spark: SparkSession, d: str, workload: str, seed: int = 0, runs: int = 1, budget_s: float = 36_000.0, scale: float = 0.01) -> DataFrame:
    """One of the experiments as a table of runs; ``runs`` repeats each method with other seeds."""
    rows: list[tuple] = []

    def each(b: Bundle, method: str, **options) -> None:
        for r in range(runs):
            rows.extend(run_method(b, method, seed, r, budget_s, **options))

    docs = lambda **o: documents_bundle(spark, d, **o)
    if workload == "W-7":  # structure-only methods by normalized cut and time
        for make in _bundles(spark, d):
            b = make()
            for method in ("large_edge_cluster", "spectral_hypergraph", "balanced_multilevel", "multilevel_cut"):
                each(b, method)
    elif workload == "W-8":  # views added one at a time
        for b in (docs(), baskets_bundle(spark, d)):
            each(b, "multilevel_cut", name="hypergraph")
            for upto in range(1, len(b.features) + 1):
                each(Bundle(b.name, b.k, b.hg, b.features[:upto], [], b.truth), "joint_u", name=f"hypergraph+{upto} features")
            if b.relations:
                each(b, "joint_u", name="all views")
            each(b, "joint_p", name="all views+labels")
    elif workload == "W-9":  # random against structural start
        for b in (docs(), vectors_bundle(spark, d), planted_bundle(spark, 4, 1000, 1000, 2, seed)):
            for init in ("random", "cut"):
                each(b, "joint_p", name=f"start {init}", init=init)
    elif workload in ("W-10", "W-16"):  # all methods: scores, or times on one set
        for make in _bundles(spark, d) if workload == "W-10" else [lambda: sessions_bundle(spark, d)]:
            b = make()
            for method in METHODS:
                if method not in ("joint_s", "joint_u"):
                    each(b, method)
    elif workload == "W-11":  # share of labels
        for b in (docs(), orders_bundle(spark, d, 5)):
            for percent in range(5, 45, 5):
                for method in ("partition_level", "local_structure_multiview", "joint_p"):
                    each(b, method, name=f"{method} {percent}%", rate=percent / 100)
    elif workload == "W-12":  # number of pairs
        b = vectors_bundle(spark, d)
        n = b.truth.count()
        for count in range(3000, 8000, 1000):
            scaled = max(100, int(count * n / 2485))
            for method in ("max_margin_pairs", "joint_s"):
                each(b, method, name=f"{method} {count}", pairs=scaled)
    elif workload == "W-13":  # labels against pairs
        b = vectors_bundle(spark, d)
        each(b, "joint_p")
        each(b, "joint_s", pairs=max(100, int(7000 * b.truth.count() / 2485)))
    elif workload in ("W-14", "W-15"):  # weights of the views
        b = orders_bundle(spark, d, 5) if workload == "W-14" else docs(similarity=True)
        a, q = len(b.features), 1 + len(b.relations)
        for bits in ((0.3, 0.3, 0.3), (0.3, 0.3, 1.0), (0.3, 1.0, 1.0), (1.0, 0.3, 1.0), (1.0, 1.0, 0.3), (1.0, 1.0, 1.0)):
            each(b, "joint_p", name=f"weights {bits}", alpha=list(bits[:a]), beta=list(bits[a : a + q]))
    elif workload == "W-17":  # scaling of the views on and off
        for b in (docs(), vectors_bundle(spark, d), orders_bundle(spark, d, 5)):
            for normalize in (True, False):
                each(b, "joint_p", name=f"normalize {normalize}", normalize=normalize)
    elif workload == "W-18":  # coarsening heuristics
        for make in _bundles(spark, d):
            b = make()
            for matching in ("hncut", "heavy", "random"):
                for stop in ("ratio", "absolute"):
                    each(b, "multilevel_cut", name=f"{matching}/{stop}", matching=matching, stop=stop, absolute=100)
    elif workload == "W-19":  # many levels against one
        b = docs()
        each(b, "multilevel_cut", name="multilevel")
        each(b, "multilevel_cut", name="single level", max_levels=0)
    elif workload == "W-20":  # with and without the second relation
        each(docs(), "joint_p", name="one relation")
        each(docs(similarity=True), "joint_p", name="two relations")
    elif workload in ("W-6", "W-21"):  # planted sets
        for name, (k, n, m, features) in PLANTED_SIZES.items():
            b = planted_bundle(spark, k, max(200, int(n * scale)), max(200, int(m * scale)), max(2, int(features * min(1, scale * 10))), seed)
            each(b, "joint_p", name=name)
    else:
        makers = {"W-1": sessions_bundle, "W-1b": baskets_bundle, "W-4b": pages_bundle, "W-2": documents_bundle, "W-3": vectors_bundle, "W-4": orders_bundle, "W-5": lambda s, p: orders_bundle(s, p, 10)}
        if workload not in makers:
            raise ValueError(f"unknown workload {workload!r}")
        b = makers[workload](spark, d)
        for method in ("multilevel_cut", "joint_p"):
            each(b, method)
    return spark.createDataFrame(rows, RUNS_SCHEMA)
