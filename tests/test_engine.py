"""Components, readers, streams, facade, entry and the oracle at the smallest size."""

import duckdb
import pytest
from pyspark.sql import functions as F

from hyperclust import experiments
from hyperclust.operators import supervision as su
from hyperclust.operators.components import connected_components
from hyperclust.plans.cost import cost_probe

SF = "/root/testdata/sf0.001"


def test_components(spark):
    chain = [(i, i + 1) for i in range(1, 40)] + [(100, 101), (101, 102), (7, 7), (None, 3), (200, 201)]
    got = {r["id"]: r["component"] for r in connected_components(spark.createDataFrame(chain, "u long, v long")).collect()}
    assert got == {**dict.fromkeys(range(1, 41), 1), 100: 100, 101: 100, 102: 100, 200: 200, 201: 200}
    assert connected_components(spark.createDataFrame([], "u long, v long")).isEmpty()


def test_readers(spark, tmp_path):
    from hyperclust.sources import readers
    from hyperclust.hypergraph import Hypergraph

    (tmp_path / "edges.txt").write_text("1 2 3\n\n3 4\n")
    rows = readers.read_edge_lines(spark, f"file://{tmp_path}/edges.txt")
    assert sorted(r["v"] for r in rows.collect()) == [1, 2, 3, 3, 4] and rows.select("e").distinct().count() == 2
    (tmp_path / "m.mtx").write_text("%%header\n3 3 2\n1 2 0.5\n2 3 1.5\n")
    assert sorted((r["i"], r["j"], r["w"]) for r in readers.read_coordinate(spark, f"file://{tmp_path}/m.mtx").collect()) == [(1, 2, 0.5), (2, 3, 1.5)]
    hg = Hypergraph.from_incidence(rows, "e", "v")
    readers.save_hypergraph(hg, f"file://{tmp_path}/hg")
    assert readers.load_hypergraph(spark, f"file://{tmp_path}/hg").incidence.count() == 5
    spark.dataSource.register(readers.PlantedDataSource)
    made = spark.read.format("planted_edges").option("m", 50).option("n", 40).load()
    assert made.select("e").distinct().count() == 50


def test_streams_match_batches(spark, tmp_path):
    from hyperclust.streaming import edges

    events = spark.read.parquet(f"{SF}/events.parquet").select("user_id", F.col("ts").cast("timestamp").alias("ts"), F.get_json_object("props", "$.k").cast("long").alias("k"))
    events.repartition(3).write.parquet(f"file://{tmp_path}/events")
    stream = spark.readStream.schema(events.schema).parquet(f"file://{tmp_path}/events")
    batch = edges.window_edges(events, "user_id", "ts", "k", "1 day")
    run = edges.window_edges(stream, "user_id", "ts", "k", "1 day").writeStream.format("memory").queryName("edges").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", f"file://{tmp_path}/c").start()
    run.awaitTermination()
    key = lambda df: sorted((r["start"], r["user_id"], tuple(sorted(r["members"]))) for r in df.collect())
    assert key(spark.table("edges")) == key(batch)


def test_facade_and_functions(spark):
    from hyperclust.functions import udfs
    from hyperclust.session import Dataset, MultilevelCut

    inc = spark.createDataFrame([(e, v + (10 if e % 2 else 0)) for e in range(20) for v in ((e * 3) % 7, (e * 5 + 1) % 7, e % 7)], "e long, v long")
    found = Dataset().hypergraph(inc, "e", "v").cluster(2, "cut")
    assert found.hncut == pytest.approx(0.0, abs=1e-9)
    out = MultilevelCut(2).fit(inc).transform(inc)
    assert out.select("prediction").distinct().count() == 2
    udfs.register(spark)
    assert spark.sql("select count(*) from pairs_of_edge(array(1L, 2L, 3L))").first()[0] == 3
    assert udfs.project_simplex(__import__("numpy").array([0.5, 2.0, -1.0])).sum() == pytest.approx(1.0)


def test_experiment_rows(spark):
    from hyperclust.experiments import planted_bundle, run_method

    b = planted_bundle(spark, 3, 120, 240, 3, 1)
    rows = run_method(b, "partition_level", 0, 0) + run_method(b, "pair_completion", 0, 0)
    assert {r[7] for r in rows} == {"ok"}
    assert next(r[5] for r in rows if r[0] == "partition_level" and r[4] == "f1") > 0.9


ORACLE = [
    "basket_vertex_degree", "session_edges_gap", "hncut_type_partition", "hncut_lang_partition", "cut_relation_rows", "matrix_free_product", "kernel_step_1",
    "mutual_match_round1", "contract_cut_preserved", "label_sample_30", "pairs_sample", "nmi_sqrt", "macro_f1", "asof_last_purchase", "range_join_price",
]


@pytest.mark.parametrize("name", ORACLE)
def test_oracle(spark, name):
    from hyperclust import queries

    db = duckdb.connect()
    for table in ("customer", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "labels"):
        db.execute(f"create view {table} as select * from '{SF}/{table}.parquet'")
    want = db.execute(queries.ORACLE_SQL[name])
    names = [c[0] for c in want.description]
    got = queries.QUERIES[name](spark, SF)
    assert sorted(got.columns) == sorted(names)
    plain = lambda x: float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else x
    assert sorted([tuple(map(plain, r)) for r in got.select(*names).collect()], key=str) == sorted([tuple(map(plain, r)) for r in want.fetchall()], key=str)


def test_coassociation_covers_all_documents(spark):
    from hyperclust import queries

    docs = spark.read.parquet(f"{SF}/documents.parquet").select("lang", "doc_id").collect()
    want = sum(a["lang"] == b["lang"] or a["doc_id"] % 4 == b["doc_id"] % 4 for i, a in enumerate(docs) for b in docs[:i])
    assert want == sum(r["n"] for r in queries.QUERIES["coassociation_cells"](spark, SF).collect())


@pytest.mark.parametrize("name", ["documents_label_propagation", "baskets_joint_nmf", "vectors_joint_s", "orders_link_content"])
def test_methods_take_the_given_tables(spark, monkeypatch, name):
    from hyperclust import experiments, queries

    bundle, method = name.split("_", 1)
    monkeypatch.setattr(experiments, f"{bundle}_bundle", lambda spark, d: (bundle, d))
    monkeypatch.setattr(experiments, "run_method", lambda b, m, mask, run, **options: [(m, "|".join(b), mask, run, str(options), 0.0, 0.0, "ok")])
    row = queries.QUERIES[name](spark, SF).first()
    assert (row["method"], row["dataset"], row["metric"]) == (method, f"{bundle}|{SF}", "{}")


def test_arrays_take_the_same_steps(spark):
    """Refinement and matching on arrays against the distributed ones."""
    from hyperclust.hypergraph import word_hypergraph
    from hyperclust.operators.coarsen import match_rounds, merge_scores
    from hyperclust.operators.kernel import TaskGraph, init_assign, kernel_refine

    hg = word_hypergraph(spark.read.parquet("/root/testdata/sf0.001/documents.parquet")).saved("same")
    graph = TaskGraph.of(hg, 10**7)
    start = init_assign(hg.vertices, 3, "hash", 1)
    assert TaskGraph.of(hg, 10) is None
    for self_link in ("keep", "drop"):
        one, two = kernel_refine(hg, start, max_iter=4, self_link=self_link), kernel_refine(hg, start, max_iter=4, self_link=self_link, graph=graph)
        assert [(s, m) for s, _, m in one.history] == [(s, m) for s, _, m in two.history]
        assert all(abs(a[1] - b[1]) < 1e-9 for a, b in zip(one.history, two.history, strict=True))
        assert sorted(map(tuple, one.assign.collect())) == sorted(map(tuple, two.assign.collect()))
    scores = merge_scores(hg)
    from pyspark.sql import functions as F

    scores = scores.withColumn("score", F.round("score", 9))
    assert sorted(map(tuple, match_rounds(scores).collect())) == sorted(map(tuple, match_rounds(scores, task_pairs=10**7).collect()))


def test_places_in_order(spark):
    df = spark.range(1000).selectExpr("id * 7 % 1009 as v", "id % 3 as t").repartition(5)
    rows = sorted((r["at"], r["v"]) for r in su.numbered(df, "v").collect())
    assert [at for at, _ in rows] == list(range(1000))
    assert [v for _, v in rows] == sorted(v for _, v in rows)


def test_labels_of_unit_length(spark):
    labels = spark.createDataFrame([(1, 0), (1, 1), (1, 1), (2, 0)], "v long, t int")
    assert sorted((r["v"], r["t"], round(r["w"], 6)) for r in su.scale_labels(labels).collect()) == [(1, 0, 0.707107), (1, 1, 0.707107), (2, 0, 1.0)]


def test_cost_probe(spark):
    n, cost = cost_probe(spark, lambda: spark.range(0, 1000, 1, 3).selectExpr("id % 7 as k").groupBy("k").count().count())
    assert n == 7 and cost["jobs"] >= 1 and cost["stages"] >= 2 and cost["tasks"] >= 4 and cost["shuffle_bytes"] > 0
    assert cost_probe(spark, lambda: None)[1]["jobs"] == 0


def test_bundles_of_sessions_and_pages(spark):
    small = SF
    for make, classes in ((experiments.sessions_bundle, 6), (experiments.pages_bundle, 4)):
        b = make(spark, small)
        assert {r["n"] for r in b.hg.validate().collect() if r["rule"] != "edge_below_two"} == {0}
        vertices = b.hg.vertices.count()
        assert vertices > 20 and b.truth.count() == vertices and b.truth.agg({"t": "max"}).first()[0] == classes - 1
        assert all(not view.isEmpty() for view in b.features)


def test_pairs_are_counted_from_class_sizes(spark):
    rows = [(1, "a"), (2, "a"), (2, "b"), (2, "b"), (3, None), (4, "b"), (5, "a"), (None, "a"), (6, None)]
    labels = spark.createDataFrame(rows, "v long, t string")
    want = su.pairs_from_labels(labels).groupBy("must").count().collect()
    assert {r["must"]: r["n"] for r in su.count_pairs_from_labels(labels).collect()} == {r["must"]: r["count"] for r in want}
    assert su.count_pairs_from_labels(labels.where("v = 1")).isEmpty()
    # more labels than a run over pairs could end with
    many = su.count_pairs_from_labels(spark.range(1_000_000).selectExpr("id as v", "id % 4 as t"))
    assert {r["must"]: r["n"] for r in many.collect()} == {True: 4 * 250_000 * 249_999 // 2, False: 6 * 250_000**2}


def test_prices_in_reach_are_counted(spark, tmp_path):
    """Many parts of few prices: the squares of their numbers would not end."""
    from hyperclust import queries

    rows = spark.range(300_000).selectExpr("id as p_partkey", "case when id = 7 then null else 900 + id % 5 * 0.7D end as p_retailprice")
    rows.unionByName(rows.where("p_partkey = 3")).write.parquet(str(tmp_path / "part.parquet"))
    got = queries.QUERIES["range_join_price"](spark, str(tmp_path))
    by = {r["n"]: r["count"] for r in got.groupBy("n").count().collect()}
    # prices 900, 900.7, 901.4, 902.1, 902.8 of 60000 parts each, one of 901.4 lost and one of 902.1 twice
    assert by == {120_000: 60_000, 179_999: 60_000, 180_000: 119_998, 120_001: 60_000, 360_000: 1}
    assert got.where("p_partkey = 7" if "p_partkey" in got.columns else "v = 7").isEmpty()


def test_balanced_parts_on_arrays_are_those_of_the_engine(spark, monkeypatch):
    from hyperclust.baselines import structure
    from hyperclust.sources.planted import planted

    hg = planted(spark, 3, 600, 1500, 4, 2)[0].saved("balanced-test")
    far = {r["v"]: r["c"] for r in structure._bisected_parts(hg, 3, 0).collect()}
    monkeypatch.setattr(structure, "coarsen", None)
    near = {r["v"]: r["c"] for r in structure._bisected_parts(hg, 3, 1_000_000).collect()}
    assert near == far and len(far) == hg.vertices.count()
    sizes = [r["count"] for r in structure.balanced_multilevel(hg, 3, ready=True).groupBy("c").count().collect()]
    assert sum(sizes) == len(far) and max(sizes) <= 202


def test_balanced_parts_of_a_large_coarsest_level(spark, monkeypatch):
    """A matching that stalls above the bound of a dense relation is no failure."""
    from hyperclust.baselines import structure
    from hyperclust.operators import arrays, base
    from hyperclust.sources.planted import planted

    hg = planted(spark, 3, 600, 1500, 4, 2)[0].saved("stalled-test")
    for module in (structure, arrays, base):
        monkeypatch.setattr(module, "DRIVER_VERTICES", 10, raising=False)
    sizes = [r["count"] for r in structure.balanced_multilevel(hg, 3).groupBy("c").count().collect()]
    assert sum(sizes) == hg.vertices.count() and max(sizes) <= 202


def test_balanced_parts_of_many_incidences_run_on_arrays(spark):
    """More incidences than eight million, as a gigabyte of documents has, need no distributed coarsening; free places come from arrays."""
    from hyperclust.baselines import structure
    from hyperclust.hypergraph import Hypergraph
    from hyperclust.operators.coarsen import PAIR_CAP

    rows = spark.range(8_100_000).selectExpr("id div 2 as e", "pmod(id * 7919, 100003) as v")
    hg = Hypergraph(rows.selectExpr("e", "v", "1D as a"), spark.range(4_050_000).selectExpr("id as e", "1D as f", "2D as size"), rows.groupBy("v").agg({"e": "count"}).toDF("v", "n").selectExpr("v", "cast(n as double) as deg"))
    graph = structure.array_graph(hg, structure.TASK_INCIDENCES, PAIR_CAP)
    assert graph is not None and len(graph.v) == 8_100_000 and graph.deg.sum() == 8_100_000
    few = Hypergraph.from_incidence(spark.createDataFrame([(e, v) for e in range(30) for v in (e, e + 1, 30)], "e long, v long"), "e", "v")
    even = structure.even_sizes(few, few.vertices.selectExpr("v", "0 as c"), 3, 1.0)
    assert sorted(r["count"] for r in even.groupBy("c").count().collect()) == [9, 11, 11]
