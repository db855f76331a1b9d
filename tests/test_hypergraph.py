"""Worked examples and invariants of the hypergraph algebra."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from hyperclust.hypergraph import Hypergraph
from hyperclust.operators import coarsen as co
from hyperclust.operators import cut as cuts
from hyperclust.operators import kernel as ke
from hyperclust.operators.base import dense_hncut, dense_relation, region_labels, subspace
from hyperclust.operators.multilevel import multilevel_cut

BLOCKS = [(0, 0), (0, 1), (0, 2), (1, 3), (1, 4), (1, 5), (2, 2), (2, 3)]


def frame(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


@pytest.fixture(scope="module")
def two_blocks(spark):
    return Hypergraph.from_incidence(frame(spark, BLOCKS, "e long, v long"), "e", "v")


@pytest.fixture(scope="module")
def halves(spark):
    return frame(spark, [(v, 0 if v < 3 else 1) for v in range(6)], "v long, c int")


def rows(df, *columns):
    return sorted(tuple(r[c] for c in columns) for r in df.collect())


def random_hypergraph(spark, n=20, m=25, seed=1):
    rng = np.random.default_rng(seed)
    inc = [(e, int(v)) for e in range(m) for v in rng.choice(n, rng.integers(2, 6), replace=False)]
    weight = frame(spark, [(e, float(rng.uniform(0.5, 3))) for e in range(m)], "e long, f double")
    return Hypergraph.from_incidence(frame(spark, inc, "e long, v long"), "e", "v", weight=weight)


def test_two_blocks(two_blocks, halves):
    assert rows(two_blocks.vertices, "v", "deg") == [(0, 1.0), (1, 1.0), (2, 2.0), (3, 2.0), (4, 1.0), (5, 1.0)]
    assert rows(cuts.boundary(two_blocks, halves), "e", "c") == [(2, 0), (2, 1)]
    assert rows(cuts.hcut(two_blocks, halves), "c", "hcut") == [(0, 0.5), (1, 0.5)]
    assert rows(cuts.volume(two_blocks, halves), "c", "vol") == [(0, 4.0), (1, 4.0)]
    assert cuts.cut_value(two_blocks, halves) == pytest.approx(0.25)


def test_weights(spark, halves):
    weight = frame(spark, [(0, 1.0), (1, 2.0), (2, 4.0)], "e long, f double")
    hg = Hypergraph.from_incidence(frame(spark, BLOCKS, "e long, v long"), "e", "v", weight=weight)
    assert rows(hg.vertices, "v", "deg") == [(0, 1.0), (1, 1.0), (2, 5.0), (3, 6.0), (4, 2.0), (5, 2.0)]
    assert cuts.cut_value(hg, halves) == pytest.approx(2 / 7 + 2 / 10)


def test_dual(two_blocks):
    got = {(r["i"], r["j"]): r["w"] for r in two_blocks.edge_relation().collect()}
    assert got[(0, 2)] == got[(1, 2)] == pytest.approx(0.5)
    assert (0, 1) not in got
    assert [got[(i, i)] for i in range(3)] == pytest.approx([2.5, 2.5, 1.0])


def test_bad_rows_are_left_out(spark):
    hg = Hypergraph.from_incidence(frame(spark, [(0, 1), (0, 1), (0, 2), (1, 9), (None, 3), (2, None)], "e long, v long"), "e", "v")
    assert rows(hg.incidence, "e", "v") == [(0, 1), (0, 2)]
    assert all(r["n"] == 0 for r in hg.validate().collect())


def test_empty_hypergraph(spark):
    hg = Hypergraph.from_incidence(frame(spark, [], "e long, v long"), "e", "v")
    assert hg.profile().first()["edges"] == 0
    assert cuts.cut_value(hg, frame(spark, [], "v long, c int")) == 0.0


def test_algebra_against_dense(spark):
    hg = random_hypergraph(spark).saved()
    ids, deg, relation = dense_relation(hg)
    assert relation.sum(1) == pytest.approx(deg)
    assign = hg.vertices.select("v", F.pmod("v", F.lit(3)).cast("int").alias("c"))
    labels = ids % 3
    value = dense_hncut(relation, deg, labels, 3)
    assert cuts.cut_value(hg, assign) == pytest.approx(value)
    assert 3 - cuts.hncut_trace(hg, assign).first()["trace"] == pytest.approx(value)
    kernel = relation / np.outer(deg, deg)
    trace = sum(relation[np.ix_(labels == c, labels == c)].sum() / deg[labels == c].sum() for c in range(3))
    assert cuts.kernel_objective(hg, assign).first()["objective"] == pytest.approx((deg * np.diag(kernel)).sum() - trace)
    assert np.linalg.eigvalsh(kernel).min() > -1e-9
    scaled = relation / np.sqrt(np.outer(deg, deg))
    assert hg.relation_fro() == pytest.approx(np.linalg.norm(scaled))
    assert hg.relation_fro("sketch", probes=64) == pytest.approx(np.linalg.norm(scaled), rel=0.4)
    assert hg.max_relation().first()["largest"] == pytest.approx(scaled.max())
    factor = hg.vertices.select("v", F.array(F.col("v").cast("double"), F.lit(1.0)).alias("h"))
    got = {r["v"]: r["h"] for r in hg.apply(factor, 2).collect()}
    want = scaled @ np.column_stack([ids, np.ones(len(ids))])
    assert np.array([got[v] for v in ids]) == pytest.approx(want)
    values = subspace(hg, 3, iters=60)[1]
    assert values == pytest.approx(np.sort(np.linalg.eigvalsh(scaled))[::-1][:3], abs=1e-4)


def test_distance_and_step_against_dense(spark):
    hg = random_hypergraph(spark, seed=2).saved()
    ids, deg, relation = dense_relation(hg)
    assign = hg.vertices.select("v", F.pmod("v", F.lit(4)).cast("int").alias("c"))
    labels = ids % 4
    vol = np.array([deg[labels == c].sum() for c in range(4)])
    within = np.array([relation[np.ix_(labels == c, labels == c)].sum() for c in range(4)])
    link = np.stack([relation[:, labels == c].sum(1) for c in range(4)], 1)
    dist = within / vol**2 - 2 * link / (deg[:, None] * vol)
    got = {r["v"]: r["c"] for r in ke.kernel_step(hg, assign).collect()}
    assert [got[v] for v in ids] == dist.argmin(1).tolist()
    for r in ke.cut_distance(hg, assign).collect():
        assert r["dist"] == pytest.approx(dist[np.searchsorted(ids, r["v"]), r["c"]])


def test_refinement_never_rises(spark):
    for seed in range(2):
        hg = random_hypergraph(spark, seed=seed).saved()
        found = ke.kernel_refine(hg, ke.init_assign(hg.vertices, 3, "hash", seed), max_iter=6)
        values = [h[1] for h in found.history]
        assert all(b <= a + 1e-9 for a, b in zip(values, values[1:], strict=False))
        assert found.hncut == pytest.approx(min(values))


def test_lost_clusters_don_t_pay(spark):
    hg = random_hypergraph(spark, seed=6).saved()
    start = ke.init_assign(hg.vertices, 4, "hash", 1)
    found = ke.kernel_refine(hg, start, max_iter=4, self_link="drop", k=4)
    lost = 4 - found.assign.select("c").distinct().count()
    gone = 4 - start.select("c").distinct().count()
    assert found.hncut == pytest.approx(cuts.cut_value(hg, found.assign) + lost) and found.hncut <= cuts.cut_value(hg, start) + gone + 1e-9


def test_general_kernel_is_the_same_method(spark):
    hg = random_hypergraph(spark, n=12, m=14, seed=4).saved()
    start = ke.init_assign(hg.vertices, 2, "hash", 1)
    weights = hg.vertices.select("v", F.col("deg").alias("w"))
    own = ke.weighted_kernel_kmeans(hg.kernel_relation(), weights, start, max_iter=1)
    assert own.history[0][1] == pytest.approx(cuts.kernel_objective(hg, start).first()["objective"])
    step = ke.kernel_step(hg, start)
    assert own.history[1][1] == pytest.approx(cuts.kernel_objective(hg, step).first()["objective"])


def test_contraction_keeps_the_cut(spark):
    hg = random_hypergraph(spark, seed=3).saved()
    scores = co.merge_scores(hg)
    pairs = co.match_rounds(scores)
    taken = [x for r in pairs.collect() for x in (r["v"], r["mate"])]
    assert len(taken) == len(set(taken)) > 0
    small, to = co.contract(hg, pairs)
    coarse = ke.init_assign(small.vertices, 3, "modulo")
    assert cuts.cut_value(small, coarse) == pytest.approx(cuts.cut_value(hg, co.project(coarse, to)))
    greedy = co.match_greedy(scores)
    taken = [x for r in greedy.collect() for x in (r["v"], r["mate"])]
    assert len(taken) == len(set(taken)) > 0


def test_pair_cap_keeps_weight_of_large_edges(spark):
    hg = Hypergraph.from_incidence(frame(spark, [(0, v) for v in range(60)], "e long, v long"), "e", "v")
    whole = hg.vertex_relation(diag=False).agg(F.sum("w")).first()[0]
    capped = hg.vertex_relation(diag=False, cap=10)
    assert capped.count() < 1200
    assert capped.agg(F.sum("w")).first()[0] == pytest.approx(whole, rel=0.4)


def test_multilevel_finds_two_blocks_and_beats_one_level(spark):
    rng = np.random.default_rng(0)
    inc = [(e, int(v)) for e in range(120) for v in (rng.choice(30, 4, replace=False) + (30 if e % 2 else 0))]
    hg = Hypergraph.from_incidence(frame(spark, inc, "e long, v long"), "e", "v")
    found = multilevel_cut(hg, 2)
    assert found.hncut == pytest.approx(0.0, abs=1e-9)
    assert len({(r["v"] >= 30, r["c"]) for r in found.assign.collect()}) == 2
    assert multilevel_cut(hg, 2, max_levels=0).hncut >= found.hncut - 1e-9


def test_region_growing_labels_all():
    relation = np.kron(np.eye(2), np.ones((3, 3)))
    labels = region_labels(relation, 2, 0)
    assert set(labels) == {0, 1} and len(set(labels[:3])) == 1


def test_equal_to_so_many_decimals(spark, two_blocks, halves):
    """Of distances that agree to twelve decimals the least number wins, among linked clusters and the others."""
    heavy = frame(spark, [(e, 1e14) for e in range(3)], "e long, f double")
    hg = Hypergraph.from_incidence(frame(spark, BLOCKS, "e long, v long"), "e", "v", weight=heavy)
    assert rows(ke.kernel_step(hg, halves), "v", "c") == [(v, int(v > 2)) for v in range(6)]
    assert rows(ke.kernel_step(hg, halves, digits=12), "v", "c") == [(v, 0) for v in range(6)]
    assert rows(ke.kernel_step(two_blocks, halves, digits=12), "v", "c") == [(v, int(v > 2)) for v in range(6)]


def test_pauses_count_in_nearest_seconds(spark):
    """From 0.6 s to 10.4 s is nine seconds; from 0.4 s to 10.4 s ten; from 0.5 s to 10.5 s, whose nearest are even, ten."""
    times = {1: (0.6, 10.4), 2: (0.4, 10.4), 3: (0.5, 10.5), 4: (0.4, 9.6), 5: (1.5, 10.4)}
    events = frame(spark, [(u, t, n) for u, ts in times.items() for n, t in enumerate(ts)], "u long, s double, n long").select("u", F.col("s").cast("timestamp").alias("ts"), "n")
    for gap, want in ((9, {1, 5}), (10, {1, 2, 3, 4, 5}), (8, {5})):
        assert {r["e"] // 1_000_000 for r in Hypergraph.from_sessions(events, "u", "ts", "n", gap).edges.collect()} == want


def test_levels_on_arrays_are_those_of_the_engine(spark):
    """The array steps give the engine's pairs, matchings and merged hypergraphs; edges above the cap or many pairs go to the engine."""
    from hyperclust.operators import arrays, multilevel
    from hyperclust.operators.kernel import TaskGraph

    rng = np.random.default_rng(5)
    rows = [(e, int(v)) for e in range(220) for v in rng.choice(120, rng.integers(2, 9), replace=False)]
    weight = spark.createDataFrame([(e, float(rng.uniform(0.5, 2))) for e in range(220)], "e long, f double")
    hg = Hypergraph.from_incidence(spark.createDataFrame(rows, "e long, v long"), "e", "v", weight).saved("arrays")
    graph = TaskGraph.of(hg, 10_000)
    i, j, w = arrays.relation_pairs(graph)
    want = {(r["i"], r["j"]): r["w"] for r in hg.vertex_relation(diag=False).where("i < j").collect()}
    assert {(graph.ids[a], graph.ids[b]): pytest.approx(x) for a, b, x in zip(i, j, w, strict=True)} == want
    engine, steps = co.coarsen(hg, 3), arrays.coarsen_arrays(graph, 3)
    assert [level.n for level in engine] == [level.n for level in steps] and len(steps) > 2
    for level, step, below in zip(engine[1:], steps[1:], steps, strict=False):
        assert {r["v"]: r["sv"] for r in level.to.collect()} == dict(zip(below.graph.ids.tolist(), step.graph.ids[step.onto].tolist(), strict=True))
        assert sorted((r["e"], r["v"], r["a"]) for r in level.hg.incidence.collect()) == sorted(zip(step.graph.e.tolist(), step.graph.ids[step.graph.v].tolist(), step.graph.a.tolist(), strict=True))
        assert {r["v"]: pytest.approx(r["deg"]) for r in level.hg.vertices.collect()} == dict(zip(step.graph.ids.tolist(), step.graph.deg.tolist(), strict=True))
    found = multilevel.multilevel_cut(hg, 3)
    assert found.hncut == pytest.approx(cuts.cut_value(hg, found.assign)) and found.assign.count() == len(graph.ids)
    assert multilevel.array_graph(hg, 10_000, None) is not None
    assert multilevel.array_graph(hg, 10_000, 4) is None and multilevel.array_graph(hg, 100, None) is None


def test_pairs_summed_in_parts(monkeypatch):
    from hyperclust.operators import arrays
    from hyperclust.operators.kernel import TaskGraph

    rng = np.random.default_rng(6)
    v, e = (x.ravel() for x in np.meshgrid(np.arange(40), np.arange(30)))
    held = rng.random(len(v)) < 0.2
    v, e = v[held], e[held]
    graph = TaskGraph(np.arange(40), np.ones(40), v, e, np.ones(len(v)), np.ones(30), np.maximum(np.bincount(e, minlength=30), 1).astype(float))
    whole = arrays.relation_pairs(graph)
    monkeypatch.setattr(arrays, "_AT_ONCE", 17)
    assert all(np.allclose(a, b) for a, b in zip(whole, arrays.relation_pairs(graph), strict=True))


def test_pairs_of_large_edges_take_no_step_each():
    """One edge of each size up to 256: the sums are those of a dense product, in far less time than a step for each pair of places takes."""
    import time

    from hyperclust.operators import arrays
    from hyperclust.operators.kernel import TaskGraph

    rng, n, sizes = np.random.default_rng(2), 300, np.arange(2, 257)
    v, e = np.concatenate([np.sort(rng.permutation(n)[:m]) for m in sizes]), np.repeat(np.arange(len(sizes)), sizes)
    graph = TaskGraph(np.arange(n), np.bincount(v, minlength=n).astype(float), v, e, np.ones(len(v)), np.ones(len(sizes)), sizes.astype(float))
    began = time.perf_counter()
    i, j, w = arrays.relation_pairs(graph)
    assert time.perf_counter() - began < 5
    dense = np.zeros((len(sizes), n))
    dense[e, v] = 1
    whole = dense.T @ (dense / sizes[:, None])
    assert (i < j).all() and np.allclose(w, whole[i, j]) and len(w) == np.count_nonzero(np.triu(whole, 1))


def test_arrays_come_in_ranges_of_edges(spark, monkeypatch):
    """The driver takes a range of edges at a time, keeps places of four bytes and no weights of 1; ids far apart are found, too."""
    from hyperclust.operators import kernel

    rng = np.random.default_rng(8)
    for far in (1, 10**12):
        rows = [(e * far, int(v) * far) for e in range(90) for v in rng.choice(50, rng.integers(2, 9), replace=False)]
        hg = Hypergraph.from_incidence(spark.createDataFrame(rows, "e long, v long"), "e", "v").saved("ranges")
        whole = kernel.TaskGraph.of(hg, 10_000)
        monkeypatch.setattr(kernel, "_SLICE", 40)
        parts = kernel.TaskGraph.of(hg, 10_000)
        monkeypatch.undo()
        edges = np.unique([e for e, _ in rows])
        for graph in (whole, parts):
            assert (graph.v.dtype, graph.e.dtype, graph.a.strides) == (np.int32, np.int32, (0,))
            assert list(zip(edges[graph.e].tolist(), graph.ids[graph.v].tolist(), strict=True)) == sorted(rows)
        assert all(np.array_equal(getattr(whole, x), getattr(parts, x)) for x in ("ids", "deg", "f", "size"))


def test_sums_by_threads(monkeypatch):
    from hyperclust.functions import sums

    rng = np.random.default_rng(9)
    row, column, dense = rng.integers(0, 40, 300), rng.integers(0, 25, 300), rng.normal(size=(25, 3))
    row[row == 7] = 8
    monkeypatch.setattr(sums, "_AT_ONCE", 20)
    for weight in (rng.normal(size=300), sums.ones(300)):
        want = np.zeros((45, 3))
        np.add.at(want, row, weight[:, None] * dense[column])
        assert np.allclose(sums.RowSums(row, column, weight, 45).times(dense), want)
    empty = sums.RowSums(row[:0], column[:0], np.zeros(0), 4).times(dense)
    assert empty.shape == (4, 3) and not empty.any()


def test_no_arrays_without_room(spark, monkeypatch):
    from hyperclust.operators import multilevel

    hg = Hypergraph.from_incidence(spark.createDataFrame([(1, 1), (1, 2), (2, 2), (2, 3)], "e long, v long"), "e", "v")
    assert multilevel.array_graph(hg, 100, None) is not None
    monkeypatch.setattr(multilevel, "room", lambda: 100)
    assert multilevel.array_graph(hg, 100, None) is None
