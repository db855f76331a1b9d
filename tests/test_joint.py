"""Least squares, the joint model and the measures."""

from itertools import permutations, product

import numpy as np
import pytest
from pyspark.sql import functions as F

from hyperclust.functions.linalg import hungarian
from hyperclust.functions.nnls import nnls, nnls_bpp
from hyperclust.operators import measures as me
from hyperclust.operators import supervision as su
from hyperclust.operators.joint import JointModel, fold_in, load_model, save_model, svd_floor
from hyperclust.operators.views import Relation, nonnegative, unit_columns
from hyperclust.sources.planted import planted


def test_pivoting_against_all_passive_sets():
    rng = np.random.default_rng(0)
    for k in (1, 3, 5):
        a = rng.standard_normal((8, k))
        gram, rhs = a.T @ a, rng.standard_normal((30, k))
        x = nnls_bpp(gram, rhs)
        y = x @ gram - rhs
        assert (x >= 0).all() and (y > -1e-8).all() and np.abs(x * y).max() < 1e-8
        for i in range(5):
            best = min(
                (0.5 * z @ gram @ z - rhs[i] @ z for z in _candidates(gram, rhs[i], k)),
            )
            assert 0.5 * x[i] @ gram @ x[i] - rhs[i] @ x[i] == pytest.approx(best)


def _candidates(gram, r, k):
    for chosen in product((False, True), repeat=k):
        s, z = np.array(chosen), np.zeros(k)
        if s.any():
            z[s] = np.linalg.solve(gram[np.ix_(s, s)], r[s])
        if (z >= 0).all():
            yield z


def test_pivoting_with_deficient_rank_and_others_agree():
    gram = np.ones((3, 3))
    x = nnls_bpp(gram, np.array([[1.0, 1.0, 1.0], [-1.0, -1.0, -1.0]]))
    assert x[0].sum() == pytest.approx(1.0, rel=1e-6) and (x[1] == 0).all()
    rng = np.random.default_rng(1)
    a = np.abs(rng.standard_normal((9, 4)))
    gram, rhs = a.T @ a, np.abs(rng.standard_normal((6, 4))) * 3
    want = nnls_bpp(gram, rhs)
    assert nnls(gram, rhs, "coordinate") == pytest.approx(want, abs=1e-4)
    assert nnls(gram, rhs, "gradient", 20000) == pytest.approx(want, abs=1e-3)


def test_matching_against_permutations():
    rng = np.random.default_rng(2)
    for shape in ((3, 3), (4, 4), (3, 5), (5, 3)):
        cost = rng.integers(0, 20, shape).astype(float)
        got = sum(cost[i, j] for i, j in hungarian(cost))
        low, high = sorted(shape)
        c = cost if shape[0] <= shape[1] else cost.T
        assert got == min(sum(c[i, p[i]] for i in range(low)) for p in permutations(range(high), low))


def test_scores_of_truth_and_relabelling():
    counts = np.array([[0.0, 5, 0], [4, 0, 0], [0, 0, 3]])
    s = me.scores(counts)
    assert s["f1"] == s["accuracy"] == pytest.approx(1.0) and s["nmi"] == pytest.approx(1.0)
    mixed = np.array([[3.0, 2], [1, 4]])
    assert me.nmi(mixed) == pytest.approx(me.nmi(mixed.T))
    assert me.scores(mixed) == pytest.approx(me.scores(mixed[:, ::-1]))
    assert me.scores(np.array([[8.0, 5, 0], [7, 0, 0], [0, 4, 3]]))["accuracy"] == pytest.approx(15 / 27)


@pytest.fixture(scope="module")
def small(spark):
    hg, truth, view = planted(spark, 3, 150, 300, 4, 5)
    return hg.saved("small"), truth.cache(), view.cache()


def falls(history):
    totals = [h["total"] for h in history]
    assert all(b <= a + 1e-6 * abs(a) for a, b in zip(totals, totals[1:], strict=False))


def test_joint_model_with_labels(spark, small):
    hg, truth, view = small
    labels = su.sample_labels(truth, 0.3, 1).select("v", F.col("t").alias("c"))
    found = JointModel(3, max_iter=4).fit([view], [Relation(hg=hg)], labels=labels, init=labels, objects=truth.select("v"))
    falls(found.history)
    assert me.evaluate(truth, found.assign)["f1"] > 0.95
    assert found.factor.where(F.exists("h", lambda x: x < 0)).isEmpty()
    soft = found.soft().select(F.aggregate("h", F.lit(0.0), lambda a, x: a + x).alias("s")).agg(F.min("s"), F.max("s")).first()
    assert soft[0] == pytest.approx(1.0) and soft[1] == pytest.approx(1.0)


def test_joint_model_with_pairs_and_alone(spark, small):
    hg, truth, view = small
    pairs = su.sample_pairs(truth, 200, 1)
    start = truth.select("v", F.col("t").alias("c"))
    tied = JointModel(3, max_iter=3).fit([view], [Relation(hg=hg)], pairs=pairs, init=start, objects=truth.select("v"))
    falls(tied.history)
    alone = JointModel(3, max_iter=3).fit([view], objects=truth.select("v"))
    falls(alone.history)
    assert alone.history[-1]["features"] >= svd_floor(unit_columns(view), 3) - 1e-6
    with pytest.raises(ValueError):
        JointModel(3).fit()


def test_model_is_saved_and_folds_new_objects_in(spark, small, tmp_path):
    _, truth, view = small
    found = JointModel(3, max_iter=2).fit([view], init=truth.select("v", F.col("t").alias("c")), objects=truth.select("v"))
    save_model(found, f"file://{tmp_path}/model")
    again = load_model(spark, f"file://{tmp_path}/model")
    assert again.factor.count() == 150 and again.history == found.history
    new = unit_columns(view).select("v", F.lit(0).alias("view"), "feature", "x")
    held = fold_in(again.reps, new, 3)
    assert held.count() == 150


def test_views_are_made_nonnegative(spark):
    view = spark.createDataFrame([(1, 0, -2.0), (2, 0, 3.0)], "v long, feature long, x double")
    assert sorted(r["x"] for r in nonnegative(view, "shift").collect()) == [0.0, 5.0]
    assert sorted((r["feature"], r["x"]) for r in nonnegative(view, "split").collect()) == [(0, 3.0), (1, 2.0)]
    assert [r["x"] for r in nonnegative(view, "clip").collect()] == [3.0]
    assert sorted(r["x"] for r in nonnegative(view, "abs").collect()) == [2.0, 3.0]


def test_supervision(spark):
    truth = spark.createDataFrame([(i, i % 2) for i in range(20)], "v long, t int")
    assert su.sample_labels(truth, 0.3, 1).count() == 6
    assert su.sample_labels(truth, 0.3, 1).subtract(truth).isEmpty()
    pairs = su.sample_pairs(truth, 50, 2)
    assert pairs.where("i >= j").isEmpty() and all(r["must"] == ((r["i"] - r["j"]) % 2 == 0) for r in pairs.collect())
    must = spark.createDataFrame([(1, 2, True), (2, 3, True), (1, 3, False), (4, 5, False)], "i long, j long, must boolean")
    groups, wrong = su.close_pairs(must)
    assert {r["id"]: r["component"] for r in groups.collect()} == {1: 1, 2: 1, 3: 1}
    assert [(r["i"], r["j"]) for r in wrong.collect()] == [(1, 3)]
    assert len(su.run_plan({"a": True, "b": False})) == 20


def test_nearest_by_product_compares_all_pairs(spark):
    from hyperclust.operators.views import nearest_by_product

    rng = np.random.default_rng(8)
    rows = [(v, f, float(x)) for v in range(60) for f, x in enumerate(rng.integers(-3, 4, 5 if v % 7 else 3))]
    long = spark.createDataFrame(rows, "v long, feature int, x double")
    dense = np.zeros((60, 5))
    for v, f, x in rows:
        dense[v, f] = x
    products = dense @ dense.T
    want = {i: sorted((j for j in range(60) if j != i), key=lambda j, i=i: (-products[i, j], j))[:4] for i in range(60)}
    found = {}
    for r in nearest_by_product(long, 4, block=16).orderBy("i", "r").collect():
        found.setdefault(r["i"], []).append(r["j"])
    assert found == want


def test_least_squares_of_rows_with_their_own_gram():
    from hyperclust.functions.nnls import nnls_each

    rng = np.random.default_rng(3)
    for k in (1, 2, 5):
        a = rng.standard_normal((40, 7, k))
        grams, rhs = a.transpose(0, 2, 1) @ a, rng.standard_normal((40, k))
        want = np.stack([nnls_bpp(g, r[None])[0] for g, r in zip(grams, rhs, strict=True)])
        assert np.allclose(nnls_each(grams, rhs), want, atol=1e-9)


@pytest.mark.parametrize("kind", ["none", "labels", "pairs"])
def test_blocks_on_arrays_are_those_of_the_engine(spark, small, kind, monkeypatch):
    """The same factor, representatives and objective; with objects outside some views, and without a job for each block."""
    from hyperclust.operators import joint
    from hyperclust.operators.views import degree_scale

    hg, truth, view = small
    entries = degree_scale(hg.vertex_relation(diag=False).where("pmod(i, 10) <> 3 and pmod(j, 10) <> 3"))
    objects = truth.select("v").union(spark.createDataFrame([(10_001,), (10_002,)], "v long"))
    given = {"labels": {"labels": su.sample_labels(truth, 0.3, 1).select("v", F.col("t").alias("c"))}, "pairs": {"pairs": su.sample_pairs(truth, 80, 1)}}.get(kind, {})
    views = ([view.where("pmod(v, 7) <> 2")], [Relation(hg=hg), Relation(entries=entries)])
    start = truth.select("v", F.pmod("v", F.lit(3)).alias("c"))
    far = JointModel(3, max_iter=3, tol=0.0, task_entries=0).fit(*views, init=start, objects=objects, **given)
    for block in ("_reps", "_helper", "_memberships"):
        monkeypatch.delattr(joint.JointModel, block)
    near = JointModel(3, max_iter=3, tol=0.0).fit(*views, init=start, objects=objects, **given)
    assert len(near.history) == len(far.history)
    for a, b in zip(near.history, far.history, strict=True):
        assert a == pytest.approx(b, rel=1e-7, abs=1e-7)
    rows = [{r["v"]: r["h"] for r in found.factor.collect()} for found in (near, far)]
    assert rows[0].keys() == rows[1].keys() and all(rows[0][v] == pytest.approx(rows[1][v], abs=1e-7) for v in rows[0])
    reps = [{(r["view"], r["feature"]): r["w"] for r in found.reps.collect()} for found in (near, far)]
    assert reps[0].keys() == reps[1].keys() and all(reps[0][x] == pytest.approx(reps[1][x], abs=1e-7) for x in reps[0])


def test_joint_nmf_needs_no_job_for_each_block(spark, small, monkeypatch):
    from hyperclust.baselines.multiview import joint_nmf
    from hyperclust.operators import joint

    hg, truth, view = small
    for block in ("_reps", "_helper", "_memberships", "_right_sides"):
        monkeypatch.delattr(joint.JointModel, block)
    found = joint_nmf(Relation(hg=hg), view, 3, truth.select("v", F.col("t").alias("c")), truth.select("v"), max_iter=4)
    falls(found.history)
    assert found.assign.count() == truth.count()
    rng = np.random.default_rng(5)  # sets of passive entries that have no room in 64 bits
    a, rhs = rng.uniform(size=(90, 70)), rng.normal(size=(9, 70))
    gram = a.T @ a + np.eye(70)
    x = nnls_bpp(gram, rhs)
    assert (x >= 0).all() and ((x @ gram - rhs) > -1e-8).all() and np.abs(x * (x @ gram - rhs)).max() < 1e-8


def test_features_come_some_files_at_a_time(spark, small, monkeypatch):
    """The view's products are those of its rows, whatever the driver takes at a time and however many rows a thread solves; rows without an end count for nothing."""
    from hyperclust.operators import joint_arrays
    from hyperclust.operators.views import stack_views
    from hyperclust.plans.materialize import cut

    view = small[2].unionByName(spark.createDataFrame([(None, 3, 1.0), (5, None, 2.0), (10**6, 4, 1.0)], "v long, feature long, x double"))
    stacked = cut(stack_views([view.repartition(5), view.select("v", (F.col("feature") * 2).alias("feature"), "x")], [1.0, 4.0]), "stacked")
    ids = np.sort(small[1].toArrow().column("v").to_numpy())
    rows = [r for r in stacked.collect() if r["v"] is not None and r["v"] < 10**6 and r["feature"] is not None]
    for at_once in (7, 10**6):
        monkeypatch.setattr(joint_arrays, "_SLICE", at_once)
        got = joint_arrays.View.of(stacked, ids, stacked.count())
        names = list(zip(*(got.names.column(c).to_pylist() for c in ("view", "feature")), strict=True))
        assert len(got.v) == len(rows) and names == sorted(set(names))
        want = np.zeros((len(ids), len(names)))
        for r in rows:
            want[np.searchsorted(ids, r["v"]), names.index((r["view"], r["feature"]))] += r["x"]
        h = np.random.default_rng(3).uniform(size=(len(ids), 3))
        assert np.allclose(got.to_features(h), want.T @ h) and np.allclose(got.to_objects(want.T @ h), want @ (want.T @ h))
    monkeypatch.setattr(joint_arrays, "_ROWS", 4)
    gram = h.T @ h
    assert np.allclose(joint_arrays.solved(gram, h - 0.5), nnls_bpp(gram, h - 0.5))


def test_terms_of_rows_and_of_repeated_ids(spark):
    """Words are counted in their row; several rows of one id, null ids among them, are one object."""
    from collections import Counter

    from hyperclust.hypergraph import word_hypergraph
    from hyperclust.operators.views import tfidf_view

    texts = [(1, "a b a c a"), (2, "B a"), (3, None), (4, ""), (5, "12 c c")]
    for rows in (texts, [*texts, (2, "b d"), (None, "d a"), (None, "d")]):
        docs = spark.createDataFrame(rows, "id long, text string")
        tf = Counter((v, w) for v, text in rows for w in "".join(x if x.isalpha() else " " for x in (text or "").lower()).split())
        df = Counter(w for _, w in tf)
        names = {r["h"]: r["w"] for r in spark.createDataFrame([(w,) for w in df], "w string").select("w", F.xxhash64("w").alias("h")).collect()}
        want = {(v, w): n * np.log(len(rows) / df[w]) for (v, w), n in tf.items() if df[w] < len(rows)}
        assert {(r["v"], names[r["feature"]]): pytest.approx(r["x"]) for r in tfidf_view(docs, "id", "text", low=1).collect()} == want
        hg = word_hypergraph(docs, "id", "text")
        pairs = {(w, v) for v, w in tf if v is not None}
        held = Counter(w for w, _ in pairs)
        assert sorted((names[r["e"]], r["v"]) for r in hg.incidence.collect()) == sorted(p for p in pairs if held[p[0]] >= 2)
        assert {names[r["e"]]: r["size"] for r in hg.edges.collect()} == {w: n for w, n in held.items() if n >= 2}


def test_tables_of_documents_are_few(spark):
    """Frequent words are not written as pairs, and what was written on the way is deleted."""
    from hyperclust.experiments import documents_bundle
    from hyperclust.plans.materialize import made

    before = len(made())
    b = documents_bundle(spark, "/root/testdata/sf0.001")
    names = [p.rsplit("/", 1)[-1].rsplit("-", 1)[0] for p in made()[before:]]
    assert sorted(names) == ["documents-edges", "documents-incidence", "documents-vertices", "term-counts", "terms", "truth", "truth"]
    assert b.features[0].count() > 0 and b.hg.incidence.count() > 0


def test_steps_of_the_engine_delete_the_tables_before(spark, small):
    from hyperclust.plans.materialize import made

    hg, truth, view = small
    before = len(made())
    found = JointModel(3, max_iter=4, tol=0.0, task_entries=0).fit([view], [Relation(hg=hg)], init=truth.select("v", F.col("t").alias("c")), objects=truth.select("v"))
    names = [p.rsplit("/", 1)[-1].rsplit("-", 1)[0] for p in made()[before:]]
    assert len(found.history) == 4 and names.count("factor") <= 2 and names.count("right-sides") <= 2
    assert found.factor.count() == found.assign.count() == truth.count() and found.reps.count() > 0
