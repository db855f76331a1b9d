"""Classifiers, fingerprints, sharding, the pipeline and the registration of queries."""

import hashlib
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from hyperclust.llm import fingerprint as fp
from hyperclust.llm.labelled import fold
from hyperclust.llm.quality import filter_documents, fit_quality, fit_vectors
from hyperclust.llm.quality import score_documents as score_quality
from hyperclust.llm.sharding import stratified_shards
from hyperclust.llm.toxicity import fit_terms, fit_toxicity
from hyperclust.llm.toxicity import score_documents as score_toxicity
from hyperclust.sources.tables import load

SF = "/root/testdata/sf0.01"


def accuracy(scores, labels, name, threshold, out):
    rows = scores.join(labels, F.col("id") == F.col("doc_id")).where(out).select("score", name).collect()
    return np.mean([(r["score"] >= threshold) == bool(r[name]) for r in rows])


def test_quality_held_out(spark):
    docs, labels = load(spark, SF, "documents"), load(spark, SF, "labels")
    model = fit_quality(docs, labels, use=fold("doc_id", 3) != 1)
    assert accuracy(score_quality(docs, model), labels, "quality", 0.5, fold("doc_id", 3) == 1) > 0.95
    kept = filter_documents(docs, model, 0.5)
    assert kept.columns == docs.columns and 0.6 < kept.count() / docs.count() < 1


def test_toxicity_held_out(spark):
    docs, labels = load(spark, SF, "documents"), load(spark, SF, "labels")
    model = fit_toxicity(docs, labels, use=fold("doc_id", 4) != 2)
    assert accuracy(score_toxicity(docs, model), labels, "toxic", 0.3, fold("doc_id", 4) == 2) > 0.9


def test_pairs_of_terms_are_learnt():
    rng = np.random.default_rng(0)
    texts, y = [], []
    for _ in range(600):
        a, b = rng.random(2) < 0.5
        texts.append(" ".join(["plain", "text", *(["insult"] if a else []), *(["group"] if b else [])]))
        y.append(float(a and b))
    model = fit_terms(texts, np.array(y))
    s = model.score(["insult group", "insult text", "group text", ""])
    assert s[0] > 0.7 and s[1:].max() < 0.3


def test_scores_of_odd_inputs(spark):
    df = spark.createDataFrame([(1, None), (2, ""), (3, "x " * 50_000), (3, "x"), (None, "y")], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    for model, score in ((fit_quality(df, none), score_quality), (fit_toxicity(df, none), score_toxicity)):
        got = [r["score"] for r in score(df, model).collect()]
        assert len(got) == 5 and all(0 <= s <= 1 for s in got)
        assert score(df.where("false"), model).isEmpty()
    few = fit_vectors(["a b", "c !! d"], np.array([1.0, 0.0]), 8, 15, 1)
    assert few.score(["", "a b"]).shape == (2,)


def test_fingerprints():
    text = " ".join(hashlib.sha256(str(i).encode()).hexdigest()[: 3 + i % 7] for i in range(2000))
    assert fp.fingerprint(text) == fp.fingerprint(text) and fp.fingerprint("") == "3::"
    size, one, two = fp.fingerprint(text).split(":")
    assert 32 <= len(one) <= 64 and len(two) <= 32 and int(size) * 64 >= len(text) / 2
    shared = fp.fingerprint(text[: len(text) // 2] + text[::-1][: len(text) // 2]).split(":")
    assert shared[1][:10] == one[:10]


def test_stretches_don_t_show(monkeypatch):
    text = "".join(chr(97 + zlib.crc32(str(i).encode()) % 26) for i in range(5000))
    want = fp.fingerprint(text)
    monkeypatch.setattr(fp, "_STRETCH", 512)
    monkeypatch.setattr(fp, "_UP", fp._powers(fp._BASE))
    monkeypatch.setattr(fp, "_DOWN", fp._powers(fp._INVERSE))
    assert fp.fingerprint(text) == want


@pytest.mark.parametrize("n", [1, 2, 23])
def test_edited_texts(spark, n):
    rows = [(i * 3, None if i == 1 else " ".join(hashlib.md5(f"{i}{j}".encode()).hexdigest() for j in range(i * 4))) for i in range(n)]
    got = {r["id"]: r for r in fp.edited_fingerprints(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    for k, (i, t) in enumerate(rows):
        t, follow = t or "", rows[(k + 1) % n][1] or ""
        edited = t[: len(t) - len(t) // 2] + follow[: len(t) // 2]
        assert got[i]["n_chars"] == len(t) and got[i]["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert got[i]["fingerprint"] == fp.fingerprint(t) and got[i]["edited_fingerprint"] == fp.fingerprint(edited) and got[i]["next_fingerprint"] == fp.fingerprint(follow)


def test_edited_texts_of_null_and_repeated_ids(spark):
    rows = [(None, "a null id's text " * 9), (7, "second of an id " * 30), (7, "first of an id " * 30), (-4, ""), (1 << 60, "last " * 40)]
    got = fp.edited_fingerprints(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
    expected = []
    for at, (i, t) in enumerate(order):
        follow = order[(at + 1) % len(order)][1]
        edited = t[: len(t) - len(t) // 2] + follow[: len(t) // 2]
        expected.append((i, len(t), hashlib.sha256(edited.encode()).hexdigest(), fp.fingerprint(t), fp.fingerprint(edited), fp.fingerprint(follow)))
    assert sorted(map(tuple, got), key=str) == sorted(expected, key=str)


def test_edited_texts_of_an_empty_table(spark):
    assert fp.edited_fingerprints(spark.createDataFrame([], "doc_id long, text string")).collect() == []



def test_likeness(spark):
    df = spark.createDataFrame([("3:abcdefgh:abcd", "3:abcdefgh:abcd"), ("3:abcdefgh:wxyz", "3:abcdefgx:0000"), ("3:abcdefgh:x", "6:abcdefgh:y"), ("3:aaaa:b", "48:aaaa:b"), ("3::", "3:abcd:e")], "a string, b string")
    got = [r[0] for r in df.select(fp.likeness(F.col("a"), F.col("b"))).collect()]
    assert got == pytest.approx([1.0, 0.875, 0.0, 0.0, 0.0])


def test_shards_match_the_mixture(spark):
    df = spark.createDataFrame([(i, None if i == 5 else "é" * (i % 7), None if i % 11 == 0 else ("big" if i % 3 else f"s{i % 5}"), i) for i in range(500)], "doc_id long, text string, source string, position long").repartition(5)
    rows = stratified_shards(df, 8).collect()
    counts = np.bincount([r["shard"] for r in rows], minlength=8)
    assert len(rows) == 500 and counts.max() - counts.min() <= 1
    for s in range(8):
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(counts[s]))
    big = np.bincount([r["shard"] for r in rows if r["id"] % 3 and r["id"] % 11], minlength=8)
    assert big.max() - big.min() <= 9  # a cut moves by less than a row for each of the nine sources
    by = {r["id"]: r for r in rows}
    assert by[5]["size"] == 1 and by[3]["size"] == 7 and by[3]["text_crc32"] == zlib.crc32("ééé".encode())
    assert {r["id"]: (r["shard"], r["slot"]) for r in stratified_shards(df.repartition(2), 8).collect()} == {i: (r["shard"], r["slot"]) for i, r in by.items()}
    assert stratified_shards(df.where("false")).isEmpty()


def test_pipeline_stages(spark):
    import corpus_pipeline as cp

    sf = "/root/testdata/sf0.001"
    docs, names = load(spark, sf, "documents"), [n for n, _ in cp.STAGES]
    assert names == ["quality_classifier", "line_dedup", "near_dedup", "substring_dedup", "packing"]
    seen = {r["doc_id"] for r in docs.collect()}
    for name, stage in cp.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns
        docs = cp.cut(out, name)
        now = {r["doc_id"] for r in docs.select("doc_id").collect()}
        assert now <= seen and (now == seen or name in ("quality_classifier", "near_dedup"))
        seen = now
    pieces = cp.STAGES[-1][1](spark, docs, sf).collect()
    assert {r["doc_id"] for r in pieces} == seen


def test_queries_are_registered():
    import __spark_entry__ as entry

    names = entry.queries()
    assert {int(n[2:].split("_")[0]) for n in names if n.startswith("op") and n[2].isdigit()} == set(range(1, 11)) and "pipeline" in names
    assert "op4_exact_dedup" in entry.oracle_sql()
