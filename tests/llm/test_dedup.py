"""Deduplication operators against brute force, and their edge cases."""

import hashlib
import os
import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from hyperclust.llm.automaton import SuffixAutomaton
from hyperclust.llm.exact_dedup import digest_runs, exact_dedup, exact_groups, merge_runs
from hyperclust.llm.line_dedup import LinePlan, line_dedup, line_report
from hyperclust.llm.near_dedup import MinHashPlan, near_dedup, near_duplicates, shingle_set, words_of
from hyperclust.llm.sharding import write_shards
from hyperclust.llm.substring_dedup import SpanPlan, removal_report, substring_dedup

SCHEMA = "doc_id long, text string, lang string, n long, id long"
ODD = [(900, None, None, 1, 1), (901, "", "x", 2, 2), (902, " \n\t ", None, None, None), (903, "one two", "x", 3, 3), (904, "One  TWO", "x", 4, 4), (None, "no id", None, 5, 5)]


def corpus(seed=0):
    rng = random.Random(seed)
    vocabulary = [f"w{rng.randrange(10**6)}" for _ in range(400)]
    texts = [" ".join(rng.choice(vocabulary) for _ in range(rng.randrange(20, 160))) for _ in range(40)]
    for base in range(0, 12):
        words = texts[base].split()
        for share in (0.02, 0.04, 0.08):
            texts.append(" ".join(rng.choice(vocabulary) if rng.random() < share else w for w in words))
    passage = " ".join(rng.choice(vocabulary) for _ in range(60))
    texts += [f"{texts[i]} {passage} {texts[i + 1]}" for i in range(12, 18)]
    texts += [texts[0], texts[0].upper(), "again and " * 60, texts[3] + " " + texts[3]]
    return [(i, t, "en", 1, 1) for i, t in enumerate(texts)] + ODD


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def lower(text):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")


def test_exact_groups(docs, empty):
    rows = [(i, lower(t)) for i, t, *_ in corpus()]
    got = {r["id"]: r for r in exact_groups(docs).collect()}
    assert len(got) == len(rows)
    for i, t in rows:
        same = [j for j, u in rows if u == t]
        if same == [None]:
            assert (got[i]["keep_id"], got[i]["kept"]) == (None, True)
            continue
        r = got[i]
        assert (r["keep_id"], r["group_size"], r["kept"]) == (max(same), len(same), i == max(same))
        assert r["text_sha256"] == hashlib.sha256(t.encode()).hexdigest()
    assert exact_dedup(docs, keep="min").columns == docs.columns
    assert exact_dedup(docs).count() == len({t for _, t in rows})
    assert exact_groups(empty).isEmpty()


def test_exact_with_repeated_rows(spark):
    df = spark.createDataFrame([(1, "a"), (1, "a"), (2, "A")], "doc_id long, text string")
    assert [(r["id"], r["keep_id"], r["group_size"]) for r in exact_groups(df).orderBy("id").collect()] == [(1, 2, 3), (1, 2, 3), (2, 2, 3)]


def test_unlike_texts_of_one_digest(spark):
    """With a digest of one byte, unlike texts of equal length share digests; their texts tell them apart."""
    rng = random.Random(1)
    rows = [(i, f"text {rng.randrange(150):03}") for i in range(600)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(7)
    got = {r["id"]: (r["keep_id"], r["group_size"]) for r in exact_groups(df, "min", digest_bytes=1).collect()}
    assert got == {i: (min(j for j, u in rows if u == t), sum(u == t for _, u in rows)) for i, t in rows}


def test_runs_are_sorted_and_merged(spark):
    rows = [(i, f"t{i % 50}") for i in range(400)]
    runs = digest_runs(spark.createDataFrame(rows, "doc_id long, text string").repartition(20))
    merged = merge_runs(runs, 20)
    plan = merged._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Sort [run") >= 2 and plan.count("Window") >= 2  # two rounds of eight runs for twenty
    parts = merged.withColumn("p", F.spark_partition_id()).collect()
    for p in {r["p"] for r in parts}:
        held = [bytes(r["digest"]) for r in parts if r["p"] == p]
        assert held == sorted(held)
    assert len(parts) == 50 and sum(r["n"] for r in parts) == 400


def brute_near(rows, percent=75):
    sets = {i: shingle_set(words_of(t), 5) for i, t in rows}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return {i: (len(s), find(i)) for i, s in sets.items()}


@pytest.mark.parametrize("block", [512, 1])
def test_near_duplicates(docs, block):
    want = brute_near([(i, t) for i, t, *_ in corpus() if i is not None]) | {None: (1, None)}
    got = {r["id"]: (r["n_shingles"], r["component"]) for r in near_duplicates(docs, MinHashPlan(block=block)).collect()}
    assert got == want


def test_repeated_ids_with_different_texts(spark):
    rng = random.Random(8)
    a, b = (" ".join(f"w{rng.randrange(10**6)}" for _ in range(100)) for _ in range(2))
    rows = [(1, a, 1), (1, b, 2), (2, b + " more", 3), (3, a + " more", 4), (None, a, 5), (None, "alone in the whole wide world", 6), (None, "alone in the whole wide world", 7)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _0 long")
    got = sorted(((r["id"], r["component"], r["kept"]) for r in near_duplicates(df).collect()), key=str)
    assert got == sorted([(1, 1, True), (1, 1, True), (2, 1, False), (3, 1, False), (None, 1, False), (None, None, True), (None, None, True)], key=str)
    assert sorted(r["_0"] for r in near_dedup(df).collect()) == [1, 2, 6, 7]


@pytest.mark.parametrize("members", [150])
def test_one_bucket_of_many_components(spark, members):
    """Texts that share a passage too short to link them: the passage brings them to the same buckets."""
    rng = random.Random(members)
    passage = " ".join(f"p{i}" for i in range(60))
    texts = [f"{passage} " + " ".join(f"w{rng.randrange(10**9)}" for _ in range(45)) for _ in range(members)]
    texts += [t.rsplit(" ", 3)[0] for t in texts[:20]]
    rows = list(enumerate(texts))
    got = {r["id"]: (r["n_shingles"], r["component"]) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), MinHashPlan(block=16)).collect()}
    assert got == brute_near(rows)


def test_near_dedup_keeps_columns(docs, empty):
    want = brute_near([(i, t) for i, t, *_ in corpus() if i is not None])
    kept = near_dedup(docs)
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} == {i for i, (_, c) in want.items() if c == i} | {None}
    assert near_duplicates(empty).isEmpty()


def test_pruning_keeps_similar_pairs():
    plan = MinHashPlan()
    required = dict(plan.required())
    assert all(required[n] < 0.75 * n for n in required) and required[160] > 0.5 * 160


def brute_spans(rows, length):
    words = [(i, (t or "").encode().split()) for i, t in rows]
    seen = {}
    for _, w in words:
        for k in range(len(w) - length + 1):
            seen[tuple(w[k : k + length])] = seen.get(tuple(w[k : k + length]), 0) + 1
    out = []
    for i, w in words:
        gone = [False] * len(w)
        for k in range(len(w) - length + 1):
            if seen[tuple(w[k : k + length])] > 1:
                gone[k : k + length] = [True] * length
        out.append((i, len(w), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(w, gone, strict=True) if not g)).hexdigest()))
    return sorted(out, key=str)


@pytest.mark.parametrize("plan", [SpanPlan(), SpanPlan(length=12, anchor=4, shard_words=40, stream_words=50)])
def test_removed_passages(spark, docs, plan):
    rows = [(i, t) for i, t, *_ in corpus()]
    got = sorted([tuple(r) for r in removal_report(docs, plan).collect()], key=str)
    assert got == brute_spans(rows, plan.length)


def test_substring_dedup_keeps_rows(docs, empty):
    out = substring_dedup(docs)
    assert out.columns == docs.columns and out.count() == docs.count()
    assert {r["doc_id"]: r["text"] for r in out.collect()}[900] is None
    assert removal_report(empty).isEmpty()


def test_automaton_statistics():
    a = SuffixAutomaton()
    a.add([b"a", b"b", b"c", b"d"])
    a.add([b"b", b"c", b"e"])
    a.finish()
    assert list(a.statistics([b"b", b"c", b"d", b"x", b"c", b"e", b"a"])) == [1, 2, 3, 0, 1, 2, 1]
    states = list(a.runs([b"b", b"c"], 2))
    assert states[0] == -1 and a.count[states[1]] == 2


def test_line_dedup(spark):
    line = "the quick brown foxes jumped over seventeen lazy dogs yesterday evening near rivers"
    near = line.replace("seventeen", "seventy")
    rows = [
        (1, f"{line}\nshort one\nunique words stand here alone today", "en", 1, 1), (2, f"Short one\n{line.upper()}!\nanother quite different sentence follows now", "en", 1, 1),
        (3, f"{near}\nshort one", "en", 1, 1), (4, None, "en", 1, 1), (5, "", "en", 1, 1), (5, "", "en", 1, 1), (None, f"{line}", "en", 1, 1),
    ]
    df = spark.createDataFrame(rows, SCHEMA)
    got = {(r["doc_id"], r["text"]) for r in line_dedup(df).collect()}
    assert (1, "short one\nunique words stand here alone today") in got  # the null id is the least
    assert (2, "Short one\nanother quite different sentence follows now") in got
    assert (4, None) in got and (5, "") in got and (None, line) in got
    assert {t for i, t in got if i == 3} <= {"short one", f"{near}\nshort one"}
    assert line_dedup(df).columns == df.columns and line_dedup(df).count() == 7
    assert sorted(r["n_removed"] for r in line_report(df).collect() if r["id"] in (1, 2)) == [1, 1]
    assert line_report(spark.createDataFrame([], SCHEMA)).isEmpty()


def test_equal_lines_keep_the_first(spark):
    same = "five words make this line long enough"
    own = {i: " ".join(hashlib.md5(f"{i}{j}".encode()).hexdigest()[:9] for j in range(9)) for i in range(1, 60)}
    df = spark.createDataFrame([(i, f"{same}\n{own[i]}\n{same}") for i in own], "doc_id long, text string")
    out = {r["doc_id"]: r["text"] for r in line_dedup(df).collect()}
    assert out[1].count(same) == 1 and all(same not in out[i] for i in range(2, 60))
    assert all(own[i] in out[i] for i in own)


def test_line_matches_are_symmetric_in_partitions(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    one = line_report(df).agg(F.sum("n_removed")).first()[0]
    assert one == line_report(df.repartition(5)).agg(F.sum("n_removed")).first()[0]


def edit_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def alike(a, b):
    return 10 * edit_distance(a, b) <= max(len(a), len(b))


def edited(rng, line, edits):
    """So many letters at random places changed, put in or taken out."""
    out = list(line)
    for _ in range(edits):
        i, what = rng.choice([j for j, c in enumerate(out) if c != " "]), rng.random()
        out[i] = rng.choice("abcdefghijklmnopqrstuvwxyz") + (out[i] if 0.6 < what < 0.8 else "") if what < 0.8 else ""
    return " ".join("".join(out).split())


@pytest.mark.parametrize("edits", ["1", "2", "5 %", "10 %"])
def test_line_recall_against_brute_force(spark, edits):
    rng = random.Random(edits)
    vocabulary = ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randrange(2, 10))) for _ in range(3000)]
    rows = []
    for i in range(240):
        line = " ".join(rng.choice(vocabulary) for _ in range(5 + i % 56))
        most = len(line) // 10
        other = edited(rng, line, min(most, int(edits)) if edits.isdigit() else max(1, most * int(edits[:-2]) // 10))
        if len(other.split()) >= 5 and alike(line, other):
            rows += [(2 * i, line), (2 * i + 1, other)]
    got = {r["id"]: r["n_removed"] for r in line_report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    texts = dict(rows)
    want = [i for i in texts if i % 2 and texts[i] != texts[i - 1]]
    found = sum(got[i] for i in want) / len(want)
    print(f"recall at {edits} edits: {found:.3f} of {len(want)} pairs")
    assert all(got[i] == 0 for i in texts if i % 2 == 0)
    assert found >= (0.9 if edits == "10 %" else 0.97)


def test_one_measure_for_lines_of_all_lengths(spark):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(7))
    border, spread = [word() for _ in range(64)], [word() for _ in range(120)]
    wrong = [w[:3] + "0" + w[4:] if i % 8 == 0 else w for i, w in enumerate(spread)]
    short = [w[:3] + "0" + w[4:] if i % 8 == 0 else w for i, w in enumerate(border)]
    unlike = [w if i % 4 else word() for i, w in enumerate(spread)]
    lines = [border, [*border, word()], short, spread, wrong, unlike]
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(lines)], "doc_id long, text string")
    assert {r["id"]: r["n_removed"] for r in line_report(df).collect()} == {0: 0, 1: 1, 2: 1, 3: 0, 4: 1, 5: 0}


@pytest.mark.parametrize("plan", [LinePlan(), LinePlan(hot=1, leaders=2)])
def test_groups_of_near_lines(spark, plan):
    """Variants of one line in a key that is dealt into parts, with other lines in the same keys."""
    rng = random.Random(6)
    words = ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(8)) for _ in range(400)]
    base = words[:14]
    near = [" ".join([*base[:i], w, *base[i + 1 :]]) for i in range(14) for w in rng.sample(words[100:], 6)]
    far = [" ".join([*base[4:7], *rng.sample(words[100:], 11)]) for _ in range(60)]
    rows = list(enumerate([" ".join(base), *near, *far]))
    got = line_report(spark.createDataFrame(rows, "doc_id long, text string").repartition(5), plan).where("n_removed = 1").collect()
    assert {r["id"] for r in got} == set(range(1, 1 + len(near)))


@pytest.mark.parametrize("few", [{"leaders": 1}, {"leaders": 1, "block": 3}, {"leaders": 1, "hot": 1, "block": 5}])
def test_lines_that_no_leader_is_like(spark, few):
    """Chains in which only neighbours are alike: the groups are those of all pairs of a key, however few lines lead it."""
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(8))
    lines, same = [], [word() for _ in range(4)]
    for _ in range(3):
        line = [word() for _ in range(10)]
        for step in range(13):
            line[step % 10] = word()
            lines.append(" ".join([*line[:5], *same, *line[5:]]))
    rng.shuffle(lines)
    df = spark.createDataFrame(list(enumerate(lines)), "doc_id long, text string").repartition(5)
    gone = lambda plan: {r["id"] for r in line_report(df, plan).where("n_removed = 1").collect()}
    assert gone(LinePlan(anchors=2, **few)) == gone(LinePlan(anchors=2, leaders=len(lines)))


def test_tables_of_lines_stay_narrow(spark, monkeypatch):
    """What the line operator writes for itself is in proportion to its input."""
    from hyperclust.llm import line_dedup as module

    sizes, cut = {}, module.cut

    def counted(df, name):
        table = cut(df, name)
        sizes[name] = sizes.get(name, 0) + sum(os.path.getsize(f.removeprefix("file://").removeprefix("file:")) for f in table.inputFiles())
        return table

    monkeypatch.setattr(module, "cut", counted)
    source = "/root/testdata/sf0.01/documents.parquet"
    assert line_report(spark.read.parquet(source), LinePlan(short_copies=True)).agg(F.sum("n_removed")).first()[0] == 2035
    assert sum(sizes.values()) < 4.5 * os.path.getsize(source)


def test_columns_of_any_name(spark):
    rows = [(1, "one line of seven words stands here", "a", 1, 1, 1, 1), (2, "one line of seven words stands here", "b", 2, 2, 2, 2)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _row string, _drop long, _0 long, _1 long, _k1 long")
    assert sorted(map(tuple, line_dedup(df).collect())) == [rows[0], (2, "", *rows[1][2:])]
    assert sorted(map(tuple, substring_dedup(df, SpanPlan(length=7, anchor=3)).collect())) == [(1, "", *rows[0][2:]), (2, "", *rows[1][2:])]
    assert [tuple(r) for r in exact_dedup(df).collect()] == [rows[1]]
    assert [tuple(r) for r in near_dedup(df).collect()] == [rows[0]]


def test_written_shards(spark, tmp_path):
    rows = [(1, "a", "x", 1), (1, "a", "x", 2), (None, "b", "y", 3), (4, None, None, 4), *[(i, f"t{i}", "x", i) for i in range(5, 60)]]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, shard long").repartition(3)
    write_shards(df, str(tmp_path / "out"), n_shards=4, files=2)
    back = spark.read.parquet(str(tmp_path / "out"))
    assert sorted(map(str, back.select("doc_id", "text", "source", "shard_").collect())) == sorted(map(str, df.withColumnRenamed("shard", "shard_").collect()))
    assert sorted(r["count"] for r in back.groupBy("shard").count().collect()) == [14, 15, 15, 15]


def test_short_copies_go(spark):
    han = "".join(chr(0x4E00 + 37 * i % 5000) for i in range(60))
    lines = ["Short one", "short  ONE!", "other one", han, han, han[:30] + "丁" + han[31:], "", "", " ... ", " ... ", han[::-1]]
    df = spark.createDataFrame(list(enumerate(lines)), "doc_id long, text string")
    got = line_report(df, LinePlan(short_copies=True)).where("n_removed > 0").collect()
    assert {r["id"] for r in got} == {1, 4, 5}
