"""Removal of long repeated passages by suffix automata of reference shards."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from hyperclust.llm.arrow import mapped
from hyperclust.llm.automaton import SuffixAutomaton
from hyperclust.llm.buckets import fresh
from hyperclust.plans.materialize import cut


@dataclass(frozen=True)
class SpanPlan:
    """Parameters of the operator.

    A run of ``length`` words is removed if it also starts elsewhere.  ``anchor``
    is the length of the runs whose least hash stands for a window in the search
    for candidates; ``shard_words`` bounds the reference of one automaton and
    ``stream_words`` the words one task streams through it.
    """

    length: int = 35
    anchor: int = 10
    shard_words: int = 60_000
    stream_words: int = 400_000
    seed: int = 11


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


class _Windows:
    """Hashes of runs of words."""

    def __init__(self, plan: SpanPlan) -> None:
        draw = np.random.default_rng(plan.seed)
        self.plan = plan
        self.place = draw.integers(0, 1 << 63, plan.length, np.uint64) * np.uint64(2) + np.uint64(1)

    def words(self, text: bytes) -> tuple[list[bytes], np.ndarray]:
        words = text.split()
        return words, np.fromiter(map(xxh64_intdigest, words), np.uint64, len(words))

    def runs(self, h: np.ndarray, width: int) -> np.ndarray:
        n = len(h) - width + 1
        total = h[:n] * self.place[0]
        for i in range(1, width):
            total += h[i : n + i] * self.place[i]
        return _mix(total)

    def anchors(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of all anchor runs, and the least of them in each window."""
        runs = self.runs(h, self.plan.anchor)
        wide, least, have = self.plan.length - self.plan.anchor + 1, runs, 1
        while have < wide:
            step = min(have, wide - have)
            least = np.minimum(least[: len(least) - step], least[step:])
            have += step
        return runs, least


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``(id, k1, k2, text)``: texts are told apart by two independent 64-bit hashes."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(3), text).alias("k2"), text.alias("text"))


def _texts(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    return batch.column(batch.schema.get_field_index(name)).cast(pa.binary()).to_pylist()


def _spans(starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Maximal stretches ``[from, to)`` covered by windows at the sorted ``starts``."""
    if not len(starts):
        return starts, starts
    gap = np.flatnonzero(np.diff(starts) > length)
    return starts[np.append(0, gap + 1)], starts[np.append(gap, len(starts) - 1)] + length


def _lists(values: list[np.ndarray], kind: pa.DataType) -> pa.ListArray:
    """A list column from one array per row."""
    offsets = np.zeros(len(values) + 1, np.int32)
    np.cumsum([len(v) for v in values], out=offsets[1:])
    flat = np.concatenate(values) if values else np.zeros(0)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat, kind))


def _cells(column: pa.ListArray) -> list[np.ndarray]:
    """One array per row of a list column."""
    offsets = column.offsets.to_numpy()
    flat = column.values.to_numpy(zero_copy_only=False)
    return [flat[a:b] for a, b in zip(offsets[:-1], offsets[1:], strict=True)]


def _anchor_table(keyed: DataFrame, plan: SpanPlan) -> DataFrame:
    """Per row: ``(id, k1, k2, n, hashes, again)``: the distinct anchors of its windows, and which it holds twice."""
    none, never = np.zeros(0, np.int64), np.zeros(0, bool)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        windows = _Windows(plan)
        for batch in batches:
            n, hashes, again = [], [], []
            for text in _texts(batch):
                words, h = windows.words(text)
                n.append(len(words))
                if len(words) < plan.length:
                    hashes.append(none), again.append(never)
                    continue
                runs, least = windows.anchors(h)
                found = np.unique(least[np.append(True, least[1:] != least[:-1])])
                ordered = np.sort(runs)
                low = np.searchsorted(ordered, found)
                hashes.append(found.view(np.int64)), again.append(ordered[np.minimum(low + 1, len(ordered) - 1)] == found)
                if low[-1] + 1 >= len(ordered):
                    again[-1][-1] = False
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:3], pa.array(n, pa.int64()), _lists(hashes, pa.int64()), _lists(again, pa.bool_())], ["id", "k1", "k2", "n", "hashes", "again"]
            )

    return mapped(keyed, run, "id long, k1 long, k2 long, n long, hashes array<long>, again array<boolean>")


def _window_table(held: DataFrame, plan: SpanPlan) -> DataFrame:
    """Per candidate text: the windows whose anchor is repeated, and the words they cover.

    ``starts`` and ``hashes`` hold all such windows in order; ``distinct``,
    ``firsts`` and ``times`` each hash once, with its first start and its count.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        windows = _Windows(plan)
        for batch in batches:
            out: list[list] = [[] for _ in range(7)]
            for text, marks in zip(_texts(batch), _cells(batch.column(1)), strict=True):
                words, h = windows.words(text)
                _, least = windows.anchors(h)
                starts = np.flatnonzero(np.isin(least, marks.view(np.uint64)))
                hashes = windows.runs(h, plan.length)[starts].view(np.int64)
                distinct, first, times = np.unique(hashes, return_index=True, return_counts=True)
                low, high = _spans(starts, plan.length)
                row = (starts, hashes, distinct, starts[first], times, low, [b" ".join(words[a:b]).decode() for a, b in zip(low, high, strict=True)])
                for column, value in zip(out, row, strict=True):
                    column.append(value)
            kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32()]
            columns = [_lists(c, t) for c, t in zip(out, kinds, strict=False)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns, pa.array(out[6], pa.list_(pa.string()))], names)

    names = ["cid", "starts", "hashes", "distinct", "firsts", "times", "lows", "segments"]
    schema = "cid long, starts array<int>, hashes array<long>, distinct array<long>, firsts array<int>, times array<int>, lows array<int>, segments array<string>"
    return mapped(held.select("cid", "marks", "text"), run, schema)


def _passages(jobs: DataFrame, plan: SpanPlan) -> DataFrame:
    """``(shard, stream, cid, low, n, words)``: stretches of a text for one shard, as reference or to be streamed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            cells = [_cells(batch.column(i)) for i in range(2, 7)]
            for cid, shard, wanted, mine, starts, hashes, lows, segments in zip(
                batch.column(0).to_pylist(), batch.column(1).to_pylist(), *cells, batch.column(7).to_pylist(), strict=True
            ):
                distinct, first = np.unique(hashes, return_index=True)
                reference = np.zeros(len(starts), bool)
                reference[first[np.isin(distinct, wanted[mine])]] = True
                streamed = np.isin(hashes, wanted) & ~reference
                split: dict[int, list[str]] = {}
                for stream, chosen in ((False, starts[reference]), (True, starts[streamed])):
                    for low, high in zip(*_spans(chosen, plan.length), strict=True):
                        part = int(np.searchsorted(lows, low, side="right")) - 1
                        if part not in split:
                            split[part] = segments[part].encode().split()
                        inside = split[part][low - lows[part] : high - lows[part]]
                        rows.append((shard, stream, cid, int(low), len(inside), b" ".join(inside).decode()))
            columns = list(zip(*rows, strict=True)) or [[]] * 6
            types = [pa.int64(), pa.bool_(), pa.int64(), pa.int32(), pa.int32(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], ["shard", "stream", "cid", "low", "n", "words"])

    return mapped(jobs, run, "shard long, stream boolean, cid long, low int, n int, words string")


def _streamed(passages: DataFrame, plan: SpanPlan) -> DataFrame:
    """``(cid, low, high)``: stretches whose windows all occur elsewhere.

    A task reads the reference of its shard, builds the automaton, then streams
    passages through it; it holds the reference and one passage.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, automaton, reference, marked = None, SuffixAutomaton(), [], set()
        found: list[tuple[int, int, int]] = []

        def report(cid: int, low: int, ends: list[int]) -> None:
            starts = np.asarray(ends, np.int64) - plan.length + 1
            found.extend((cid, low + int(a), low + int(b)) for a, b in zip(*_spans(starts, plan.length), strict=True))

        def flush() -> None:
            for cid, low, words in reference:
                states = automaton.runs(words, plan.length)
                report(cid, low, [i for i, s in enumerate(states) if s >= 0 and (s in marked or automaton.count[s] > 1)])

        def rows() -> pa.RecordBatch:
            columns = list(zip(*found, strict=True)) or [[]] * 3
            found.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int32()), strict=True)], ["cid", "low", "high"])

        open_ = True
        for batch in batches:
            for shard, salt, stream, cid, low, words in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (shard, salt) != group:
                    flush()
                    group, automaton, reference, marked, open_ = (shard, salt), SuffixAutomaton(), [], set(), True
                span = words.encode().split()
                if not stream:
                    automaton.add(span)
                    reference.append((cid, low, span))
                    continue
                if open_:
                    automaton.finish()
                    open_ = False
                states = list(automaton.runs(span, plan.length))
                marked.update(s for s in states if s >= 0)
                report(cid, low, [i for i, s in enumerate(states) if s >= 0])
            yield rows()
        flush()
        yield rows()

    return mapped(passages.select("shard", "salt", "stream", "cid", "low", "words"), run, "cid long, low int, high int")


def repeated_spans(docs: DataFrame, plan: SpanPlan, id_col: str, text_col: str) -> DataFrame:
    """``(k1, k2, copies, lows, highs)`` per distinct text: how many rows hold it and its repeated stretches."""
    keyed = _keyed(docs, id_col, text_col)
    table = cut(_anchor_table(keyed, plan), "anchors")
    classes = table.groupBy("k1", "k2").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies"))

    # anchors met in two texts, or twice in one; a text gives each of its anchors once
    flat = table.select("k1", "k2", F.explode(F.arrays_zip("hashes", "again")).alias("a"))
    flat = flat.select("k1", "k2", F.col("a.hashes").alias("hash"), F.col("a.again").cast("int").alias("again"))
    met = flat.groupBy("hash").agg(F.min("k1").alias("least"), F.max("k1").alias("most"), F.max("again").alias("twice"))
    met = cut(met.where("least <> most or twice = 1").select("hash"), "met")
    held = flat.select("k1", "k2", "hash").join(met, "hash").groupBy("k1", "k2").agg(F.collect_set("hash").alias("marks"))
    held = cut(held.join(classes, ["k1", "k2"]).select("k1", "k2", "rep", "marks", F.monotonically_increasing_id().alias("cid")), "held")

    # their windows: those that occur twice, by hash, each with its first occurrence as owner
    texts = keyed.join(held.select("cid", "rep", "marks", F.col("k1").alias("h1"), F.col("k2").alias("h2")), (F.col("k1") == F.col("h1")) & (F.col("k2") == F.col("h2")) & F.col("id").eqNullSafe(F.col("rep")))
    # a row that repeats its id and text joined once more; the keys are those the join has dealt by
    texts = texts.select("k1", "k2", "cid", "marks", "text").dropDuplicates(["k1", "k2", "cid"])
    windows = cut(_window_table(texts, plan), "windows")
    flat = windows.select("cid", F.explode(F.arrays_zip("distinct", "firsts", "times")).alias("w"))
    flat = flat.select("cid", F.col("w.distinct").alias("hash"), F.col("w.firsts").alias("start"), F.col("w.times").alias("times"))
    owned = flat.groupBy("hash").agg(F.min(F.struct("cid", "start")).alias("own"), F.sum("times").alias("all")).where("all > 1")
    owned = cut(owned.select("hash", "own"), "owned")
    places = cut(flat.select("cid", "hash").join(owned, "hash").select("cid", "hash", "own"), "places")
    places = places.withColumn("mine", F.col("cid") == F.col("own.cid"))

    # shards of the owners' passages; each goes with the passages that lead to it
    shards = max(1, -(-places.where("mine").count() // plan.shard_words))
    block = F.xxhash64("own.cid", F.floor(F.col("own.start") / plan.shard_words))
    jobs = places.withColumn("shard", F.pmod(block, F.lit(shards))).groupBy("cid", "shard").agg(F.collect_list(F.struct("hash", "mine")).alias("w"))
    jobs = jobs.select("cid", "shard", F.col("w.hash").alias("wanted"), F.col("w.mine").alias("mine"))
    jobs = jobs.join(windows.select("cid", "starts", "hashes", "lows", "segments"), "cid")
    jobs = jobs.select("cid", "shard", "wanted", "mine", "starts", "hashes", "lows", "segments")
    passages = cut(_passages(jobs, plan), "passages")
    load = passages.where("stream").groupBy("shard").agg(F.ceil(F.sum("n") / plan.stream_words).cast("int").alias("salts"))
    spread = passages.join(load, "shard", "left").withColumn("salts", F.coalesce("salts", F.lit(1)))
    salt = F.when(F.col("stream"), F.array(F.pmod(F.xxhash64("cid", "low"), F.col("salts")).cast("int"))).otherwise(F.sequence(F.lit(0), F.col("salts") - 1))
    spread = spread.withColumn("salt", F.explode(salt)).repartition("shard", "salt").sortWithinPartitions("shard", "salt", "stream", "cid", "low")
    spans = _streamed(spread, plan).groupBy("cid").agg(F.sort_array(F.collect_set(F.struct("low", "high"))).alias("spans"))
    spans = held.select("cid", "k1", "k2").join(spans, "cid").select("k1", "k2", F.col("spans.low").alias("lows"), F.col("spans.high").alias("highs"))
    return classes.select("k1", "k2", "copies").join(spans, ["k1", "k2"], "left")


def _covered(n: int, copies: int, lows: list[int] | None, highs: list[int] | None, length: int) -> np.ndarray:
    """Which of ``n`` words are removed."""
    gone = np.zeros(n, bool)
    if copies > 1 and n >= length:
        gone[:] = True
    for low, high in zip(lows or (), highs or (), strict=True):
        gone[low:high] = True
    return gone


def _applied(docs: DataFrame, plan: SpanPlan, id_col: str, text_col: str) -> DataFrame:
    names = {"k1": "_c1", "k2": "_c2", "copies": "_copies", "lows": "_lows", "highs": "_highs"}
    return repeated_spans(docs, plan, id_col, text_col).withColumnsRenamed(names)


def removal_report(docs: DataFrame, plan: SpanPlan | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, n_words, n_removed, kept_sha256)``, one row per input row.

    Words lie between ASCII white space.  Null and empty texts have none.  Rows
    are told apart even if they repeat id and text: a window of a repeated row
    occurs elsewhere.
    """
    plan = plan or SpanPlan()
    spans = _applied(docs, plan, id_col, text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text, copies, lows, highs in zip(_texts(batch), *(c.to_pylist() for c in batch.columns[2:]), strict=True):
                words = text.split()
                gone = _covered(len(words), copies, lows, highs, plan.length)
                kept = b" ".join(words if not gone.any() else [words[i] for i in np.flatnonzero(~gone)])
                rows.append((len(words), int(gone.sum()), hashlib.sha256(kept).hexdigest()))
            n, removed, sha = zip(*rows, strict=True) if rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(sha, pa.string())], ["id", "n_words", "n_removed", "kept_sha256"])

    keyed = _keyed(docs, id_col, text_col)
    joined = keyed.join(spans, (F.col("k1") == F.col("_c1")) & (F.col("k2") == F.col("_c2")))
    return mapped(joined.select("id", "text", "_copies", "_lows", "_highs"), run, "id long, n_words long, n_removed long, kept_sha256 string")


def substring_dedup(docs: DataFrame, plan: SpanPlan | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with repeated passages taken from the texts; all rows and columns stay.

    The words left in a text are joined by one space; a text that loses none is
    returned as it is, a null text as null.
    """
    plan = plan or SpanPlan()
    one, two, *names = fresh(docs, 7)
    spans = repeated_spans(docs, plan, id_col, text_col).toDF(*names)
    text = F.coalesce(F.col(text_col), F.lit(""))
    keyed = docs.select("*", F.xxhash64(text).alias(one), F.xxhash64(F.lit(3), text).alias(two))
    joined = keyed.join(spans, (F.col(one) == F.col(names[0])) & (F.col(two) == F.col(names[1]))).drop(one, two, *names[:2])
    at, width = docs.columns.index(text_col), len(docs.columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for text, copies, lows, highs in zip(*(batch.column(i).to_pylist() for i in (at, width, width + 1, width + 2)), strict=True):
                words = (text or "").encode().split()
                gone = _covered(len(words), copies, lows, highs, plan.length)
                texts.append(text if not gone.any() else b" ".join([words[i] for i in np.flatnonzero(~gone)]).decode())
            columns = [pa.array(texts, pa.string()) if i == at else batch.column(i) for i in range(width)]
            yield pa.RecordBatch.from_arrays(columns, docs_columns)

    docs_columns = docs.columns
    return mapped(joined, run, docs.schema)
