"""MinHash near-deduplication with sequential Bayesian verification."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from hyperclust.llm.arrow import mapped
from hyperclust.llm.buckets import fresh, possible
from hyperclust.operators.components import connected_components
from hyperclust.plans.materialize import cut

_CHUNK = 256
_M1, _M2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)


def words_of(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z only) words between ASCII white space."""
    return (text or "").encode("utf-8").lower().split()


def shingle_set(words: list[bytes], width: int) -> set[tuple[bytes, ...]]:
    """Distinct runs of ``width`` words; fewer words make one run; none make no run."""
    if len(words) < width:
        return {tuple(words)} if words else set()
    return set(zip(*(words[i:] for i in range(width)), strict=False))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * _M1
    x = (x ^ (x >> np.uint64(33))) * _M2
    return x ^ (x >> np.uint64(33))


@dataclass(frozen=True)
class MinHashPlan:
    """Parameters of candidate search and verification.

    A pair of similarity s shares a band with probability 1 - (1 - s**rows)**bands:
    0.99983 at s = 0.75 for 32 bands of 5 rows.  ``miss`` bounds the posterior
    probability, for a pair pruned after a batch, that it is similar after all.
    """

    threshold_percent: int = 75
    width: int = 5
    bands: int = 32
    rows: int = 5
    batch: int = 32
    miss: float = 1e-5
    seed: int = 7
    #: Members of a bucket compared with each other at a time; a larger bucket is met block by block.
    block: int = 512

    @property
    def size(self) -> int:
        return self.bands * self.rows

    def required(self) -> list[tuple[int, int]]:
        """For each batch end n, the least number of equal hashes that is not pruned.

        With a uniform prior, the posterior of the similarity after m of n equal
        hashes is Beta(m + 1, n - m + 1), whose mass above t equals the chance
        of at most m successes in n + 1 trials of probability t.
        """
        t, out = self.threshold_percent / 100, []
        for n in [*range(self.batch, self.size, self.batch), self.size]:
            mass, m = 0.0, -1
            while mass < self.miss:
                m += 1
                mass += comb(n + 1, m) * t**m * (1 - t) ** (n + 1 - m)
            out.append((n, m))
        return out


class Sketcher:
    """Signatures and band keys of texts."""

    def __init__(self, plan: MinHashPlan) -> None:
        draw = np.random.default_rng(plan.seed)
        self.plan = plan
        self.scale = draw.integers(0, 1 << 32, plan.size, np.uint64).astype(np.uint32) | np.uint32(1)
        self.shift = draw.integers(0, 1 << 32, plan.size, np.uint64).astype(np.uint32)
        self.place = draw.integers(0, 1 << 63, plan.width, np.uint64) * np.uint64(2) + np.uint64(1)
        self.fold = draw.integers(0, 1 << 63, (plan.bands, plan.rows), np.uint64) * np.uint64(2) + np.uint64(1)
        self.band = draw.integers(0, 1 << 63, plan.bands, np.uint64)

    def shingles(self, words: list[bytes]) -> np.ndarray:
        """Distinct 64-bit hashes of the shingles of a text that has words."""
        width = self.plan.width
        if len(words) < width:
            return np.array([xxh64_intdigest(b" ".join(words), seed=len(words))], np.uint64)
        h = np.fromiter(map(xxh64_intdigest, words), np.uint64, len(words))
        n = len(words) - width + 1
        total = h[:n] * self.place[0]
        for i in range(1, width):
            total += h[i : n + i] * self.place[i]
        return np.unique(_mix(total))

    def signature(self, shingles: np.ndarray) -> np.ndarray:
        x = (shingles >> np.uint64(32)).astype(np.uint32)
        least = np.full(self.plan.size, 0xFFFFFFFF, np.uint32)
        for at in range(0, len(x), _CHUNK):
            values = x[at : at + _CHUNK, None] * self.scale
            values += self.shift
            np.minimum(least, values.min(0), out=least)
        return least

    def sketch(self, text: str | None) -> tuple[int, bytes | None, bytes | None, list[int]]:
        """Set size, digest of the words, 16-bit signature and band keys."""
        words = words_of(text)
        if not words:
            return 0, None, None, []
        shingles = self.shingles(words)
        least = self.signature(shingles)
        short = ((least * np.uint32(0x9E3779B1)) >> np.uint32(16)).astype("<u2")
        return len(shingles), hashlib.sha256(b" ".join(words)).digest(), short.tobytes(), self.keys(short)

    def keys(self, short: np.ndarray) -> np.ndarray:
        """One key per band of a signature: equal where its hashes are equal."""
        return _mix((short.reshape(self.plan.bands, self.plan.rows).astype(np.uint64) * self.fold).sum(1) + self.band).view(np.int64)


def _own(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``(id, mark, text)``: a row is known by its id, null included, and a hash of its text."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text).alias("mark"), text.alias("text"))


def sketches(docs: DataFrame, plan: MinHashPlan, id_col: str, text_col: str) -> DataFrame:
    """``(id, mark, n, words, sig, keys)``, one row per input row; ``words`` is a digest of all words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketcher = Sketcher(plan)
        for batch in batches:
            rows = [sketcher.sketch(t) for t in batch.column(2).to_pylist()]
            n, words, sig, keys = zip(*rows, strict=True) if rows else ((), (), (), ())
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:2], pa.array(n, pa.int64()), pa.array(words, pa.binary()), pa.array(sig, pa.binary()), pa.array(keys, pa.list_(pa.int64()))],
                ["id", "mark", "n", "words", "sig", "keys"],
            )

    return mapped(_own(docs, id_col, text_col), run, "id long, mark long, n long, words binary, sig binary, keys array<long>")


def _matrix(column: pa.Array, size: int) -> np.ndarray:
    """Signatures of a column, one row each."""
    return np.frombuffer(b"".join(column.to_pylist()), "<u2").reshape(-1, size)


def _alive(left: np.ndarray, right: np.ndarray, steps: list[tuple[int, int]]) -> np.ndarray:
    """Rows of two signature tables that no batch of hashes rules out, batch after batch."""
    alive, equal, at = np.arange(len(left)), np.zeros(len(left), np.int64), 0
    for end, least in steps:
        equal[alive] += (left[alive, at:end] == right[alive, at:end]).sum(1)
        alive, at = alive[equal[alive] >= least], end
    return alive


def _prune(pairs: DataFrame, reps: DataFrame, plan: MinHashPlan) -> DataFrame:
    """Pairs that no batch of signature hashes rules out."""
    steps, size = plan.required(), plan.size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            alive = pa.array(_alive(_matrix(batch.column(2), size), _matrix(batch.column(3), size), steps))
            yield pa.RecordBatch.from_arrays([batch.column(i).take(alive) for i in (0, 1)], ["a", "b"])

    one = reps.select(F.col("id").alias("a"), F.col("sig").alias("sig_a"))
    two = reps.select(F.col("id").alias("b"), F.col("sig").alias("sig_b"))
    return mapped(pairs.join(one, "a").join(two, "b").select("a", "b", "sig_a", "sig_b"), run, "a long, b long")


def _reached(one: np.ndarray, others: list[np.ndarray], percent: int) -> np.ndarray:
    """Which of the sorted sets ``others`` reach the threshold with the sorted set ``one``."""
    if not others:
        return np.zeros(0, bool)
    sizes = np.array([len(x) for x in others])
    flat = np.concatenate(others)
    hit = one[np.minimum(np.searchsorted(one, flat), len(one) - 1)] == flat
    common = np.add.reduceat(hit.astype(np.int64), np.cumsum(sizes) - sizes)
    return 100 * common >= percent * (len(one) + sizes - common)


def _across(mixed: DataFrame, plan: MinHashPlan) -> DataFrame:
    """Pairs ``(a, b)`` of a bucket, of different components, that are alike; each pair once.

    ``mixed(key, id, c, n, sig, set, held)`` holds whole buckets.  A bucket is
    dealt into blocks of about ``plan.block`` members and each pair of blocks is
    met once, in a task that holds those two blocks alone; a bucket of any size
    costs rows in proportion to members times blocks.  A pair is decided in the
    first band that it shares: batches of its signatures rule it out, or else
    the hashes of all its shingles decide.
    """
    steps, size, percent = plan.required(), plan.size, plan.threshold_percent
    parts = F.ceil(F.col("held") / plan.block).cast("int")
    mine = F.pmod(F.xxhash64("id"), parts).cast("int")
    columns = ["id", "c", "n", "sig", "set"]
    dealt = mixed.select("key", *columns, mine.alias("mine"), F.explode(F.sequence(F.lit(0), parts - 1)).alias("other"))
    dealt = dealt.select("key", F.least("mine", "other").alias("low"), F.greatest("mine", "other").alias("high"), (F.col("mine") < F.col("other")).alias("first"), *columns)
    dealt = dealt.repartition("key", "low", "high").sortWithinPartitions("key", "low", "high")

    def alike(rows: pa.Table, sketcher: Sketcher) -> tuple[np.ndarray, np.ndarray]:
        key, low, high = (rows.column(x)[0].as_py() for x in ("key", "low", "high"))
        ids, c, n = (rows.column(x).to_numpy() for x in ("id", "c", "n"))
        sig, first = _matrix(rows.column("sig"), size), rows.column("first").to_numpy()
        bands = sig.reshape(-1, plan.bands, plan.rows)
        left = np.arange(len(ids)) if low == high else np.flatnonzero(first)
        right = left if low == high else np.flatnonzero(~first)
        sets = rows.column("set").combine_chunks()
        flat, offsets = sets.values.to_numpy().view(np.uint64), sets.offsets.to_numpy()
        a, b = [ids[:0]], [ids[:0]]
        for i in left.tolist():
            with_ = right[right > i] if low == high else right
            small, large = np.minimum(n[with_], n[i]), np.maximum(n[with_], n[i])
            with_ = with_[(c[with_] != c[i]) & (100 * small >= percent * large)]
            with_ = with_[_alive(np.broadcast_to(sig[i], (len(with_), size)), sig[with_], steps)]
            if not len(with_):
                continue
            here = int(np.flatnonzero(sketcher.keys(sig[i]) == key)[0])
            with_ = with_[(bands[with_] == bands[i]).all(2).argmax(1) == here]
            with_ = with_[_reached(flat[offsets[i] : offsets[i + 1]], [flat[offsets[j] : offsets[j + 1]] for j in with_], percent)]
            a.append(np.minimum(ids[i], ids[with_]))
            b.append(np.maximum(ids[i], ids[with_]))
        return np.concatenate(a), np.concatenate(b)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketcher = Sketcher(plan)

        def found(tables: list[pa.Table]) -> pa.RecordBatch:
            ends = zip(*(alike(t, sketcher) for t in tables), strict=True) if tables else ([], [])
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x) if x else [], pa.int64()) for x in ends], ["a", "b"])

        held: list[pa.Table] = []
        for batch in batches:
            table = pa.concat_tables([*held, pa.Table.from_batches([batch])])
            if not len(table):
                continue
            place = np.stack([table.column(x).to_numpy().astype(np.int64) for x in ("key", "low", "high")])
            cuts = [0, *(np.flatnonzero((place[:, 1:] != place[:, :-1]).any(0)) + 1).tolist()]
            held = [table.slice(cuts[-1])]
            yield found([table.slice(at, to - at) for at, to in zip(cuts, cuts[1:], strict=False)])
        yield found(held)

    return mapped(dealt, run, "a long, b long")


def _texts(ids: DataFrame, reps: DataFrame, docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``(id, text)`` of the classes among ``ids(id)``: the text of one row of each."""
    # the ids grow with the corpus, so they are never broadcast
    wanted = cut(ids.distinct().hint("merge").join(reps.select("id", F.col("of").alias("_of"), F.col("mark").alias("_mark")), "id").withColumnRenamed("id", "_class"), "wanted")
    thin = possible(_own(docs, id_col, text_col), "mark", wanted, "_mark")
    found = thin.join(wanted.hint("merge"), (F.col("mark") == F.col("_mark")) & F.col("id").eqNullSafe(F.col("_of")))
    return found.select(F.col("_class").alias("id"), "text").dropDuplicates(["id"])


def _sets(texts: DataFrame, plan: MinHashPlan) -> DataFrame:
    """``(id, set)``: the sorted 64-bit hashes of all shingles of a text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketcher = Sketcher(plan)
        for batch in batches:
            sets = [sketcher.shingles(words_of(t)).view(np.int64) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.list_(pa.int64()))], ["id", "set"])

    return mapped(texts, run, "id long, set array<long>")


def _verify(pairs: DataFrame, reps: DataFrame, docs: DataFrame, plan: MinHashPlan, id_col: str, text_col: str) -> DataFrame:
    """Pairs whose full shingle sets reach the threshold, as edges ``(u, v)``."""
    percent, width = plan.threshold_percent, plan.width
    ends = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id")))
    texts = cut(_texts(ends, reps, docs, id_col, text_col), "pair-texts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple[int | None, set] = (None, set())
        for batch in batches:
            found = []
            for a, b, text_a, text_b in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held[0] != a:
                    held = (a, shingle_set(words_of(text_a), width))
                other = shingle_set(words_of(text_b), width)
                common = len(held[1] & other)
                if 100 * common >= percent * (len(held[1]) + len(other) - common):
                    found.append((a, b))
            u, v = zip(*found, strict=True) if found else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], ["u", "v"])

    one = texts.select(F.col("id").alias("a"), F.col("text").alias("text_a"))
    two = texts.select(F.col("id").alias("b"), F.col("text").alias("text_b"))
    return cut(mapped(pairs.join(one, "a").join(two, "b").select("a", "b", "text_a", "text_b"), run, "u long, v long"), "links")


def _open(pairs: DataFrame, parts: DataFrame) -> DataFrame:
    """Pairs whose ends lie in different components."""
    one, two = (parts.select(F.col("id").alias(x), F.col("component").alias("c_" + x)) for x in ("a", "b"))
    joined = pairs.join(one, "a", "left").join(two, "b", "left")
    return joined.where(F.coalesce("c_a", "a") != F.coalesce("c_b", "b")).select("a", "b")


def _fits(a: str, b: str, plan: MinHashPlan) -> str:
    """Set sizes that allow the threshold at all."""
    return f"100 * least({a}, {b}) >= {plan.threshold_percent} * greatest({a}, {b})"


def _classes(docs: DataFrame, plan: MinHashPlan, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Sketches, classes ``(words, class, least)`` and components ``(id, component)`` of classes."""
    table = cut(sketches(docs, plan, id_col, text_col), "sketches")
    # written, so that joins on a text that very many rows hold can be split
    classes = table.where("n > 0").groupBy("words").agg(F.min("id").alias("least"), F.first(F.struct("id", "mark", "n", "sig", "keys")).alias("one"))
    reps = cut(classes.select("words", "least", "one.*").withColumnRenamed("id", "of").withColumn("id", F.monotonically_increasing_id()), "classes")
    keyed = reps.select(F.explode("keys").alias("key"), "id", "n")
    shared = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("held")).where("held > 1")
    buckets = cut(keyed.join(shared, "key"), "buckets")
    # the text that others are copies of meets most of them, so the member with most company leads
    company = buckets.groupBy("id").agg(F.sum("held").alias("company"))
    leaders = buckets.select("key", "id", "n").join(company, "id").groupBy("key").agg(F.max(F.struct("company", (-F.col("id")).alias("order"), "id", "n")).alias("lead"))
    buckets = cut(buckets.select("key", "id", "n", "held").join(leaders, "key"), "led-buckets")
    star = buckets.where("id <> lead.id").where(_fits("n", "lead.n", plan))

    # each class meets the greatest of its leaders first
    ends = [F.least("lead.id", "id").alias("a"), F.greatest("lead.id", "id").alias("b")]
    first = star.groupBy("id").agg(F.max("lead").alias("lead")).select(*ends).distinct()
    first = cut(_prune(first, reps, plan), "first-pairs")
    links = _verify(first, reps, docs, plan, id_col, text_col)
    parts = cut(connected_components(links), "components")
    # then its other leaders, as far as they are not yet in its component
    rest = _open(star.select(*ends).distinct(), parts)
    rest = cut(_prune(rest, reps, plan), "star-pairs")
    links = cut(links.unionByName(_verify(rest, reps, docs, plan, id_col, text_col)), "star-links")
    parts = cut(connected_components(links), "components")

    members = buckets.select("key", "id", "n", "held").join(parts, "id", "left").withColumn("c", F.coalesce("component", "id")).drop("component")
    several = members.groupBy("key").agg(F.min("c").alias("low"), F.max("c").alias("high")).where("low <> high").select("key")
    mixed = cut(members.join(several, "key"), "mixed-buckets")
    sets = cut(_sets(_texts(mixed.select("id"), reps, docs, id_col, text_col), plan), "sets")
    across = cut(_across(mixed.join(reps.select("id", "sig"), "id").join(sets, "id"), plan), "cross-pairs")
    if not across.isEmpty():
        links = links.unionByName(_verify(across, reps, docs, plan, id_col, text_col))
        parts = cut(connected_components(links), "components")
    return table, reps.select("words", F.col("id").alias("class"), "least"), parts


def _placed(docs: DataFrame, plan: MinHashPlan, id_col: str, text_col: str) -> DataFrame:
    """``(id, mark, n_shingles, component, kept)``, one row per input row."""
    table, classes, parts = _classes(docs, plan, id_col, text_col)
    # the least id of a component; classes without a link stand for themselves
    joined = classes.join(parts.withColumnRenamed("id", "class"), "class", "left").withColumn("group", F.coalesce("component", "class"))
    least = joined.groupBy("group").agg(F.min("least").alias("top"))
    known = cut(joined.select("words", "group").join(least, "group").select("words", "top"), "class-components")
    out = table.select("id", "mark", "n", "words").join(known, "words", "left")
    component = F.when(F.col("n") > 0, F.col("top")).otherwise(F.col("id"))
    return out.select("id", "mark", F.col("n").alias("n_shingles"), component.alias("component"), F.col("id").eqNullSafe(component).alias("kept"))


def near_duplicates(docs: DataFrame, plan: MinHashPlan | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, n_shingles, component, kept)``, one row per input row.

    1. Texts of equal words form a class, known by a SHA-256 of its words.
    2. Classes that share a band key are candidates.  Each bucket is led by the
       member that meets most others in all buckets.  A class is compared with
       the greatest of its leaders first, and with the others only while they
       lie in another component: signature batches rule pairs out, full sets
       decide.
    3. In a bucket with members of different components, all pairs across
       components go through the same batches, block by block; the hashes of
       all shingles and then the full sets decide.  Together with 2 each pair that shares a band has been decided
       or lies within one component, so no link between components is lost,
       while a bucket of mutual copies costs its size and not its square.

    Texts without words have no shingles and stand alone.  ``component`` is the
    least id in it; null ids count for nothing there, and a component of null ids
    alone has a null one.  Rows that repeat an id are told apart by their texts.
    An empty table gives an empty result; further columns are not read.
    """
    return _placed(docs, plan or MinHashPlan(), id_col, text_col).drop("mark")


def near_dedup(docs: DataFrame, plan: MinHashPlan | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay: one document of each group, with all its columns.

    Rows of equal id and text stay or go together; a row with a null id stays if
    no row of its group has an id.  Columns may have any names.
    """
    stay = _placed(docs, plan or MinHashPlan(), id_col, text_col).where("kept").select("id", "mark").distinct()
    (of, mark), row = fresh(docs, 2), F.xxhash64(F.coalesce(docs[text_col], F.lit("")))
    stay = stay.toDF(of, mark)
    return docs.join(stay, docs[id_col].cast("long").eqNullSafe(stay[of]) & (row == stay[mark]), "left_semi")
