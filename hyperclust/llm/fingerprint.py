"""Document fingerprints by context-triggered piecewise hashing."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.ml.feature import Bucketizer
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperclust.llm.arrow import mapped

#: Fixed values of the method: the window of the rolling hash, the least block
#: size, the length of a signature and the alphabet of its characters.
WINDOW = 7
LEAST_BLOCK = 3
LENGTH = 64
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"

_SYMBOLS = np.frombuffer(ALPHABET.encode(), np.uint8)
_BASE = 0x9E3779B97F4A7C15  # odd, so it has an inverse modulo 2**64
_INVERSE = pow(_BASE, -1, 1 << 64)
_STRETCH = 1 << 18  # bytes hashed at a time: memory doesn't grow with a text
_MIX = np.uint64(0xFF51AFD7ED558CCD)
#: Stands for a null id in id order.
NO_ID = -(1 << 63)


def _powers(base: int) -> np.ndarray:
    out = np.full(_STRETCH + WINDOW, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


_UP, _DOWN = _powers(_BASE), _powers(_INVERSE)


def _scramble(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(33))
    x = x * _MIX
    return x ^ (x >> np.uint64(29))


def _triggers(data: np.ndarray, block: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ends of the chunks at ``block``, their rolling hashes, and prefix sums there and at the end.

    The prefix sum of byte times power gives both hashes: the one of the last
    seven bytes decides where a chunk ends, and the difference of two sums is
    the hash of the chunk between them.  Both are brought back to power 0, so
    they depend on the bytes and not on their place.
    """
    ends, rolls, sums = [], [], []
    total, lead, scale = 0, np.zeros(WINDOW, np.uint8), 1
    for at in range(0, len(data), _STRETCH):
        part = data[at : at + _STRETCH]
        n = len(part)
        local = np.zeros(n + WINDOW + 1, np.uint64)
        np.cumsum(np.concatenate((lead, part)).astype(np.uint64) * _UP[: n + WINDOW], out=local[1:])
        roll = _scramble((local[WINDOW + 1 :] - local[1 : n + 1]) * _DOWN[:n])
        hits = np.flatnonzero(roll % np.uint64(block) == np.uint64(block - 1))
        inner = (local[WINDOW + 1 :] - local[WINDOW]) * np.uint64(pow(_INVERSE, WINDOW, 1 << 64)) * np.uint64(scale)
        ends.append(hits + at + 1)
        rolls.append(roll[hits])
        sums.append(inner[hits] + np.uint64(total))
        total = (total + int(inner[-1])) % (1 << 64)
        lead = np.concatenate((lead, part))[-WINDOW:]
        scale = scale * pow(_BASE, n, 1 << 64) % (1 << 64)
    return np.concatenate(ends), np.concatenate(rolls), np.append(np.concatenate(sums), np.uint64(total))


def _lowered(exponents: np.ndarray) -> np.ndarray:
    """Inverse powers for places beyond one stretch too."""
    far, near = np.divmod(exponents, _STRETCH)
    out = _DOWN[near]
    if far.any():
        step = pow(_INVERSE, _STRETCH, 1 << 64)
        out = out * np.array([pow(step, int(f), 1 << 64) for f in far], np.uint64)
    return out


def _signature(ends: np.ndarray, sums: np.ndarray, size: int, limit: int) -> str:
    """One character a chunk; from the last allowed one on, all that is left is one chunk."""
    if len(ends) >= limit:
        ends, sums = ends[: limit - 1], np.append(sums[: limit - 1], sums[-1])
    starts = np.concatenate(([0], ends))
    if starts[-1] == size:
        starts, sums = starts[:-1], sums[:-1]
    before = np.concatenate((np.zeros(1, np.uint64), sums[: len(starts) - 1]))
    chunk = _scramble((sums[: len(starts)] - before) * _lowered(starts))
    return _SYMBOLS[(chunk >> np.uint64(58)).astype(np.int64)].tobytes().decode()


def fingerprint(text: str) -> str:
    """``block:signature:signature at twice the block``; an empty text gives ``3::``.

    The block size is the least that fits the length into one signature, halved
    while the signature has fewer than half its characters.
    """
    data = np.frombuffer(text.encode("utf-8"), np.uint8)
    size = len(data)
    if not size:
        return f"{LEAST_BLOCK}::"
    block = LEAST_BLOCK
    while block * LENGTH < size:
        block *= 2
    while True:
        fine = max(LEAST_BLOCK, block // 2)
        ends, rolls, sums = _triggers(data, fine)
        # a hash that triggers at twice a block triggers at the block
        for size_now in dict.fromkeys((block, fine)):
            at = rolls % np.uint64(size_now) == np.uint64(size_now - 1)
            if np.count_nonzero(at) + 1 >= LENGTH // 2 or size_now == LEAST_BLOCK:
                twice = rolls % np.uint64(2 * size_now) == np.uint64(2 * size_now - 1)
                one = _signature(ends[at], np.append(sums[:-1][at], sums[-1]), size, LENGTH)
                two = _signature(ends[twice], np.append(sums[:-1][twice], sums[-1]), size, LENGTH // 2)
                return f"{size_now}:{one}:{two}"
        block = max(LEAST_BLOCK, fine // 2)


def _runs(signature: Column, run: int) -> Column:
    return F.transform(F.sequence(F.lit(1), F.length(signature) - (run - 1)), lambda i: F.substring(signature, i, F.lit(run)))


def _alike(a: Column, b: Column, run: int) -> Column:
    """One less the edit distance over the greater length, or 0 without a common run of characters."""
    longest = F.greatest(F.length(a), F.length(b))
    enough = (F.length(a) >= run) & (F.length(b) >= run)
    shared = F.when(enough, F.arrays_overlap(_runs(a, run), _runs(b, run))).otherwise(F.lit(False))
    return F.when(a == b, F.when(longest > 0, 1.0).otherwise(0.0)).when(shared, 1.0 - F.levenshtein(a, b) / longest).otherwise(0.0)


def likeness(a: Column, b: Column, run: int = 4) -> Column:
    """Likeness of two fingerprints, 0 to 1, in JVM code.

    Signatures are compared at equal block sizes, which two texts share if
    their blocks are equal or one is twice the other; else they are unlike.
    Equal fingerprints give 1.
    """
    p, q = F.split(a, ":"), F.split(b, ":")
    block_p, block_q = p[0].cast("long"), q[0].cast("long")
    return (
        F.when(a == b, 1.0)
        .when(block_p == block_q, F.greatest(_alike(p[1], q[1], run), _alike(p[2], q[2], run)))
        .when(block_p == 2 * block_q, _alike(p[1], q[2], run))
        .when(block_q == 2 * block_p, _alike(p[2], q[1], run))
        .otherwise(0.0)
    )


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, fingerprint)``, one row per input row; null text counts as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = pa.array([fingerprint(t or "") for t in batch.column(1).to_pylist()], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), out], ["id", "fingerprint"])

    return mapped(docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")), run, "id long, fingerprint string")


def with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows dealt in blocks of neighbouring ids, each block followed by the first row after it.

    ``(block, ahead, id, text)``, sorted within partitions: in a block, the row
    after each row with ``ahead = 0`` is the next document in id order; after
    the last document comes the first.  Borders come from a range partitioning
    of the ids alone, and only the least id of each block passes the driver, a
    number of rows fixed by the number of partitions.  A null id counts as the
    least; rows of equal id follow each other by text.
    """
    spark = docs.sparkSession
    thin = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    parts = max(docs.rdd.getNumPartitions(), int(spark.conf.get("spark.sql.shuffle.partitions")))
    spread = thin.select("id").repartitionByRange(4 * parts, "id").groupBy(F.spark_partition_id().alias("part")).agg(F.min("id").alias("first"))
    cuts = sorted(float(r["first"]) for r in spread.collect())
    splits = [float("-inf"), *sorted(set(cuts[1:])), float("inf")]
    if len(splits) > 2:
        bucket = Bucketizer(splits=splits, inputCol="at", outputCol="bucket")
        placed = bucket.transform(thin.withColumn("at", F.col("id").cast("double"))).withColumn("block", F.col("bucket").cast("int"))
    else:
        placed = thin.withColumn("block", F.lit(0))
    placed = placed.select("block", F.lit(0).alias("ahead"), "id", "text")
    firsts = [(r["block"], r["first"]) for r in placed.groupBy("block").agg(F.min("id").alias("first")).orderBy("block").collect()]
    to = [(first, firsts[i - 1][0]) for i, (_, first) in enumerate(firsts)]
    lookahead = spark.createDataFrame(to, "first long, to int")
    ahead = placed.join(F.broadcast(lookahead), F.col("id") == F.col("first")).select(F.col("to").alias("block"), F.lit(1).alias("ahead"), "id", "text")
    return placed.unionAll(ahead).repartition(parts, "block").sortWithinPartitions("block", "ahead", "id", "text")


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every document, of its edited text and of the next document.

    ``(id, n_chars, edited_sha256, fingerprint, edited_fingerprint,
    next_fingerprint)``.  The edited text has its last floor(n/2) code points
    replaced by the first as many, or all, of the next document.  Rows with a
    null id are fingerprinted too, before all others.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = None
        for batch in batches:
            rows = []
            for block, ahead, id_, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if last and last[0] == block and last[1] == 1:
                    continue  # the row ahead repeats
                own = fingerprint(text)
                if last and last[0] == block:
                    half = len(last[3]) // 2
                    edited = last[3][: len(last[3]) - half] + text[:half]
                    sha = hashlib.sha256(edited.encode("utf-8")).hexdigest()
                    rows.append((last[2], len(last[3]), sha, last[4], last[4] if edited == last[3] else fingerprint(edited), own))
                last = (block, ahead, id_, text, own)
            columns = list(zip(*rows, strict=True)) or [[]] * 6
            types = [pa.int64(), pa.int64(), *[pa.string()] * 4]
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, t) for c, t in zip(columns, types, strict=True)],
                ["id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "next_fingerprint"],
            )

    schema = "id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, next_fingerprint string"
    out = mapped(with_next(docs, id_col, text_col), run, schema)
    return out.withColumn("id", F.nullif("id", F.lit(NO_ID)))
