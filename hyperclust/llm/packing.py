"""Packing token streams into fixed windows: concatenate and cut."""

from __future__ import annotations

import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from hyperclust.llm.arrow import mapped
from hyperclust.llm.bpe import byte_symbols
from hyperclust.plans.materialize import cut

#: Up to U+012F, lower-casing and classes need no table and no normal form has
#: to be made; a text with any other character goes to the library as it is.
_BEYOND = re.compile("[^\x00-\u012f]")
_LETTERS = "a-zªµºß-öø-ÿĀ-į"
_NUMBERS = "0-9²³¹¼-¾"
_WORDS = re.compile(f"[{_LETTERS}]+|'(?:s|t|re|ve|m|ll|d)|[{_NUMBERS}]|[^ \t-\r\x85\xa0{_LETTERS}{_NUMBERS}]+")
#: Words remembered during a task before the memory is emptied, about 200 bytes each, and their greatest length.
_REMEMBERED, _REMEMBERED_LENGTH = 150_000, 40


def _plain(text: str) -> bool:
    if "<|" in text:
        return False
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return not _BEYOND.search(text)
    return True


class WordBpe:
    """Ids of whole texts under a lower-casing word BPE vocabulary file.

    A text of plain characters is split into words, and the library's model
    encodes each word that was not met before.  Any other text, and any text
    that may hold a special token, is encoded by the library in one call.
    """

    def __init__(self, path: str) -> None:
        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        self.model = self.library.model
        self.symbols = byte_symbols()
        self.known: dict[str, bytes] = {}

    def word(self, word: str) -> bytes:
        """Little-endian unsigned 32-bit ids of one word."""
        tokens = self.model.tokenize("".join(map(self.symbols.__getitem__, word.encode("utf-8"))))
        return array("I", [t.id for t in tokens]).tobytes()

    def encode(self, text: str) -> bytes:
        """Little-endian unsigned 32-bit ids of a whole text."""
        if not _plain(text):
            return np.asarray(self.library.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
        words, known = _WORDS.findall(text.lower()), self.known
        try:
            return b"".join(map(known.__getitem__, words))
        except KeyError:
            new = {w: self.word(w) for w in set(words).difference(known)}
        ids = b"".join([known[w] if w in known else new[w] for w in words])
        if len(known) + len(new) > _REMEMBERED:
            known.clear()
        known.update((w, x) for w, x in new.items() if len(w) <= _REMEMBERED_LENGTH)
        return ids


_LOADED: dict[str, WordBpe] = {}


def loaded(path: str) -> WordBpe:
    if path not in _LOADED:
        _LOADED[path] = WordBpe(path)
    return _LOADED[path]


def token_runs(docs: DataFrame, path: str, end_id: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """First pass: ``(id, part, start, n, ids)``.

    ``part`` is the partition a document was read in, ``start`` the number of
    ids before it there, ``ids`` its ids and the end id as 32-bit integers.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, end, at, part = loaded(path), array("I", [end_id]).tobytes(), 0, TaskContext.get().partitionId()
        for batch in batches:
            ids = [bpe.encode(t or "") + end for t in batch.column(1).to_pylist()]
            n = np.fromiter((len(x) // 4 for x in ids), np.int64, len(ids))
            starts = at + np.cumsum(n) - n
            at += int(n.sum())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(np.full(len(ids), part, np.int32)), pa.array(starts), pa.array(n), pa.array(ids, pa.binary())],
                ["id", "part", "start", "n", "ids"],
            )
        bpe.known.clear()  # the worker goes on to other tasks

    thin = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return mapped(thin, run, "id long, part int, start long, n long, ids binary")


def pack(
    docs: DataFrame, path: str, window: int = 4096, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """Boundary records of all documents laid end to end and cut every ``window`` ids.

    ``(id, start, length, ids, doc_tokens, sequence_id, offset)``, one row per
    piece.  The first pass tokenises once and writes the ids with their place in
    their partition; the prefix sum over partition totals (one row a partition)
    then gives every document its global offset.  Null and empty texts hold the
    end id alone.  Repeated rows are packed one by one, null ids as well; only
    the last sequence is short.  An empty table gives an empty result.
    """
    runs = cut(token_runs(docs, path, end_id, id_col, text_col), "token-runs")
    totals = runs.groupBy(F.col("part").alias("p")).agg(F.sum("n").alias("held"))
    before = Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)
    bases = totals.select("p", F.coalesce(F.sum("held").over(before), F.lit(0)).alias("base"))
    # one row of two numbers per partition of the input: small at any size of the data
    placed = runs.join(F.broadcast(bases), F.col("part") == F.col("p")).withColumn("at", F.col("base") + F.col("start"))
    pieces = placed.withColumn("sequence_id", F.explode(F.expr(f"sequence(at div {window}, (at + n - 1) div {window})")))
    pieces = pieces.withColumn("from", F.greatest(F.col("sequence_id") * window - F.col("at"), F.lit(0))).withColumn(
        "length", F.least((F.col("sequence_id") + 1) * window - F.col("at"), F.col("n")) - F.col("from")
    )
    return pieces.select(
        "id", F.col("from").alias("start"), "length",
        F.expr("substring(ids, cast(4 * from + 1 as int), cast(4 * length as int))").alias("ids"),
        F.col("n").alias("doc_tokens"), "sequence_id", (F.col("at") + F.col("from") - F.col("sequence_id") * window).alias("offset"),
    )
