"""Quality by votes of nearest labelled neighbours in a latent semantic space."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from operator import eq
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperclust.llm.arrow import mapped
from hyperclust.llm.labelled import labelled_sample

#: Buckets of hashed terms: the first half for the form of words, the second for words themselves.
BUCKETS = 4096
_HALF = BUCKETS // 2
#: Weight of a word against that of a shape: words are many and each is rare.
_WORD_SHARE = 0.25
_CLASSES = bytes(
    b if b in b" \t\n\r\x0b\x0c" else ord("9") if 48 <= b < 58 else ord("A") if 65 <= b < 91 else ord("a") if 97 <= b < 123 or b >= 128 else b
    for b in range(256)
)
_RUNS = re.compile(rb"([aA9.!?,#$%&*|=_-])\1+")
_BLOCK = 256


def term_counts(text: str) -> dict[int, float]:
    """Hashed terms of a whole text and their weights.

    Terms are the words themselves in lower case, their shapes (classes of their
    characters, runs drawn together), pairs of neighbouring shapes, how often a
    word follows itself in twentieths of the text, and the number of binary
    digits of the text's length in words.  Shapes count whole, at any length.
    """
    data = text.encode("utf-8")
    shapes = _RUNS.sub(rb"\1", data.translate(_CLASSES)).split()
    words = data.lower().split()
    counts: dict[int, float] = {}
    for word, n in Counter(words).items():
        at = _HALF + crc32(word) % _HALF
        counts[at] = counts.get(at, 0) + _WORD_SHARE * n
    for shape, n in Counter(shapes).items():
        at = crc32(b"s" + shape) % _HALF
        counts[at] = counts.get(at, 0) + n
    for (a, b), n in Counter(zip(shapes, shapes[1:], strict=False)).items():
        at = crc32(b"p" + a + b" " + b) % _HALF
        counts[at] = counts.get(at, 0) + n
    repeats = sum(map(eq, words, words[1:]))
    share = 20 * repeats // len(words) if repeats >= 3 else 0  # a doubled word or two is no junk
    for level in range(1, share + 1):
        counts[crc32(b"r%d" % level) % _HALF] = len(words)
    counts[crc32(b"n%d" % len(words).bit_length()) % _HALF] = max(1, len(words)) * 0.25
    return counts


def _rows(texts: list[str], idf: np.ndarray | None = None) -> np.ndarray:
    """Weighted term vectors of unit length, one row per text."""
    out = np.zeros((len(texts), BUCKETS), np.float32)
    for row, text in zip(out, texts, strict=True):
        counts = term_counts(text)
        if text:
            row[list(counts)] = list(counts.values())
            row /= max(1e-9, row.sum())
    np.sqrt(out, out=out)
    if idf is not None:
        out *= idf
        out /= np.maximum(np.linalg.norm(out, axis=1, keepdims=True), 1e-9)
    return out


@dataclass
class NeighbourVote:
    """Labelled vectors in the latent space, and all that turns a text into one."""

    idf: np.ndarray
    axes: np.ndarray
    vectors: np.ndarray
    labels: np.ndarray
    neighbours: int
    prior: float

    def embed(self, texts: list[str]) -> np.ndarray:
        z = _rows(texts, self.idf) @ self.axes
        return z / np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-9)

    def score(self, texts: list[str]) -> np.ndarray:
        """Similarity-weighted share of label 1 among the nearest labelled vectors.

        All cosines are computed, in blocks.  The votes of one pseudo-neighbour
        with the overall share are added, so a text without terms gets that share.
        """
        if not len(self.labels):
            return np.full(len(texts), self.prior)
        out = np.empty(len(texts))
        k = min(self.neighbours, len(self.labels))
        for at in range(0, len(texts), _BLOCK):
            block = texts[at : at + _BLOCK]
            cosines = self.embed(block) @ self.vectors.T
            near = np.argpartition(cosines, -k, axis=1)[:, -k:] if k < cosines.shape[1] else np.tile(np.arange(k), (len(block), 1))
            weight = np.maximum(np.take_along_axis(cosines, near, 1), 0.0) ** 8
            votes = (weight * self.labels[near]).sum(1)
            out[at : at + _BLOCK] = (votes + 0.1 * self.prior) / (weight.sum(1) + 0.1)
        return np.clip(out, 0.0, 1.0)


def fit_vectors(texts: list[str], labels: np.ndarray, rank: int, neighbours: int, seed: int) -> NeighbourVote:
    """Latent axes by a randomised truncated SVD of the sample's weighted terms."""
    if not texts:
        empty = np.zeros((0, 1), np.float32)
        return NeighbourVote(np.ones(BUCKETS, np.float32), np.zeros((BUCKETS, 1), np.float32), empty, np.zeros(0), neighbours, 0.5)
    raw = _rows(texts)
    idf = np.log((1 + len(texts)) / (1 + (raw > 0).sum(0))).astype(np.float32) + 0.5
    x = raw * idf
    x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
    width = min(rank + 16, *x.shape)
    draw = np.random.default_rng(seed).standard_normal((x.shape[1], width)).astype(np.float32)
    basis = np.linalg.qr(x @ draw)[0]
    for _ in range(2):
        basis = np.linalg.qr(x @ (x.T @ basis))[0]
    axes = np.linalg.svd(basis.T @ x, full_matrices=False)[2][:rank].T.astype(np.float32)
    z = x @ axes
    z /= np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-9)
    return NeighbourVote(idf, axes, z, labels.astype(np.float64), neighbours, float(labels.mean()))


def fit_quality(
    docs: DataFrame, labels: DataFrame, use: Column | None = None, bound: int = 4000, rank: int = 48, neighbours: int = 15, seed: int = 5,
    label: str = "quality", id_col: str = "doc_id", text_col: str = "text",
) -> NeighbourVote:
    """Fit on at most ``bound`` labelled rows: the size of all that is gathered and broadcast later.

    A null text counts as empty.  Labels without a value or an id are not used;
    an id with several labels counts once, with the greater one; rows that
    repeat an id all count.  Without any labelled row each score is a half.
    """
    sample = labelled_sample(docs, labels, label, bound, use, id_col, text_col).toPandas().sort_values(["_id", "text"], na_position="first")
    return fit_vectors([t or "" for t in sample["text"]], sample["label"].to_numpy(np.float64), rank, neighbours, seed)


def score_documents(docs: DataFrame, model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, score)`` of every whole text, one row per input row; null counts as empty."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = shared.value.score([t or "" for t in batch.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], ["id", "score"])

    return mapped(docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")), run, "id long, score double")


def filter_documents(docs: DataFrame, model, least: float, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose text scores ``least`` or more, with all their columns."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = shared.value.score([t or "" for t in batch.column(at).to_pylist()])
            yield batch.filter(pa.array(scores >= least))

    return mapped(docs, run, docs.schema)
