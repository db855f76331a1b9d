"""Toxicity by a factorization machine over hashed terms."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperclust.llm.arrow import mapped
from hyperclust.llm.labelled import labelled_sample

BUCKETS = 1 << 20
_WORD = re.compile(r"\w+")
_STEMS = (4, 5, 6)
#: Words remembered during a task before the memory is emptied: about 150 bytes each.
_REMEMBERED = 150_000


def word_terms(word: str) -> list[int]:
    """Hashed terms of a word: itself and its stems."""
    terms = [crc32(b"w" + word.encode("utf-8")) % BUCKETS]
    terms += [crc32(b"%d" % n + word[:n].encode("utf-8")) % BUCKETS for n in _STEMS if len(word) >= n]
    return terms


def words_of(text: str) -> set[str]:
    return set(_WORD.findall(text.lower()))


@dataclass
class FactorizationMachine:
    """Weights, and factors whose inner products weigh pairs of terms, of the kept buckets."""

    columns: dict[int, int]
    bias: float
    weights: np.ndarray
    factors: np.ndarray
    seen: set[str] = field(default_factory=set)
    telling: dict[str, tuple[int, ...]] = field(default_factory=dict)

    def active(self, text: str) -> list[int]:
        """Columns of the kept terms in a text."""
        words = words_of(text)
        new = words - self.seen
        if new:
            if len(self.seen) > _REMEMBERED:
                self.forget()
                new = words
            for word in new:
                if found := tuple(self.columns[t] for t in word_terms(word) if t in self.columns):
                    self.telling[word] = found
            self.seen |= new
        return sorted({c for word in words & self.telling.keys() for c in self.telling[word]})

    def score(self, texts: list[str]) -> np.ndarray:
        out = np.empty(len(texts))
        for i, text in enumerate(texts):
            on = self.active(text)
            v = self.factors[on]
            pairs = 0.5 * float((v.sum(0) ** 2 - (v**2).sum(0)).sum())
            out[i] = self.bias + float(self.weights[on].sum()) + pairs
        return 1.0 / (1.0 + np.exp(-np.clip(out, -30, 30)))

    def forget(self) -> None:
        """Drop the words met so far."""
        self.seen.clear()
        self.telling.clear()

    def __getstate__(self) -> dict:
        return self.__dict__ | {"seen": set(), "telling": {}}


def _kept_buckets(docs: list[np.ndarray], y: np.ndarray, keep: int) -> np.ndarray:
    """Buckets whose presence tells most about the label, by the G statistic."""
    with_, of = np.zeros((2, BUCKETS), np.float64), np.array([np.sum(y == 0), np.sum(y == 1)], np.float64)
    for terms, label in zip(docs, y, strict=True):
        with_[int(label), terms] += 1
    n, share = with_.sum(0), of / of.sum()
    gain = np.zeros(BUCKETS)
    for c in (0, 1):
        there, away = with_[c], of[c] - with_[c]
        rest = of.sum() - n
        gain += np.where(there > 0, there * np.log(np.maximum(there, 1e-9) / np.maximum(n * share[c], 1e-9)), 0)
        gain += np.where(away > 0, away * np.log(np.maximum(away, 1e-9) / np.maximum(rest * share[c], 1e-9)), 0)
    order = np.lexsort((np.arange(BUCKETS), -gain))[:keep]
    return order[(gain[order] > 4) & (n[order] >= 3)]


def fit_terms(texts: list[str], y: np.ndarray, keep: int = 512, rank: int = 6, steps: int = 200, seed: int = 3) -> FactorizationMachine:
    """Fit by full-batch gradient steps on the logistic loss."""
    share = float(np.clip(y.mean(), 1e-3, 1 - 1e-3)) if len(y) else 0.05
    bias = float(np.log(share / (1 - share)))
    hashed = [np.unique(np.fromiter((t for w in words_of(x) for t in word_terms(w)), np.int64)) for x in texts]
    if len(y) == 0 or y.min() == y.max():
        return FactorizationMachine({}, bias, np.zeros(0), np.zeros((0, rank)))
    kept = _kept_buckets(hashed, y, keep)
    columns = {int(b): i for i, b in enumerate(kept)}
    x = np.zeros((len(texts), len(kept)), np.float32)
    for row, terms in zip(x, hashed, strict=True):
        row[[columns[t] for t in np.intersect1d(terms, kept).tolist()]] = 1.0
    draw = np.random.default_rng(seed)
    theta = {"b": np.array([bias], np.float32), "w": np.zeros(len(kept), np.float32), "v": (0.05 * draw.standard_normal((len(kept), rank))).astype(np.float32)}
    first, second = ({k: np.zeros_like(p) for k, p in theta.items()} for _ in range(2))
    for step in range(1, steps + 1):
        xv = x @ theta["v"]
        z = theta["b"] + x @ theta["w"] + 0.5 * ((xv**2).sum(1) - x @ (theta["v"] ** 2).sum(1))
        error = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y).astype(np.float32) / len(y)
        # a 0/1 row makes the square of an entry the entry itself
        grad = {"b": error.sum(keepdims=True), "w": x.T @ error, "v": x.T @ (error[:, None] * xv) - theta["v"] * (x.T @ error)[:, None]}
        for k in theta:
            g = grad[k] + (0 if k == "b" else 1e-4 * theta[k])
            first[k] = 0.9 * first[k] + 0.1 * g
            second[k] = 0.999 * second[k] + 0.001 * g * g
            theta[k] = theta[k] - 0.05 * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
    return FactorizationMachine(columns, float(theta["b"][0]), theta["w"].astype(np.float64), theta["v"].astype(np.float64))


def fit_toxicity(
    docs: DataFrame, labels: DataFrame, use: Column | None = None, bound: int = 8000, keep: int = 512, rank: int = 6, seed: int = 3,
    label: str = "toxic", id_col: str = "doc_id", text_col: str = "text",
) -> FactorizationMachine:
    """Fit on at most ``bound`` labelled rows; the model has at most ``keep`` terms.

    A null text counts as empty.  Labels without a value or an id are not used;
    an id with several labels counts once, with the greater one; rows that
    repeat an id all count.  Terms that tell equally much are taken by number.
    Without any labelled row the score is a share of 0.05.
    """
    sample = labelled_sample(docs, labels, label, bound, use, id_col, text_col).toPandas().sort_values(["_id", "text"], na_position="first")
    return fit_terms([t or "" for t in sample["text"]], sample["label"].to_numpy(np.float64), keep, rank, seed=seed)


def score_documents(docs: DataFrame, model: FactorizationMachine, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(id, score)`` of every whole text, one row per input row; null counts as empty."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = shared.value.score([t or "" for t in batch.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], ["id", "score"])
        shared.value.forget()  # the worker goes on to other tasks

    return mapped(docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")), run, "id long, score double")
