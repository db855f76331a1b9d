"""A corpus pipeline: quality, lines, near-duplicates, repeated passages, packing.

Each stage takes ``(spark, docs, sf_dir)`` and works on all that the one before
kept; between stages the documents are written as Parquet and read again.
"""

from __future__ import annotations

import functools
from collections.abc import Callable

from hyperclust import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hyperclust.llm.labelled import fold
from hyperclust.llm.line_dedup import LinePlan, line_dedup
from hyperclust.llm.near_dedup import near_dedup
from hyperclust.llm.packing import pack
from hyperclust.llm.quality import filter_documents, fit_quality
from hyperclust.llm.substring_dedup import substring_dedup
from hyperclust.plans.materialize import cut, made, remove
from hyperclust.sources.tables import load

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
_LEFT: list[str] = []


def _stage(run_stage: Stage) -> Stage:
    """Drop the intermediate tables of the stage before.

    What that stage gave has been written by now: its documents are read from
    there, so its own tables are needed no longer and the disk holds those of
    one stage at a time.
    """

    @functools.wraps(run_stage)
    def started(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        remove(spark, _LEFT, but=docs)
        _LEFT.clear()
        before = set(made())
        out = run_stage(spark, docs, sf_dir)
        _LEFT.extend(p for p in made() if p not in before)
        return out

    return started


@_stage
def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score of label 1 is a half or more; labels of two folds of three are learnt from."""
    model = fit_quality(docs, load(spark, sf_dir, "labels"), use=fold("doc_id", 3) != 1)
    return filter_documents(docs, model, least=0.5)


@_stage
def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, their texts without lines that an earlier document has in like form."""
    return line_dedup(docs, LinePlan(short_copies=True))


@_stage
def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates."""
    return near_dedup(docs)


@_stage
def drop_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, their texts without passages of 35 words that occur elsewhere."""
    return substring_dedup(docs)


@_stage
def pack_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences of 4096 tokens."""
    pieces = pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), window=4096, end_id=2)
    return pieces.select(
        F.col("id").alias("doc_id"), "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset"
    )


STAGES = [
    ("quality_classifier", keep_good),
    ("line_dedup", drop_lines),
    ("near_dedup", drop_near_copies),
    ("substring_dedup", drop_passages),
    ("packing", pack_tokens),
]

#: Edit similarity, votes of neighbours and tokenisation have no SQL; the tests hold the run against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, written = load(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        docs, last = cut(stage(spark, docs, sf_dir), name), written
        written = made()[-1]
        if last:
            remove(spark, [last])
    return STAGES[-1][1](spark, docs, sf_dir)
