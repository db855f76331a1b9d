"""Functions for SQL users: simplex projection, merge score, pairs of an edge."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def vec_add(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def vec_scale(a: Column, s: Column | float) -> Column:
    return F.transform(a, lambda x: x * s)


def vec_dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)


def vec_norm(a: Column) -> Column:
    return F.sqrt(vec_dot(a, a))


def vec_normalize(a: Column) -> Column:
    norm = vec_norm(a)
    return F.transform(a, lambda x: F.when(norm > 0, x / norm).otherwise(x))


def vec_outer(a: Column, b: Column) -> Column:
    return F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: x * y)))


def vec_argmax(a: Column) -> Column:
    return (F.array_position(a, F.array_max(a)) - 1).cast("int")


def project_simplex(x: np.ndarray) -> np.ndarray:
    """Nearest point with nonnegative entries that add up to 1."""
    u = np.sort(x)[::-1]
    over = (np.cumsum(u) - 1) / np.arange(1, len(u) + 1)
    return np.maximum(x - over[np.flatnonzero(u > over)[-1]], 0.0)


def register(spark: SparkSession) -> None:
    """Register ``simplex_project``, ``merge_score`` and the table function ``pairs_of_edge``."""

    @F.pandas_udf("array<double>")
    def simplex_project(rows: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for batch in rows:
            yield batch.map(lambda r: project_simplex(np.asarray(r, float)).tolist())

    @F.pandas_udf("double")
    def merge_score(w: pd.Series, a: pd.Series, b: pd.Series) -> pd.Series:
        return w * (1 / a + 1 / b)

    @F.udtf(returnType="i long, j long")
    class PairsOfEdge:
        def eval(self, members: list[int]):
            ids = sorted(set(members))
            for n, i in enumerate(ids):
                for j in ids[n + 1 :]:
                    yield i, j

    spark.udf.register("simplex_project", simplex_project)
    spark.udf.register("merge_score", merge_score)
    spark.udtf.register("pairs_of_edge", PairsOfEdge)
