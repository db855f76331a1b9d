"""Readers of the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One table of a scale-factor folder, through Spark's reader only."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
