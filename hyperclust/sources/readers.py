"""Readers and writers of hypergraphs and views."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from hyperclust.hypergraph import Hypergraph

INCIDENCE = "e long, v long"


def read_incidence(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = INCIDENCE, **options) -> DataFrame:
    """(edge, node) rows from Parquet, ORC, CSV or JSON; the schema is given, never guessed."""
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def read_edge_lines(spark: SparkSession, path: str, sep: str = r"\s+") -> DataFrame:
    """One edge a line, its members divided by ``sep``; the edge's id is a hash of file and line."""
    lines = spark.read.text(path).where("trim(value) <> ''")
    keyed = lines.select(F.xxhash64(F.col("_metadata.file_path"), F.monotonically_increasing_id()).alias("e"), F.split(F.trim("value"), sep).alias("m"))
    return keyed.select("e", F.explode("m").alias("v")).select("e", F.col("v").cast("long").alias("v"))


def read_coordinate(spark: SparkSession, path: str) -> DataFrame:
    """``(i, j, w)`` from coordinate text: comment lines start with %, the first other line holds the sizes."""
    lines = spark.read.text(path).where("value not like '\\%%' and trim(value) <> ''")
    parts = lines.select(F.split(F.trim("value"), r"\s+").alias("p"), F.monotonically_increasing_id().alias("n"))
    first = parts.agg(F.min("n").alias("n")).first()["n"]
    return parts.where(F.col("n") != first).select(F.col("p")[0].cast("long").alias("i"), F.col("p")[1].cast("long").alias("j"), F.coalesce(F.get("p", F.lit(2)).cast("double"), F.lit(1.0)).alias("w"))


def read_libsvm(spark: SparkSession, path: str) -> DataFrame:
    """``(v, feature, x)`` from rows of ``label index:value ...``, as Spark's own format reads them."""
    from pyspark.ml.functions import vector_to_array

    rows = spark.read.format("libsvm").load(path).select(F.monotonically_increasing_id().alias("v"), vector_to_array("features").alias("a"))
    return rows.select("v", F.posexplode("a").alias("feature", "x")).where("x <> 0").select("v", F.col("feature").cast("long"), "x")


def save_hypergraph(hg: Hypergraph, path: str) -> None:
    hg.incidence.write.parquet(f"{path}/incidence")
    hg.edges.write.parquet(f"{path}/edges")
    hg.vertices.write.parquet(f"{path}/vertices")


def load_hypergraph(spark: SparkSession, path: str) -> Hypergraph:
    return Hypergraph(*(spark.read.parquet(f"{path}/{t}") for t in ("incidence", "edges", "vertices")))


def save_bucketed(hg: Hypergraph, table: str, buckets: int) -> None:
    """The incidences as a table bucketed by edge, so that joins on edges need no exchange."""
    hg.incidence.write.bucketBy(buckets, "e").sortBy("e").saveAsTable(table)


def register_views(spark: SparkSession, hg: Hypergraph, prefix: str = "hg") -> None:
    """Temporary views of the three tables for SQL."""
    for name, table in (("incidence", hg.incidence), ("edges", hg.edges), ("vertices", hg.vertices)):
        table.createOrReplaceTempView(f"{prefix}_{name}")


class _Range(InputPartition):
    def __init__(self, start: int, stop: int) -> None:
        self.start, self.stop = start, stop


class _PlantedReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.n, self.m, self.k = (int(options.get(name, default)) for name, default in (("n", 1000), ("m", 1000), ("k", 4)))
        self.seed, self.parts = int(options.get("seed", 0)), int(options.get("partitions", 4))

    def partitions(self) -> list[InputPartition]:
        step = -(-self.m // self.parts)
        return [_Range(a, min(a + step, self.m)) for a in range(0, self.m, step)]

    def read(self, partition: _Range) -> Iterator[tuple]:
        import random

        for e in range(partition.start, partition.stop):
            draw = random.Random(f"{self.seed}:{e}")
            size, own, c = draw.randint(2, 10), draw.random() < 0.6, draw.randrange(self.k)
            low, high = (self.n * c // self.k, self.n * (c + 1) // self.k) if own else (0, self.n)
            for v in {draw.randrange(low, high) for _ in range(size)}:
                yield e, v


class PlantedDataSource(DataSource):
    """``spark.read.format("planted_edges")``: planted incidences, made edge by edge in ranges of ids."""

    @classmethod
    def name(cls) -> str:
        return "planted_edges"

    def schema(self) -> str:
        return INCIDENCE

    def reader(self, schema) -> DataSourceReader:
        return _PlantedReader(self.options)
