"""Cutting lineage with tables in the shared checkpoint folder.

Iterative methods and operators that use an intermediate result more than once
write it as Parquet below ``spark.checkpoint.dir``.  Every executor reads that
folder, so a lost executor costs a retry of its tasks and nothing else.
"""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

SETTING = "spark.checkpoint.dir"
_MADE: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder shared by driver and executors.

    The session's ``spark.checkpoint.dir`` wins, then a folder set by
    ``setCheckpointDir``.  Only a local master, whose driver is its only
    executor, gets a temporary folder; a cluster without the setting is an error.
    """
    if named := spark.conf.get(SETTING, None):
        return named.rstrip("/")
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError(f"set {SETTING} to a folder that driver and executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="hyperclust-"))
    return sc.getCheckpointDir().rstrip("/")


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once below the shared folder and return the table read back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _MADE.append(path)
    return spark.read.schema(df.schema).parquet(path)


def free(spark: SparkSession) -> None:
    """Let the driver drop shuffles that no plan needs any more, and so their files on the executors.

    Spark removes the files of a shuffle once the driver's garbage collector has
    met its plan; a job of many written steps would hold those of all of them.
    """
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def made() -> list[str]:
    """Paths of the tables written so far by this driver, in order."""
    return list(_MADE)


def remove(spark: SparkSession, paths: list[str], but: DataFrame | None = None) -> None:
    """Delete tables that no result needs any more, except those ``but`` reads from."""
    needed = but.inputFiles() if but is not None else []
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    for path in paths:
        if not any(path.rsplit("/", 1)[-1] in name for name in needed):
            target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(conf).delete(target, True)
            _MADE.remove(path)
