"""Arrow batches of a bounded number of rows for the Python workers."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame

_SETTING = "spark.sql.execution.arrow.maxRecordsPerBatch"
#: Rows of a batch: texts are whole, so a batch of many rows would be large.
ROWS = 1024


def mapped(df: DataFrame, run: Callable, schema: object) -> DataFrame:
    """``df.mapInArrow(run, schema)`` with at most ``ROWS`` rows a batch.

    The setting belongs to the running session; a lower one is left as it is.
    """
    conf = df.sparkSession.conf
    if not 0 < int(conf.get(_SETTING, "10000")) <= ROWS:
        conf.set(_SETTING, str(ROWS))
    return df.mapInArrow(run, schema)
