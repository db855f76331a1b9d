"""Names that clash with none, and a cheap test before a shuffle."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fresh(df: DataFrame, n: int) -> list[str]:
    """``n`` column names that ``df`` doesn't have, in any case."""
    taken = {c.lower() for c in df.columns}
    return [c for c in (f"_{i}" for i in range(len(taken) + n)) if c not in taken][:n]


def slots(id_: Column) -> Column:
    """Place of an id among 2**26 bits."""
    return F.pmod(F.xxhash64(id_), F.lit(1 << 26))


def possible(df: DataFrame, id_col: str, wanted: DataFrame, wanted_col: str) -> DataFrame:
    """Rows of ``df`` whose id may be among ``wanted``: a cheap test before a shuffle.

    The wanted ids set bits of a map of 2**26 bits, at most 2048 rows of 4 KB,
    which is all that is broadcast at any size.  Ids that share a bit pass too,
    so an exact join has to follow; with very many wanted ids all rows pass.
    """
    at = slots(F.col(wanted_col))
    bits = wanted.select((at / 32768).cast("int").alias("_part"), F.pmod(at, F.lit(32768)).alias("_bit"))
    bits = bits.groupBy("_part").agg(F.bitmap_construct_agg("_bit").alias("_bits"))
    place = slots(F.col(id_col))
    marked = df.withColumns({"_slot": F.pmod(place, F.lit(32768)), "_of": (place / 32768).cast("int")}).join(F.broadcast(bits), F.col("_of") == F.col("_part"))
    byte = F.conv(F.hex(F.expr("substring(_bits, cast(_slot div 8 as int) + 1, 1)")), 16, 10).cast("int")
    return marked.withColumn("_byte", byte).where("shiftright(_byte, cast(_slot % 8 as int)) & 1 = 1").select(*df.columns)
