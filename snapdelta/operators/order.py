"""Positions and running sums over large tables: in levels, so that no task sorts a whole table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

BLOCK_BITS = 14


def running(df: DataFrame, key: str, amount: Column, name: str, by: tuple[str, ...] = (), levels: int = 2) -> DataFrame:
    """Add ``name``: the sum of ``amount`` over the rows before this one in the order of the integer ``key`` (unique).

    Keys are cut into blocks of 2**14, blocks into blocks of 2**14 again, ``levels`` times: with two levels the last
    window, over the sums of the largest blocks, has one row for 2**28 key values.
    """
    start = Window.unboundedPreceding
    if levels == 0:
        upto = Window.partitionBy(*(by or (F.lit(0),))).orderBy(key).rowsBetween(start, 0)
        return df.withColumn(name, F.sum(amount.cast("long")).over(upto) - amount.cast("long"))
    block, mass, base, own = (f"__{c}{levels}" for c in ("block", "mass", "base", "own"))
    rows = df.withColumn(block, F.shiftright(F.col(key).cast("long"), BLOCK_BITS)).withColumn(mass, amount.cast("long"))
    sums = rows.groupBy(*by, block).agg(F.sum(mass).alias("__m"))
    sums = running(sums, block, F.col("__m"), base, by, levels - 1).drop("__m")
    inside = Window.partitionBy(*by, block).orderBy(key).rowsBetween(start, 0)
    rows = rows.withColumn(own, F.sum(mass).over(inside) - F.col(mass)).join(sums, [*by, block])
    return rows.withColumn(name, F.col(base) + F.col(own)).drop(block, mass, own, base)


def numbered(df: DataFrame, key: str, name: str = "pos", by: tuple[str, ...] = ()) -> DataFrame:
    """Add ``name``: the row's number, from 0, in the order of the integer ``key`` (unique)."""
    return running(df, key, F.lit(1), name, by)
