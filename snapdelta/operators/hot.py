"""Lookups whose frequent keys do not gather in one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: a key is hot if it has more than one row in so many; so there are fewer hot keys than this
HOT_SHARE = 1000


def lookup(rows: DataFrame, side: DataFrame, keys: list[str], value: str, spread_by: Column) -> DataFrame:
    """``rows`` with ``value`` from ``side`` (keys, value, __n), which holds each key once and how many of ``rows`` have it.

    Hot keys find their value in a broadcast table of fewer than ``HOT_SHARE`` rows and are spread over the shuffled join by
    ``spread_by``; all other keys join by shuffling.
    """
    total = side.agg(F.sum("__n").alias("__total"))  # one row
    hot = side.join(F.broadcast(total)).filter(F.col("__n") * HOT_SHARE > F.col("__total")).select(*keys, F.col(value).alias("__hot"))
    salt = F.when(F.col("__hot").isNull(), F.lit(0).cast("long")).otherwise(1 + F.pmod(spread_by.cast("long"), F.lit(HOT_SHARE)))
    tagged = rows.join(F.broadcast(hot), keys, "left").withColumn("__salt", salt)
    cold = side.select(*keys, F.lit(0).cast("long").alias("__salt"), value)
    found = tagged.join(cold, [*keys, "__salt"], "left")
    return found.withColumn(value, F.coalesce("__hot", value)).drop("__hot", "__salt")
