"""Rows carried whole through an operator, whatever their columns are called."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def named(column: str) -> Column:
    """The column of exactly this name, dots and all."""
    return F.col("`" + column.replace("`", "``") + "`")


def carried(docs: DataFrame, *columns: Column) -> DataFrame:
    """``row``, a struct of all columns of ``docs``, and the given columns beside it: no name of ``docs`` can clash with theirs."""
    return docs.select(F.struct(*map(named, docs.columns)).alias("row"), *columns)


def restored(rows: DataFrame, docs: DataFrame) -> DataFrame:
    """The columns of ``docs`` again, from ``row``."""
    return rows.select(*[F.col("row").getField(c).alias(c) for c in docs.columns])
