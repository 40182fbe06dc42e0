"""Typed rows as fixed-width bytes and back, so that tables of any simple type can be snapshots."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: bytes of a type's plain form; every field is preceded by one byte that tells whether it is null
WIDTHS = {"tinyint": 1, "smallint": 2, "int": 4, "bigint": 8, "boolean": 1, "date": 4, "timestamp_ntz": 8, "timestamp": 8, "double": 24, "float": 16}


def _number(value: Column, width: int) -> Column:
    """Two's complement, big-endian, ``width`` bytes."""
    return F.unhex(F.substring(F.lpad(F.hex(value.cast("long")), 16, "0"), 17 - 2 * width, 2 * width))


def _signed(raw: Column, width: int) -> Column:
    """The number that ``_number`` wrote."""
    wide = F.conv(F.hex(raw), 16, 10).cast("decimal(20,0)")
    power = lambda bits: F.lit(str(1 << bits)).cast("decimal(20,0)")
    return F.when(wide >= power(8 * width - 1), wide - power(8 * width)).otherwise(wide).cast("long")


def encode(value: Column, kind: str, width: int = 0) -> Column:
    """Bytes of a value: a null mark, then the plain form; decimals by their unscaled number, text cut and padded to ``width`` bytes."""
    if kind.startswith("decimal"):
        scale = int(kind.rstrip(")").partition(",")[2] or 0)
        raw, width = _number(value * F.lit(10**scale), 8), 8
    elif kind in ("double", "float"):
        width = WIDTHS[kind]
        raw = F.rpad(value.cast("string"), width, " ").cast("binary")
    elif kind == "string":
        bytes_ = value.cast("binary")
        raw = F.substring(F.concat(bytes_, F.lit(b"\x00" * width)), 1, width)
    elif kind == "boolean":
        raw, width = _number(value.cast("int"), 1), 1
    elif kind == "date":
        raw, width = _number(F.unix_date(value), 4), 4
    elif kind in ("timestamp", "timestamp_ntz"):
        raw, width = _number(F.unix_micros(value.cast("timestamp")), 8), 8
    elif kind in WIDTHS:
        width = WIDTHS[kind]
        raw = _number(value, width)
    else:
        raise ValueError(f"no image of {kind!r}")
    return F.when(value.isNull(), F.lit(b"\x00" * (width + 1))).otherwise(F.concat(F.lit(b"\x01"), raw))


def decode(raw: Column, kind: str) -> Column:
    """The value that ``encode`` was given (text without the zeros that pad it)."""
    there, body = F.substring(raw, 1, 1) == F.lit(b"\x01"), F.substring(raw, F.lit(2), F.octet_length(raw) - 1)
    if kind.startswith("decimal"):
        scale = int(kind.rstrip(")").partition(",")[2] or 0)
        value = (_signed(body, 8).cast("decimal(38,0)") / F.lit(10**scale)).cast(kind)
    elif kind in ("double", "float"):
        value = F.trim(body.cast("string")).cast(kind)
    elif kind == "string":
        value = F.rtrim(body.cast("string"), F.lit("\x00"))
    elif kind == "boolean":
        value = _signed(body, 1) == 1
    elif kind == "date":
        value = F.date_from_unix_date(_signed(body, 4).cast("int"))
    elif kind in ("timestamp", "timestamp_ntz"):
        value = F.timestamp_micros(_signed(body, 8)).cast(kind)
    else:
        value = _signed(body, WIDTHS[kind]).cast(kind)
    return F.when(there, value)


def encode_row(df: DataFrame, widths: dict[str, int] | None = None) -> Column:
    """One row's fields in the order of the schema, end to end."""
    widths = widths or {}
    return F.concat(*(encode(F.col(f"`{f.name}`"), f.dataType.simpleString(), widths.get(f.name, 0)) for f in df.schema))


def from_files(spark: SparkSession, path: str, size: int = 64) -> DataFrame:
    """Chunks of whole files: stream_id is the file's name without folders, content in hex."""
    from snapdelta.operators import chunking

    files = spark.read.format("binaryFile").load(path)
    named = files.select(F.element_at(F.split("path", "/"), -1).alias("stream_id"), "content")
    return chunking.chunk(named, "content", size, ["stream_id"])


def load_any(spark: SparkSession, path: str, fmt: str, schema=None) -> DataFrame:
    """A table in any format the session can read."""
    if fmt not in ("parquet", "orc", "csv", "json", "text"):
        raise ValueError(f"no reader for {fmt!r}")
    reader = spark.read.format(fmt)
    reader = reader.schema(schema) if schema is not None else reader
    return reader.load(path)
