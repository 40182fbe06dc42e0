"""Fixed-size chunking of buffers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snapdelta.functions.columns import check_chunk_size, digest


def n_chunks(n_bytes: Column, size: int) -> Column:
    return F.ceil(n_bytes / size).cast("long")


def chunk(df: DataFrame, column: str, size: int, keys: list[str], guard: bool = True) -> DataFrame:
    """keys, pos, content (hex), n_bytes: the chunks of a string or binary column; the last one may be short.

    An empty buffer has no chunk, a null buffer neither.
    """
    if guard:
        check_chunk_size(size)
    rows = df.select(*keys, F.col(column).cast("binary").alias("__bytes")).withColumn("__n", n_chunks(F.length("__bytes"), size))
    rows = rows.filter("__n > 0").withColumn("pos", F.explode(F.sequence(F.lit(0).cast("long"), F.col("__n") - 1)))
    # A slice of bytes costs its own length at any offset; a slice of text is counted from the start.
    content = F.hex(F.substring(F.col("__bytes"), (F.col("pos") * size + 1).cast("int"), F.lit(size)))
    return rows.select(*keys, "pos", content.alias("content")).withColumn("n_bytes", (F.length("content") / 2).cast("long"))


def leaves(chunks: DataFrame, algo: str = "md5") -> DataFrame:
    """stream_id, snap_id, pos, digest, n_bytes: what all methods compare; bytes stay behind."""
    return chunks.select("stream_id", "snap_id", "pos", digest(F.col("content"), algo).alias("digest"), F.col("n_bytes").cast("long").alias("n_bytes"))
