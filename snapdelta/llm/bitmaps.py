"""Bit maps of a fixed size over hashes: sets that may be sent to every task whatever the size of the data."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def bit_map(hashes: DataFrame, bits: int) -> bytes:
    """Bit map of the column ``hash`` by its top ``bits`` bits, from one partial map per 32,768 positions."""
    place = F.shiftrightunsigned("hash", 64 - bits)
    parts = hashes.select(F.bitmap_bucket_number(place + 1).alias("part"), F.bitmap_bit_position(place + 1).alias("bit"))
    rows = parts.groupBy("part").agg(F.bitmap_construct_agg("bit").alias("bits")).collect()  # 2**bits bits at most
    out = np.zeros(1 << (bits - 3), np.uint8)
    for part, own in rows:
        at = (part - 1) * 4096
        own = np.frombuffer(bytes(own), np.uint8)[: len(out) - at]
        out[at : at + len(own)] = own
    return out.tobytes()


def in_map(hashes: np.ndarray, table: np.ndarray, bits: int) -> np.ndarray:
    place = hashes >> np.uint64(64 - bits)
    return (table[place >> np.uint64(3)] >> (place & np.uint64(7)).astype(np.uint8)) & 1 == 1


def possible_rows(df: DataFrame, column: str, hashes: DataFrame, most_bits: int = 26) -> DataFrame:
    """The rows of ``df`` whose long ``column`` may be among ``hashes``: few others, and none of those is lost.

    The map has about 32 bits per hash and ``2**most_bits`` at most; a full map lets more rows pass, which costs time only.
    """
    bits = min(most_bits, max(16, hashes.count().bit_length() + 5))
    words = np.frombuffer(bit_map(hashes, bits), np.int64).tolist()
    one = df.sparkSession.createDataFrame([(words,)], "__words array<long>")
    place = f"shiftrightunsigned(`{column}`, {64 - bits})"
    test = F.expr(f"(shiftright(get(__words, CAST(shiftright({place}, 6) AS INT)), CAST({place} & 63 AS INT)) & 1) = 1")
    return df.join(F.broadcast(one), test, "left_semi")  # one row
