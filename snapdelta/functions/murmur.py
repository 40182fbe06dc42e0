"""128-bit Murmur3 digest (x64 variant, seed 0), vectorised over whole Arrow batches."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.ship import ship

#: Fixed values of the published hash: multipliers of both lanes, addends of both lanes, finaliser.
C1, C2 = np.uint64(0x87C37B91114253D5), np.uint64(0x4CF5AD432745937F)
ADD1, ADD2 = np.uint64(0x52DCE729), np.uint64(0x38495AB5)
F1, F2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)


def _turn(x: np.ndarray, by: int) -> np.ndarray:
    return (x << np.uint64(by)) | (x >> np.uint64(64 - by))


def _finish(x: np.ndarray) -> np.ndarray:
    for m in (F1, F2):
        x = (x ^ (x >> np.uint64(33))) * m
    return x ^ (x >> np.uint64(33))


def murmur128(values: list[bytes]) -> list[bytes]:
    """16 bytes per value, both lanes big-endian; blocks are hashed side by side over all values that still have one."""
    size = np.array([len(v) for v in values], np.int64)
    # Values start at multiples of 16 with at least one zero byte behind, so that every tail is a padded block.
    room = size // 16 * 16 + 16
    start = np.concatenate(([0], np.cumsum(room)))
    data = np.zeros(int(start[-1]), np.uint8)
    for at, v in zip(start, values):
        data[at : at + len(v)] = np.frombuffer(v, np.uint8)
    lanes, first, blocks = data.view("<u8").astype(np.uint64).reshape(-1, 2), start[:-1] // 16, size // 16
    a, b = np.zeros(len(size), np.uint64), np.zeros(len(size), np.uint64)
    low = lambda k: _turn(k * C1, 31) * C2
    high = lambda k: _turn(k * C2, 33) * C1
    live, i = np.flatnonzero(blocks > 0), 0
    while len(live):
        k = lanes[first[live] + i]
        x, y = a[live] ^ low(k[:, 0]), b[live]
        x = (_turn(x, 27) + y) * np.uint64(5) + ADD1
        y = (_turn(y ^ high(k[:, 1]), 31) + x) * np.uint64(5) + ADD2
        a[live], b[live] = x, y
        i += 1
        live = live[blocks[live] > i]
    if len(size):
        k, n = lanes[first + blocks], size.astype(np.uint64)
        a, b = a ^ low(k[:, 0]) ^ n, b ^ high(k[:, 1]) ^ n
        a = a + b
        a, b = _finish(a), _finish(b + a)
        a = a + b
        b = b + a
    both = np.stack([a, b], axis=1).astype(">u8").tobytes()
    return [both[16 * j : 16 * j + 16] for j in range(len(size))]


def murmur128_column(content: Column) -> Column:
    """The digest of a binary column as 32 hex characters; null stays null."""
    spark = SparkSession.getActiveSession()
    if spark is not None:
        ship(spark)

    @F.arrow_udf("string")
    def run(values: pa.Array) -> pa.Array:
        plain = values.to_pylist()
        made = iter(murmur128([v for v in plain if v is not None]))
        return pa.array([None if v is None else next(made).hex() for v in plain], pa.string())

    return run(content)


def with_murmur128(df: DataFrame, column: str, name: str = "digest") -> DataFrame:
    """``df`` and the digest of a string or binary column as 32 hex characters; null stays null."""
    return df.withColumn(name, murmur128_column(F.col(column).cast("binary")))
