"""Whole trees of bounded arrays of digests, as an aggregate and as a table function, and a grouped fold of blocks."""

from __future__ import annotations

import hashlib

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.ship import ship


def levels(digests: list[str]) -> list[list[str]]:
    """The digests of every level, leaves first; a node without a sibling goes up as it is."""
    out = [list(digests)]
    while len(out[-1]) > 1:
        now = out[-1]
        out.append([hashlib.md5(f"N{now[i]}{now[i + 1]}".encode()).hexdigest() if i + 1 < len(now) else now[i] for i in range(0, len(now), 2)])
    return out


def block_roots(leaves: DataFrame, bits: int = 10) -> DataFrame:
    """stream_id, snap_id, block, root: the root digest of every block of 2**bits places, folded in one pass over the block's rows."""
    ship(leaves.sparkSession)

    def fold(table: pa.Table) -> pa.Table:
        rows = sorted(zip(table.column("pos").to_pylist(), table.column("digest").to_pylist(), strict=True))
        root = levels([d for _, d in rows])[-1][0]
        keys = {c: [table.column(c)[0].as_py()] for c in ("stream_id", "snap_id", "block")}
        return pa.table({**keys, "root": [root]}, schema=pa.schema([("stream_id", pa.string()), ("snap_id", pa.int32()), ("block", pa.int64()), ("root", pa.string())]))

    rows = leaves.select("stream_id", F.col("snap_id").cast("int").alias("snap_id"), F.shiftright("pos", bits).alias("block"), "pos", "digest")
    return rows.groupBy("stream_id", "snap_id", "block").applyInArrow(fold, "stream_id string, snap_id int, block long, root string")


def changed_roots(now: DataFrame, before: DataFrame) -> DataFrame:
    """block and changed: roots of two snapshots compared block by block, each pair in one call."""
    ship(now.sparkSession)

    def compare(left: pa.Table, right: pa.Table) -> pa.Table:
        a = left.to_pylist() if left.num_rows else []
        b = right.to_pylist() if right.num_rows else []
        blocks = sorted({r["block"] for r in a} | {r["place"] for r in b})
        changed = [r["root"] for r in a] != [r["held"] for r in b]
        return pa.table({"block": pa.array(blocks, pa.int64()), "changed": pa.array([changed] * len(blocks), pa.bool_())})

    # Names of its own keep the two sides apart where both come from one table.
    other = before.select(F.col("block").alias("place"), F.col("root").alias("held"))
    return now.select("block", "root").groupBy("block").cogroup(other.groupBy("place")).applyInArrow(compare, "block long, changed boolean")


def register(spark: SparkSession) -> None:
    """``merkle_root(array of digests)`` as an aggregate over one array per group, and the table function ``tree_of``."""
    ship(spark)

    @F.pandas_udf("string")
    def merkle_root(parts: pd.Series) -> str:
        """Root over digests given as 'position:digest', whatever their order."""
        held = sorted((int(p), d) for p, _, d in (x.partition(":") for x in parts))
        return levels([d for _, d in held])[-1][0] if held else ""

    @F.udtf(returnType="level int, idx long, digest string")
    class TreeOf:
        def eval(self, digests: list):
            for level, row in enumerate(levels(digests)):
                for idx, d in enumerate(row):
                    yield level, idx, d

    spark.udf.register("merkle_root", merkle_root)
    spark.udtf.register("tree_of", TreeOf)
