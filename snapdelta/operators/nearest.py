"""Exact nearest vectors: a stated set of queries against all rows, block by block."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.ship import arrow_map

BLOCK = 1024


def _blocks(df: DataFrame, prefix: str) -> DataFrame:
    """About ``BLOCK`` rows (id, vec) to a row of two arrays."""
    n = max(1, -(-df.count() // BLOCK))
    block = F.pmod(F.xxhash64("id"), F.lit(n))
    rows = F.collect_list(F.struct("id", "vec"))  # one block
    return df.groupBy(block.alias(f"{prefix}_block")).agg(rows["id"].alias(f"{prefix}_id"), rows["vec"].alias(f"{prefix}_vec"))


def nearest(queries: DataFrame, base: DataFrame, k: int, metric: str = "l2", itself: bool = True, digits: int = 6) -> DataFrame:
    """query, id, distance, rank: for each query the k nearest rows of ``base``; both hold (id long, vec array of numbers).

    Distances (``l2`` squared, or ``l1``) are rounded to ``digits``, ties go to the lesser id; ``itself=False`` leaves out equal ids.
    A pair of blocks is one row of work and yields k rows for each query at most.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("query", pa.int64()), ("id", pa.int64()), ("distance", pa.float64())])
        for batch in batches:
            for row in batch.to_pylist():
                a, b = np.array(row["q_vec"], float), np.array(row["b_vec"], float)
                qid, bid = np.array(row["q_id"], np.int64), np.array(row["b_id"], np.int64)
                by_id = np.argsort(bid, kind="stable")
                b, bid = b[by_id], bid[by_id]
                found = []
                for i in range(len(a)):
                    d = np.abs(b - a[i])
                    d = np.round((d * d if metric == "l2" else d).sum(1), digits)
                    if not itself:
                        d[bid == qid[i]] = np.inf
                    best = np.argsort(d, kind="stable")[:k]
                    found += [(int(qid[i]), int(bid[j]), float(d[j])) for j in best if np.isfinite(d[j])]
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*found), schema, strict=True)], schema=schema)

    # Pairs of blocks, not of rows; made from partitions of both sides, as a broadcast would gather one side at the driver.
    pairs = _blocks(queries, "q").hint("shuffle_replicate_nl").crossJoin(_blocks(base, "b"))
    spread = pairs.repartition("q_block", "b_block").select("q_id", "q_vec", "b_id", "b_vec")
    found = spread.transform(arrow_map, run, "query long, id long, distance double")
    rank = F.row_number().over(Window.partitionBy("query").orderBy("distance", "id"))
    return found.withColumn("rank", rank).filter(F.col("rank") <= k)
