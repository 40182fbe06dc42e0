"""Headline queries and throughput at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line."""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from snapdelta.operators import chunking, classify, graphs  # noqa: E402
from snapdelta.plans import catalog, graph_catalog, packing, registry  # noqa: E402
from snapdelta.scratch import materialise  # noqa: E402

NAMES = [
    "delta_full", "delta_bitmap", "delta_flat", "delta_tree", "delta_tree_documents", "delta_vectors_rotated",
    "regions_documents", "restore_latest", "pack_offsets", "chunk_documents", "gdv_k3_race", "pack_tree", "stream_counters",
]


def labelled(chunks):
    return classify.classify(chunking.leaves(chunks))


def rates(rows) -> dict[str, dict[str, float]]:
    return {r.method: {"mb_per_second": round(r.mb_per_second, 3), "seconds": round(r.seconds, 3), "ratio": round(r.bytes_full / r.bytes_stored, 3)} for r in rows.collect()}


def aggregate(spark, where: str, processes: int) -> dict[str, dict[str, float]]:
    """Ten snapshots of ``processes`` streams that share the roots of one graph: all bytes by the time until the last is done."""
    found, n = graph_catalog.enumerated(spark, where, "knn", 4)
    chunks = graphs.buffers(graphs.cells_of(found, 10, n, processes), 10, n, 256, processes)
    return rates(packing.throughput(labelled, materialise(chunks, "bench-chunks"), ("full", "tree"), packing.counter_bytes))


def main() -> None:
    where = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(2 * int(cpus)))
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    registry.QUERIES["delta_tree"](spark, where).collect()  # the JVM's start and code generation are not timed
    took = {}
    for name in NAMES:
        began = time.time()
        registry.QUERIES[name](spark, where).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
    chunks = materialise(catalog.chunks_of(spark, where, "orders"), "bench-chunks")
    throughput = rates(packing.throughput(labelled, chunks, ("full", "bitmap", "flat", "tree", "codec:zstd")))
    scaling = {p: aggregate(spark, where, p) for p in (1, 8)}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": where.rpartition("sf")[2], "throughput_orders": throughput, "throughput_scaling": scaling}))


if __name__ == "__main__":
    main()
