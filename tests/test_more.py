import os
import tempfile

import numpy as np
import pytest
from pyspark.sql import functions as F

from snapdelta.functions.murmur import murmur128, with_murmur128
from snapdelta.operators import classify, graphs, relabel
from snapdelta.operators.nearest import nearest
from snapdelta.plans import graph_catalog, packing
from snapdelta.sources.tiers import TieredSink
from snapdelta.sources.workloads import transcripts
from snapdelta.streaming import capture
from tests import test_engine

SMALL = "/root/testdata/sf0.001"
EXACT = ["edges_mesh", "edges_knn", "edges_copurchase", "edges_nation_trade", "gdv_k4_road", "gdv_match", "relabel_bfs", "relabel_degree", "sql_functions", "verify_bytes_weak_digest", "stream_record_first", "delta_facts_column"]


@pytest.mark.parametrize("name", EXACT)
def test_more_against_sql(spark, name):
    test_engine.test_against_sql(spark, name)


def test_published_digests():
    got = [d.hex() for d in murmur128([b"", b"hello", b"The quick brown fox jumps over the lazy dog"])]
    assert got == ["0" * 32, "cbd8a7b341bd9b025b1e906a48ae1d19", "e34bbc7bbc071b6c7a433ca9c49a9347"]
    assert murmur128([]) == []


def test_digest_column(spark):
    df = spark.createDataFrame([(1, "hello"), (2, None), (3, "x" * 100_000)], "id int, text string")
    rows = {r.id: r.digest for r in with_murmur128(df, "text").collect()}
    assert rows == {1: "cbd8a7b341bd9b025b1e906a48ae1d19", 2: None, 3: murmur128([b"x" * 100_000])[0].hex()}


def test_nearest(spark, monkeypatch):
    monkeypatch.setattr("snapdelta.operators.nearest.BLOCK", 7)  # many blocks
    rng = np.random.default_rng(3)
    vecs = rng.integers(0, 4, (40, 3)).astype(float)  # many ties
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vecs)], "id long, vec array<double>")
    for metric in ("l1", "l2"):
        got = {(r["query"], r["rank"]): r["id"] for r in nearest(df, df, 3, metric, itself=False).collect()}
        for i, v in enumerate(vecs):
            d = np.abs(vecs - v) if metric == "l1" else (vecs - v) ** 2
            want = sorted((float(x), j) for j, x in enumerate(d.sum(1)) if j != i)[:3]
            assert [got[i, r] for r in (1, 2, 3)] == [j for _, j in want]


def test_colliding_digests(spark):
    rows = [("s", 0, 0, "a", 1), ("s", 0, 1, "b", 1), ("s", 1, 0, "b", 1), ("s", 1, 1, "b", 1), ("t", 0, 0, "b", 1)]
    chunks = spark.createDataFrame(rows, "stream_id string, snap_id int, pos long, content string, n_bytes long")
    got = {tuple(r)[:3]: r.digest for r in classify.verified(chunks, F.lit("same")).collect()}
    assert got == {("s", 0, 0): "same", ("s", 0, 1): "same#1", ("s", 1, 0): "same#1", ("s", 1, 1): "same#1", ("t", 0, 0): "same"}


def test_buffers(spark):
    """The sparse buffers have all bytes of all vectors, the counts of ``gdv`` in the last snapshot, and packed bytes that say the same."""
    edges = spark.createDataFrame([(1, 2), (2, 3), (2, 5), (3, 5)], "src long, dst long")
    ranked = relabel.relabelled(edges)
    cells = graphs.cells_of(graphs.credits(ranked, 5), 2, 4)
    chunks = graphs.buffers(cells, 2, 4, 64)
    rows = chunks.filter("snap_id = 1").collect()
    assert sum(r.n_bytes for r in rows) == 4 * 73 * 4
    found = {r.pos * 16 + int(o): int(n) for r in rows for o, n in (x.split(":") for x in r.content.split(",") if x)}
    want = {[1, 2, 3, 5].index(r.vertex) * 73 + r.orbit: r.n for r in graphs.gdv(edges, 5).collect()}
    assert found == want
    pieces = chunks.filter("snap_id = 1").select("pos", packing.counter_bytes(F.col("content"), F.col("n_bytes")).alias("piece")).orderBy("pos").collect()
    buffer = b"".join(bytes(r.piece) for r in pieces)
    assert {i: n for i in range(4 * 73) if (n := int.from_bytes(buffer[4 * i : 4 * i + 4]))} == want


def test_streams_of_roots(spark):
    """The vectors of streams that share the roots add up to those of one stream."""
    edges = spark.createDataFrame([(0, 1), (1, 2), (2, 3), (3, 4), (0, 4), (4, 5), (3, 5)], "src long, dst long")
    found = graphs.credits(edges, 5)
    total = lambda p: {r.cell: r.n for r in graphs.cells_of(found, 3, 6, p).filter("snap_id = 2").groupBy("cell").agg(F.sum("n").alias("n")).collect()}
    assert total(1) == total(2) == total(4)
    whole = sorted(map(tuple, graphs.gdv(edges, 5).collect()))
    assert sorted(map(tuple, graphs.reduced(found, 3).collect())) == whole


def test_whole_series(spark, sf):
    """The streamed record holds all snapshots of its workload."""
    seen = {r[0] for r in graph_catalog.QUERIES["stream_record_first"](spark, sf).select("snap_id").distinct().collect()}
    assert max(seen) >= 6


@pytest.mark.parametrize("asynchronous", [True, False])
def test_tiers(spark, asynchronous):
    with tempfile.TemporaryDirectory() as folder:
        sink = TieredSink(folder, capacity=1, asynchronous=asynchronous)
        for k in range(3):
            sink.put(f"d{k}", spark.range(k + 1))
        sink.close()
        assert [spark.read.parquet(f"{folder}/d{k}").count() for k in range(3)] == [1, 2, 3]
        assert set(sink.stall_ms) == {"d0", "d1", "d2"}


def test_failed_write_is_raised(spark):
    with tempfile.NamedTemporaryFile() as file:
        sink = TieredSink(os.path.join(file.name, "below"))
        sink.put("x", spark.range(1))
        with pytest.raises(Exception):
            sink.close()


def test_repeated_deliveries(spark):
    rows = {r.event_type: r.n_events for r in capture.deduplicated_counts(spark, SMALL).collect()}
    assert rows == {r.event_type: r["count"] for r in spark.read.parquet(f"{SMALL}/events.parquet").groupBy("event_type").count().collect()}


def test_transcripts_of_many_turns(spark, tmp_path):
    turns = [(1, t, "user", f"turn {t} " + "x" * 40) for t in range(12)] + [(2, t, "user", "é") for t in (0, 3)]
    spark.createDataFrame(turns, "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    got = transcripts().spark(spark, str(tmp_path)).collect()
    built = {}
    for r in sorted(got, key=lambda r: (r.stream_id, r.snap_id, r.pos)):
        assert len(r.content) == 2 * r.n_bytes <= 128
        built[r.stream_id, r.snap_id] = built.get((r.stream_id, r.snap_id), "") + r.content
    want = {(f"conv{c}", t): "\n".join(x for k, u, _, x in turns if k == c and u <= t).encode().hex().upper() for c, t, _, _ in turns}
    assert built == want
