import gc
import random
import tracemalloc
import weakref
from itertools import combinations

import numpy as np
import pytest

from snapdelta.operators import chunking, classify, graphlets, graphs, relabel
from snapdelta.operators.nearest import nearest
from snapdelta.plans import graph_catalog, packing


def sets_of(n, edges, k):
    """Every connected set by trying all of them."""
    held = set(edges)
    for size in range(2, k + 1):
        for vs in combinations(range(n), size):
            seen, todo = {vs[0]}, [vs[0]]
            while todo:
                a = todo.pop()
                new = {b for b in vs if b not in seen and ((a, b) in held or (b, a) in held)}
                seen |= new
                todo += new
            if len(seen) == size:
                yield vs


@pytest.mark.parametrize("share", [0.15, 0.4, 0.9])
def test_every_set_once(share, monkeypatch):
    monkeypatch.setattr(graphlets, "ROWS", 7)  # many small pieces
    rng = random.Random(3)
    edges = [e for e in combinations(range(11), 2) if rng.random() < share]
    a, b = np.array(edges).T
    for k in (2, 3, 4, 5):
        got = []
        graphlets.enumerate_sets(graphlets._Net(11, a, b), np.arange(11), k, lambda sets, bits: got.extend(tuple(sorted(map(int, vs))) for vs in sets))
        assert sorted(got) == sorted(sets_of(11, edges, k))


def test_credits_over_blocks_and_classes(spark, monkeypatch):
    """Blocks, dense or sorted counts and classes do not change the counts, and no set is written on the way."""
    rng = random.Random(5)
    edges = sorted({tuple(sorted(rng.sample(range(40), 2))) for _ in range(70)})
    df = spark.createDataFrame(edges, "src long, dst long")
    by_root = {tuple(r) for r in graphs.credits(df, 5).collect()}
    a, b = np.array(edges).T
    for bits, dense in ((12, 64), (3, 2), (3, 64)):
        monkeypatch.setattr(graphlets, "BLOCK_BITS", bits)
        monkeypatch.setattr(graphlets, "DENSE", dense)
        assert {tuple(r) for r in graphs.credits(df, 5).collect()} == by_root
    n_sets = sum(1 for _ in sets_of(40, edges, 3))
    three = {tuple(r) for r in graphs.credits(df, 3).collect()}
    assert sum(r[3] for r in three) == sum(len(vs) for vs in sets_of(40, edges, 3)) and n_sets
    parts = graphs.credits(df, 5, graphs.parts_of(20, 40))
    for n in (5, 10, 20):
        cells = lambda found: {tuple(r) for r in graphs.cells_of(found, n, 40).collect()}  # noqa: B023, E731
        assert cells(parts) == cells(graphs.credits(df, 5))
    assert not hasattr(graphs, "connected_sets")


@pytest.mark.parametrize("n", [10])
def test_changes_are_the_chunks_that_are_not_fixed(spark, n):
    rng = random.Random(7)
    edges = spark.createDataFrame(sorted({tuple(sorted(rng.sample(range(30), 2))) for _ in range(40)}), "src long, dst long")
    edges = relabel.relabelled(edges)
    v = relabel.vertices(edges).count()
    whole = chunking.leaves(graphs.buffers(graphs.cells_of(graphs.credits(edges, 4), n, v), n, v, 64))
    want = classify.mark_fixed(whole).filter("not fixed").select("stream_id", "snap_id", "pos", "digest", "n_bytes")
    got = chunking.leaves(graphs.changes(graphs.credits(edges, 4, graphs.parts_of(20, v)), n, v, 64))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_series_are_made_in_one_pass(spark):
    """Several series at once give what each gives alone, each place whole in snapshot 0."""
    rng = random.Random(9)
    edges = relabel.relabelled(spark.createDataFrame(sorted({tuple(sorted(rng.sample(range(30), 2))) for _ in range(40)}), "src long, dst long"))
    v = relabel.vertices(edges).count()
    found = graphs.credits(edges, 4, graphs.parts_of(20, v))
    series = {"a": (5, 64), "b": (10, 32), "c": (10, 512)}
    got = {tuple(r) for r in graphs.changes_of(found, series, v).collect()}
    want = set()
    for name, (n, size) in series.items():
        whole = classify.mark_fixed(chunking.leaves(graphs.buffers(graphs.cells_of(found, n, v), n, v, size)))
        moving = whole.filter("not fixed").select("snap_id", "pos")
        want |= {(name, *r) for r in graphs.buffers(graphs.cells_of(found, n, v), n, v, size).join(moving, ["snap_id", "pos"]).select("snap_id", "pos", "content", "n_bytes").collect()}
    assert got == want


def test_codec_sizes_without_packed_bytes(spark, monkeypatch):
    """Sizes of compressed counts are those of the packed parts, which are not made; parts of zeros count as well."""
    monkeypatch.setattr(packing, "PART_BYTES", 1024)
    edges = relabel.relabelled(spark.createDataFrame([(0, 1), (1, 2), (2, 3), (5, 6), (6, 7), (30, 31), (31, 32), (0, 9)], "src long, dst long"))
    v = relabel.vertices(edges).count()
    found = graphs.credits(edges, 5)
    chunks = graphs.buffers(graphs.cells_of(found, 5, v), 5, v, 512)
    whole = packing.codec_sizes(packing.pack(chunks, chunks, "full", encode=packing.counter_bytes).filter("snap_id > 0"))
    want = whole.groupBy("codec").agg({"bytes_full": "sum", "stored": "sum"}).select("codec", "sum(bytes_full)", "sum(stored)").collect()
    told = found.selectExpr("5 AS n_snaps", f"CAST(floor(root * 5 / {v}) AS INT) AS snap_id", "vertex * 73 + orbit AS cell", "n")
    got = packing.counter_codec_sizes(told, 73 * v, (5,))
    assert sorted(map(tuple, got.select("codec", "full", "stored").collect())) == sorted(map(tuple, want))
    assert {r[0] for r in got.select("n_snaps").collect()} == {5}


def test_bytes_of_counts(spark):
    rows = spark.createDataFrame([("", 16), ("0:7", 16), ("3:4294967295", 16), ("0:1,2:258", 12)], "content string, n_bytes long")
    got = [bytes(r[0]).hex() for r in rows.select(packing.counter_bytes(rows.content, rows.n_bytes)).collect()]
    assert got == ["00" * 16, "00000007" + "00" * 12, "00" * 12 + "ffffffff", "000000010000000000000102"]


def test_blocks_of_vectors_do_not_pass_the_driver(spark):
    rows = spark.range(30).selectExpr("id", "array(id * 1.0D, id * 2.0D) AS vec")
    found = nearest(rows, rows, 1, metric="l1")
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "BroadcastNestedLoopJoin" not in plan
    assert all(r["query"] == r["id"] and r["distance"] == 0 for r in found.collect())


@pytest.mark.parametrize("held", [1 << 20, 64])
def test_counts_of_wide_surroundings_are_held_in_part(held):
    """F1-F16: neighbours with far-away numbers bring a block many vertices; a task holds neither a count for each of them nor more than ``HELD``."""
    n, rng = 300_000, np.random.default_rng(4)
    way = rng.permutation(n)
    net = graphlets._Net(n, way[:-1], way[1:])
    orbits = {size: graphlets._table(size, graphs.orbit_table(size)) for size in range(2, 6)}
    roots = np.arange(256)
    tracemalloc.start()
    told = list(graphlets._told(net, roots, roots * 0, 5, orbits, 73, held, 32))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 8 * 73 * n / 4
    want = {}

    def tell(sets, bits):
        for vs, orbit in zip(sets.tolist(), orbits[sets.shape[1]][bits].tolist(), strict=True):
            for v, o in zip(vs, orbit, strict=True):
                want[v * 73 + o] = want.get(v * 73 + o, 0) + 1

    graphlets.enumerate_sets(net, roots, 5, tell)
    got = {}
    for kind, cell, count in told:
        assert not kind.any() and (np.diff(cell) > 0).all()
        for c, x in zip(cell.tolist(), count.tolist(), strict=True):
            got[c] = got.get(c, 0) + x
    assert got == want and (len(told) > 1) == (held == 64)


@pytest.mark.parametrize("held", [1 << 20, 64])
def test_blocks_are_gone_once_they_are_told(held):
    """F1-F16: nothing keeps the net and the counts of a block until garbage is collected; they added up from block to block."""
    orbits = {size: graphlets._table(size, graphs.orbit_table(size)) for size in range(2, 6)}
    gc.collect()
    gc.disable()
    try:
        net = graphlets._Net(40, np.arange(39), np.arange(1, 40))
        gone = weakref.ref(net)
        assert list(graphlets._told(net, np.arange(20), np.arange(20) // 10, 5, orbits, 73, held, 32))
        del net
        assert gone() is None
    finally:
        gc.enable()


def test_credits_do_not_depend_on_what_is_held(spark, monkeypatch):
    rng = random.Random(6)
    df = spark.createDataFrame(sorted({tuple(sorted(rng.sample(range(40), 2))) for _ in range(70)}), "src long, dst long")
    for classes in (None, graphs.parts_of(20, 40), lambda roots: roots * 0):
        want = {tuple(r) for r in graphs.credits(df, 5, classes).collect()}
        with monkeypatch.context() as m:
            m.setattr(graphlets, "HELD", 50)
            m.setattr(graphlets, "ROWS", 7)
            assert {tuple(r) for r in graphs.credits(df, 5, classes).collect()} == want


def test_five_vertex_counts_keep_no_parts(spark, monkeypatch):
    """``gdv_k5`` adds its counts up at once: none is kept apart by the part of a series."""
    asked = []
    monkeypatch.setattr(graph_catalog, "enumerated", lambda *a, **k: asked.append(a))
    graph_catalog.QUERIES["gdv_k5_part"](spark, "/root/testdata/sf0.001")
    assert not asked
