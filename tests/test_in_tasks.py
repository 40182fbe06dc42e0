"""What is labelled and counted inside tasks agrees with the paths over rows."""

import random

import numpy as np
import pytest

from snapdelta.operators import chunking, classify, graphlets, graphs, regions, relabel
from snapdelta.plans import graph_catalog, packing


def small(spark, n=30, m=40, seed=9):
    rng = random.Random(seed)
    return relabel.relabelled(spark.createDataFrame(sorted({tuple(sorted(rng.sample(range(n), 2))) for _ in range(m)}), "src long, dst long"))


def test_changed_leaves_digest_what_changed(spark, monkeypatch):
    """The same chunks as by rows, and digests that are equal exactly where contents are; also over several blocks of vertices."""
    edges = small(spark)
    v = relabel.vertices(edges).count()
    found = graphs.credits(edges, 4, graphs.parts_of(20, v))
    series = {"a": (5, 64), "b": (10, 32), "c": (10, 12)}
    want = {tuple(r)[:3]: (r.content, r.n_bytes) for r in graphs.changes_of(found, series, v).collect()}
    for held in (1024, 8):
        monkeypatch.setattr(graphs, "HELD_VERTICES", held)
        got = {tuple(r)[:3]: (bytes(r.digest), r.n_bytes) for r in graphs.changed_leaves(found, series, v).collect()}
        assert got.keys() == want.keys() and all(got[k][1] == want[k][1] for k in got)
        pairs = {(k[0], got[k][0], want[k][0]) for k in got}
        assert len(pairs) == len({(s, d) for s, d, _ in pairs}) == len({(s, c) for s, _, c in pairs})


def test_changed_leaves_refuse_counts_beyond_four_bytes(spark):
    found = spark.createDataFrame([(0, 0, 0, 1 << 31), (1, 0, 0, 1 << 31)], "root long, vertex long, orbit int, n long")
    with pytest.raises(Exception, match="does not fit four bytes"):
        graphs.changed_leaves(found, {"a": (2, 32)}, 2).collect()


def test_label_changed_is_label_marked(spark):
    rng = random.Random(2)
    rows = spark.createDataFrame([(s, k, p, rng.choice("abcdefgh"), 4) for s in "xy" for k in range(3) for p in range(9) if rng.random() < 0.7], "stream_id string, snap_id int, pos long, digest string, n_bytes long")
    want = classify.label_marked(rows.selectExpr("*", "false AS fixed")).drop("digest")
    assert sorted(map(str, classify.label_changed(rows).select(want.columns).collect())) == sorted(map(str, want.collect()))


@pytest.mark.parametrize("bits", [2, 3, 14])
def test_counted_is_entries_of_regions(spark, monkeypatch, bits):
    """Small blocks let whole blocks, and blocks of blocks, move."""
    monkeypatch.setattr(regions, "BLOCK_BITS", bits)
    rng = random.Random(4)
    rows = []
    for snap in range(1, 5):
        pos = 0
        while pos < 300:
            kind, n, back = rng.choice(["FIRST", "SHIFT", "FIXED"]), rng.choice([1, 2, 5, 16, 70]), rng.choice([0, 8, -8, 64, 1, -3])
            for p in range(pos, pos + n):
                src = ("s", snap - 1, p + 64 + back) if kind == "SHIFT" else (None, None, None)
                rows.append(("s", snap, p, kind, *src))
            pos += n
    labelled = spark.createDataFrame(rows, "stream_id string, snap_id int, pos long, label string, src_stream string, src_snap int, src_pos long")
    want = regions.entries(regions.regions(labelled))
    assert sorted(map(tuple, regions.counted(labelled).collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("bits, dense", [(2, 32), (1, 2), (14, 32)])
def test_packed_counts_are_those_of_rows(spark, monkeypatch, bits, dense):
    """label mix and region counts from packed credits are those of rows of credits, chunks and labels; small blocks let whole blocks move."""
    monkeypatch.setattr(regions, "BLOCK_BITS", bits)
    monkeypatch.setattr(graphlets, "BLOCK_BITS", 3)
    monkeypatch.setattr(graphlets, "DENSE", dense)
    edges = small(spark)
    v = relabel.vertices(edges).count()
    series = {"a": (5, 64), "b": (10, 32), "c": (10, 128), "d": (5, 24)}
    rows = classify.label_changed(graphs.changed_leaves(graphs.credits(edges, 4, graphs.parts_of(20, v)), series, v))
    mix, counts = graphs.packed_counts(graphs.packed_credits(edges, series, v, 4), series, v)
    want = classify.label_mix(rows).select(mix.columns)
    assert sorted(map(tuple, mix.collect())) == sorted(map(tuple, want.collect()))
    assert sorted(map(tuple, counts.collect())) == sorted(map(tuple, regions.counted(rows).select(counts.columns).collect()))


def test_written_members_leave_the_surroundings_as_they_are(spark, monkeypatch):
    """the last step reads the members from a table, so that what the steps before shuffled can go."""
    monkeypatch.setattr(graphlets, "BLOCK_BITS", 3)
    edges = small(spark)
    written = graphlets._surroundings(edges, 5, written=True)
    assert any("/snapdelta/members-" in f for f in written.inputFiles())
    assert sorted(map(tuple, written.collect())) == sorted(map(tuple, graphlets._surroundings(edges, 5).collect()))


def test_packed_counts_refuse_counts_beyond_four_bytes(spark):
    held = graphlets.packed(np.array([0, 3]), np.array([1 << 31, 5]))
    found = spark.createDataFrame([(0, 0, 2, held), (0, 1, 2, held)], "block long, root long, held int, told binary")
    with pytest.raises(Exception, match="does not fit four bytes"):
        graphs.packed_counts(found, {"a": (2, 32)}, 2)


def test_packed_places_and_counts():
    at, count = np.array([0, 1, 70_000, (1 << 32) - 1]), np.array([1, 1 << 33, 255, 256])
    got = graphlets.unpacked(graphlets.packed(at, count), 4)
    assert got[0].tolist() == at.tolist() and got[1].tolist() == count.tolist()


def test_greedy_sweeps_write_no_credits(spark, monkeypatch):
    """the order that one sweep alone reads is enumerated straight into packed blocks: credits and changed chunks are no rows."""
    for module, name in ((graphs, "credits"), (graphs, "changed_leaves"), (classify, "label_changed")):
        monkeypatch.setattr(module, name, lambda *a, **k: pytest.fail("made by rows"))
    assert len(graph_catalog.gdv_sweep(spark, "/root/testdata/sf0.001", "road", sizes=(32, 64, 128), how="greedy").collect()) == 12


def test_sweeps_make_no_contents(spark, monkeypatch):
    """The sweep digests chunks in the tasks that add up their counts: contents are no rows, and regions are not listed."""
    for module, name in ((graphs, "changes_of"), (regions, "regions")):
        monkeypatch.setattr(module, name, lambda *a, **k: pytest.fail("made by rows"))
    assert len(graph_catalog.gdv_sweep(spark, "/root/testdata/sf0.001", "part", n=5, sizes=(32, 64), k=4).collect()) == 8


def test_moments_that_series_share_are_compressed_once(spark, tmp_path, monkeypatch):
    """Series of 2 and 4 snapshots: the former's second moment is the latter's last; sizes are those of each series alone."""
    told = spark.createDataFrame([(m, k * m // 4, k, 5 + k) for m in (2, 4) for k in range(4)], "n_snaps int, snap_id int, cell long, n long").coalesce(1)
    alone = {tuple(r) for m in (2, 4) for r in packing.counter_codec_sizes(told.filter(f"n_snaps = {m}"), 8, (m,)).collect()}
    press, log = packing._press, str(tmp_path / "pressed")

    def logged(codec, data):
        with open(log, "a") as out:
            out.write(codec + "\n")
        return press(codec, data)

    monkeypatch.setattr(packing, "_press", logged)
    codec = packing.CODECS[0]
    got = packing.counter_codec_sizes(told, 8, (2, 4), (codec,)).collect()
    assert {tuple(r) for r in got} == {r for r in alone if r[1] == codec}
    assert len(open(log).read().split()) == 3


@pytest.mark.parametrize("size", [64, 12])
def test_counter_chunks_hold_the_bytes_of_buffers(spark, monkeypatch, size):
    """The bytes that ``packing.counter_bytes`` makes of ``buffers``, chunk by chunk, the short last one included."""
    monkeypatch.setattr(graphs, "HELD_VERTICES", 8)
    edges = small(spark)
    v = relabel.vertices(edges).count()
    found = graphs.credits(edges, 4, graphs.parts_of(20, v))
    rows = graphs.buffers(graphs.cells_of(found, 5, v), 5, v, size)
    want = rows.select("stream_id", "snap_id", "pos", packing.counter_bytes(rows.content, rows.n_bytes), "n_bytes").collect()
    got = graphs.counter_chunks(found, 5, v, size)
    assert {len(r.content) for r in got.collect()} == {size}
    assert sorted(map(tuple, got.select("stream_id", "snap_id", "pos", graphs.counter_piece(got.content, got.n_bytes), "n_bytes").collect())) == sorted(map(tuple, want))


def test_throughput_takes_bytes_as_they_are(spark, monkeypatch):
    """No bytes are spelled from text while the clock runs, and what is stored is what text would store."""
    found, v = graph_catalog.enumerated(spark, "/root/testdata/sf0.001", "part", 3)
    rows = [graphs.counter_chunks(found, 5, v, 64), graphs.buffers(graphs.cells_of(found, 5, v), 5, v, 64).drop("chunk_size")]
    ways = [graphs.counter_piece, packing.counter_bytes]
    label = lambda c: classify.classify(chunking.leaves(c))
    first, second = ([tuple(r)[:3] for r in packing.throughput(label, c, ("full", "tree"), w).collect()] for c, w in zip(rows, ways, strict=True))
    assert first == second
    asked = []
    monkeypatch.setattr(graph_catalog, "enumerated", lambda *a: (found, v))
    monkeypatch.setattr(packing, "throughput", lambda labelled, chunks, methods, encode: asked.append((dict(chunks.dtypes)["content"], encode)))
    graph_catalog.gdv_throughput(spark, "/root/testdata/sf0.001", "part", n=5)
    assert asked == [("binary", graphs.counter_piece)]
