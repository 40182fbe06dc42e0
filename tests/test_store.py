import itertools
import os
import random
import tempfile

import pytest
from pyspark.sql import functions as F

from snapdelta.functions import columns
from snapdelta.operators import chunking, classify, graphs, regions, relabel
from snapdelta.operators.hot import lookup
from snapdelta.operators.order import running
from snapdelta.plans import lineage, packing
from snapdelta.sources.store import Store, as_chunks
from snapdelta.sources.tiers import TieredSink
from snapdelta.streaming import capture
from tests import test_engine

SMALL = "/root/testdata/sf0.001"
EXACT = [
    "pack_tree", "pack_flat", "pack_bitmap", "restore_packed_tree", "stream_append_final", "dirty_delta_tree", "auto_labels_events_apart", "gdv_k5_road", "image_types",
    "merkle_roots", "blocks_by_map", "stream_edges",
]
CHUNKS = "stream_id string, snap_id int, pos long, content string, n_bytes long"


@pytest.mark.parametrize("name", EXACT)
def test_store_and_packs_against_sql(spark, name):
    test_engine.test_against_sql(spark, name)


@pytest.mark.parametrize("work", ["orders", "events", "documents", "pages"])
def test_workloads_change_in_all_ways(spark, sf, work):
    """Workloads that the methods are shown on hold unchanged, new and moved chunks."""
    from snapdelta.plans import catalog

    assert {r.label for r in catalog.labelled(spark, sf, work).select("label").distinct().collect()} == {"FIXED", "FIRST", "SHIFT"}


def test_one_large_region(spark):
    """Five million chunks that are one stretch, then all moved by an odd distance: no row holds them all."""
    n = 5_000_000
    none = {"src_stream": F.lit(None).cast("string"), "src_snap": F.lit(None).cast("int"), "src_pos": F.lit(None).cast("long")}
    first = spark.range(n).select(F.lit("s").alias("stream_id"), F.lit(0).alias("snap_id"), F.col("id").alias("pos"), F.lit("FIRST").alias("label"), F.lit(64).cast("long").alias("n_bytes")).withColumns(none)
    found = regions.regions(first)
    assert found.agg(F.sum("n_chunks")).first()[0] == n and found.count() == bin(n).count("1")
    offsets = lineage.pack_offsets(first, found).orderBy("first_pos").collect()
    assert [(r.payload_offset, r.n_bytes) for r in offsets] == [(64 * r.first_pos, 64 << r.level) for r in offsets]
    assert lineage.expand(found).agg(F.count("*"), F.max("pos"), F.sum(F.col("pos") - F.col("at_pos"))).first()[:] == (n, n - 1, 0)
    extents = lineage.extents(first)
    some = lineage.owners(found, extents, [0], (n - 5, n + 5))
    assert sorted(r.pos for r in some.collect()) == list(range(n - 5, n))
    moved = first.withColumns({"snap_id": F.lit(1), "label": F.lit("SHIFT"), "src_stream": F.lit("s"), "src_snap": F.lit(0), "src_pos": F.col("pos") + 1})
    rows = regions.regions(moved).agg(F.count("*"), F.max("level"), F.min(F.col("src_pos") - F.col("first_pos")), F.max(F.col("src_pos") - F.col("first_pos"))).first()
    assert rows[:] == (n, 0, 1, 1)


def test_levels_above_a_block(spark):
    """Whole blocks that move by whole blocks form nodes above the block's level."""
    size = 1 << regions.BLOCK_BITS
    rows = spark.range(4 * size).select(
        F.lit("s").alias("stream_id"), F.lit(1).alias("snap_id"), F.col("id").alias("pos"), F.lit("SHIFT").alias("label"),
        F.lit("s").alias("src_stream"), F.lit(0).alias("src_snap"), (F.col("id") + 2 * size).alias("src_pos"),
    )
    got = [(r.level, r.idx, r.src_pos) for r in regions.regions(rows).orderBy("idx").collect()]
    assert got == [(regions.BLOCK_BITS + 1, 0, 2 * size), (regions.BLOCK_BITS + 1, 1, 4 * size)]


def test_running_sums(spark):
    rng = random.Random(1)
    keys = sorted(rng.sample(range(-(1 << 30), 1 << 30), 500))
    df = spark.createDataFrame([(k, k % 7, "ab"[k % 2]) for k in keys], "k long, n long, g string")
    got = {r.k: r.s for r in running(df, "k", F.col("n"), "s", ("g",)).collect()}
    total = {"a": 0, "b": 0}
    for k in keys:
        assert got[k] == total["ab"[k % 2]]
        total["ab"[k % 2]] += k % 7


def test_hot_keys(spark):
    rows = spark.range(5000).select(F.when(F.col("id") < 4000, 0).otherwise(F.col("id")).alias("k"), F.col("id").alias("pos"))
    side = rows.groupBy("k").agg(F.count("*").alias("__n"), (F.col("k") * 2).alias("v"))
    got = lookup(rows, side, ["k"], "v", F.col("pos")).collect()
    assert len(got) == 5000 and all(r.v == 2 * r.k for r in got)
    assert lookup(rows.limit(0), side, ["k"], "v", F.col("pos")).count() == 0


def images(spark, *texts):
    return [spark.createDataFrame([("s", 0, i, c * 4, 4) for i, c in enumerate(t)], CHUNKS) for t in texts]


def restored(store, **options):
    out = {}
    for r in sorted(store.restore(**options).collect(), key=lambda r: (r.stream_id, r.snap_id, r.pos)):
        out[r.stream_id, r.snap_id] = out.get((r.stream_id, r.snap_id), "") + bytes(r.piece).decode()[0]
    return out


def test_late_snapshots(spark, tmp_path):
    store = Store(spark, f"file://{tmp_path}/store")
    a, b, c = images(spark, "abcd", "abxd", "zzcd")
    assert store.append(a, 0) == 1 and store.append(b, 2) == 1
    assert store.append(b, 2) == 0  # delivered again
    for wrong in ("drop", None):
        with pytest.raises(ValueError):
            store.append(c, 1, late=wrong)
    with pytest.raises(ValueError):
        store.append(c, 1)
    assert store.append(c, 1, late="as_new") == 1
    assert restored(store) == {("s", 0): "abcd", ("s", 2): "abxd", ("s", 3): "zzcd"}
    with pytest.raises(ValueError):
        store.fork("s", 7, "t")
    with pytest.raises(ValueError):
        store.fork("s", 0, "s")


def test_forks_of_forks(spark, tmp_path):
    store = Store(spark, f"file://{tmp_path}/store")
    a, b, c, d, e = images(spark, "abcdefgh", "abxxefgh", "efghabcd", "mnopefgh", "mnopmnop")
    store.append(a, 0)
    store.append(b, 1)
    store.fork("s", 1, "t")
    store.append(c.withColumn("stream_id", F.lit("t")), 2)
    store.fork("t", 2, "u")
    store.append(d.withColumn("stream_id", F.lit("u")), 3)
    store.append(e, 2)
    past = {0: "abcdefgh", 1: "abxxefgh"}
    want = {("s", k): v for k, v in (past | {2: "mnopmnop"}).items()}
    want |= {("t", k): v for k, v in (past | {2: "efghabcd"}).items()}
    want |= {("u", k): v for k, v in (past | {2: "efghabcd", 3: "mnopefgh"}).items()}
    assert restored(store) == want
    assert restored(store, snaps=[2], streams=["u"]) == {("u", 2): "efghabcd"}
    held = {(r.stream_id, r.snap_id): r.n_first for r in store.manifest().collect()}
    assert held["t", 2] == 0 and held["u", 3] == 4  # a fork knows what its past stores, and not what its cousin does
    assert {k: v for k, v in restored(store.rebase(1, f"file://{tmp_path}/base")).items()} == {(s, 0): past[1] for s in "stu"}
    assert as_chunks(store.latest(["u"])).count() == 8


def test_empty_and_short_buffers(spark, tmp_path):
    store = Store(spark, f"file://{tmp_path}/store")
    rows = [("s", 0, 0, "abcd", 4), ("s", 0, 1, "ab", 2), ("t", 0, 0, "x", 1)]
    df = spark.createDataFrame(rows, CHUNKS)
    assert store.append(df.limit(0), 0) == 0 and store.append(df, 0) == 2
    assert sorted((r.stream_id, r.pos, bytes(r.piece)) for r in store.restore().collect()) == [("s", 0, b"abcd"), ("s", 1, b"ab"), ("t", 0, b"x")]


def test_holes_are_refused(spark):
    rows = spark.createDataFrame([("s", 0, 0, "abcd", 4), ("s", 0, 2, "efgh", 4)], CHUNKS)
    with pytest.raises(Exception, match="dense"):
        packing.pack(classify.classify(chunking.leaves(rows)), rows).collect()


def test_capture_comes_before_the_caller_goes_on(spark):
    """What ``put`` was given is written, also where its source changes at once."""
    with tempfile.TemporaryDirectory() as folder:
        source = os.path.join(folder, "source")
        spark.range(5).write.parquet(source)
        sink = TieredSink(f"{folder}/durable", tiers=(f"{folder}/fast",))
        sink.put("d", spark.read.parquet(source))
        spark.range(100, 103).write.mode("overwrite").parquet(source)
        sink.close()
        for tier in ("fast", "durable"):
            assert sorted(r.id for r in spark.read.parquet(f"{folder}/{tier}/d").collect()) == list(range(5))
        assert sink.durable_ms["d"] >= sink.stall_ms["d"] > 0


def test_forgotten_digests_are_entered_again(spark):
    """Digests in every other snapshot: with a short memory they are new each time, with a long one only once."""
    rows = [("s", k, 0, "odd!" if k % 2 else "even", 4) for k in range(6)]
    chunks = spark.createDataFrame(rows, CHUNKS)
    assert capture.evicting_record(spark, chunks).count() == 2
    assert capture.evicting_record(spark, chunks, "1 hour").count() > 2


def test_digests(spark):
    df = spark.createDataFrame([("a",), ("b",), ("a",), ("",), (None,)], "t string")
    for algo, width in (("md5", 32), ("sha256", 64), ("xx128", 32), ("murmur128", 32)):
        got = [r[0] for r in df.select(columns.digest(F.col("t"), algo)).collect()]
        assert got[0] == got[2] != got[1] and len(set(got[:4])) == 3 and all(len(g) == width and set(g) <= set("0123456789abcdef") for g in got[:4])
    with pytest.raises(ValueError):
        columns.digest(F.col("t"), "crc")


def test_counts_that_do_not_fit(spark):
    found = spark.createDataFrame([(0, 0, 0, (1 << 32) - 1), (0, 1, 0, 1 << 32)], "root long, vertex long, orbit int, n long")
    assert graphs.cells_of(found.filter("vertex = 0"), 1, 2).count() == 1
    with pytest.raises(Exception, match="four bytes"):
        graphs.cells_of(found, 1, 2).collect()


def rooted(vs, v, adjacent):
    """A code of the graph on ``vs`` with ``v`` marked that isomorphic ones share."""
    rest = [u for u in vs if u != v]
    best = None
    for p in itertools.permutations(rest):
        order = [v, *p]
        code = tuple(b in adjacent[a] for a, b in itertools.combinations(order, 2))
        best = code if best is None or code > best else best
    return len(vs), best


def test_orbits_of_five_vertices(spark):
    """All orbits by brute force: one number for each rooted graph up to isomorphism, and the same counts."""
    codes, edges, base = {}, [], 0
    want = {}
    for seed, share in enumerate((0.25, 0.35, 0.5, 0.65, 0.8, 0.5, 0.35)):
        rng = random.Random(seed)
        own = [(base + a, base + b) for a, b in itertools.combinations(range(9), 2) if rng.random() < share]
        adjacent = {base + v: set() for v in range(9)}
        for a, b in own:
            adjacent[a].add(b)
            adjacent[b].add(a)
        for k in (2, 3, 4, 5):
            for vs in itertools.combinations(adjacent, k):
                seen = [vs[0]]
                for v in seen:
                    seen += [u for u in vs if u in adjacent[v] and u not in seen]
                if len(seen) == k:
                    for v in vs:
                        key = v, rooted(vs, v, adjacent)
                        want[key] = want.get(key, 0) + 1
        edges += own
        base += 9
    got = {(r.vertex, r.orbit): r.n for r in graphs.gdv(spark.createDataFrame(edges, "src long, dst long"), 5).collect()}
    per_code, per_orbit = {}, {}
    for (v, code), n in want.items():
        per_code.setdefault(code, {})[v] = n
    for (v, orbit), n in got.items():
        per_orbit.setdefault(orbit, {})[v] = n
    codes = {tuple(sorted(held.items())): code for code, held in per_code.items()}
    assert len(per_code) == len(per_orbit) >= 70
    assert sorted(map(sorted, (h.items() for h in per_code.values()))) == sorted(map(sorted, (h.items() for h in per_orbit.values())))
    assert codes


def test_greedy_order(spark):
    """An order of all vertices that brings more neighbours into the window than a random one does."""
    rng = random.Random(3)
    side, names = 12, list(range(144))
    rng.shuffle(names)
    edges = [(names[a], names[b]) for i in range(side) for j in range(side) for a, b in ((side * i + j, side * i + j + 1), (side * i + j, side * (i + 1) + j)) if (b < side * (i + 1) or b - a == side) and b < side * side]
    df = spark.createDataFrame([(min(e), max(e)) for e in edges], "src long, dst long")
    labels = {r.vertex: r.label for r in relabel.greedy(df).collect()}
    assert sorted(labels.values()) == list(range(len(labels))) and set(labels) == {v for e in edges for v in e}
    near = lambda m: sum(abs(m[a] - m[b]) <= relabel.WINDOW for a, b in edges) / len(edges)
    assert near(labels) > 3 * near({v: v for v in labels})
    small = {r.vertex: r.label for r in relabel.greedy(df, bits=4).collect()}  # many blocks
    assert sorted(small.values()) == list(range(len(labels)))
    for how in ("rank", "degree", "bfs", "greedy"):
        assert relabel.relabelled(df, how).count() == len(edges)
