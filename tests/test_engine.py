import os
import random

import duckdb
import pytest
from pyspark.sql import functions as F

from snapdelta.functions import columns
from snapdelta.operators import chunking, classify, graphs, regions
from snapdelta.plans import catalog, lineage, packing, registry

SMALL = "/root/testdata/sf0.001"
EXACT = [
    "chunk_benchmark", "digest_md5", "label_mix_orders", "shift_documents_spatial", "heap_layout", "regions_example", "regions_orders",
    "regions_vectors_rotated", "regions_by_digest", "delta_tree", "delta_bitmap", "pack_offsets", "restore_each", "restore_bitmap",
    "verify_lineage", "snapshot_diff_runs", "edges_race", "gdv_k3_road", "stream_counters",
]


def rows_of(columns_, rows):
    order = sorted(range(len(columns_)), key=lambda i: columns_[i])
    plain = lambda v: v if v is None or isinstance(v, str) else str(v) if hasattr(v, "isoformat") else round(float(v), 6)
    return sorted(columns_), sorted(repr([plain(r[i]) for i in order]) for r in rows)


@pytest.mark.parametrize("name", EXACT)
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in os.listdir(SMALL):
        con.execute(f"CREATE VIEW {t.partition('.')[0]} AS SELECT * FROM '{SMALL}/{t}'")
    want = con.execute(registry.ORACLES[name])
    names, rows = [d[0] for d in want.description], want.fetchall()
    df = registry.QUERIES[name](spark, SMALL)
    assert rows_of(df.columns, df.collect()) == rows_of(names, rows)


def sequential(snaps):
    """Regions of one lineage by a walk over positions and levels; snaps: lists of contents."""
    record, before, out = {}, [], []
    for s, now in enumerate(snaps):
        label, level = {}, {}
        for p, c in enumerate(now):
            if p < len(before) and before[p] == c:
                continue
            label[p] = "SHIFT" if (0, c) in record else "FIRST"
            record.setdefault((0, c), (s, p))
            level[p] = c
        kinds = {(0, p): (k, level[p]) for p, k in label.items()}
        merged = {k: v for k, v in kinds.items() if v[0] == "FIRST"}
        moved = {k: v for k, v in kinds.items() if v[0] == "SHIFT"}
        for kind, nodes in (("FIRST", merged), ("SHIFT", moved)):
            lev = 0
            while any(k[0] == lev for k in nodes):
                for (own, i) in [k for k in nodes if k[0] == lev and k[1] % 2 == 0]:
                    if (own, i + 1) in nodes:
                        d = (nodes[own, i][1], nodes[own, i + 1][1])
                        if kind == "FIRST":
                            record.setdefault((lev + 1, d), (s, i // 2))
                            nodes[lev + 1, i // 2] = (kind, d)
                        elif (lev + 1, d) in record:
                            nodes[lev + 1, i // 2] = (kind, d)
                lev += 1
            for (lev, i), (_, d) in nodes.items():
                if (lev + 1, i // 2) not in nodes:
                    src = record[lev, d] if kind == "SHIFT" else (None, None)
                    out.append((s, kind, lev, i, *src))
        before = now
    return out


def test_random_lineages(spark):
    """Runs give the regions of a sequential walk, and everything restores exactly."""
    rng = random.Random(7)
    rows, want = [], []
    for n in range(40):
        snaps = [[rng.choice("abcdefgh") for _ in range(rng.randint(1, 21))]]
        for _ in range(4):
            now = list(snaps[-1])
            for _ in range(rng.randint(0, 4)):
                a, b, k = rng.randrange(len(now)), rng.randrange(len(now)), rng.choice((1, 2, 4, 8))
                now[b : b + k] = now[a : a + k] if rng.random() < 0.7 else [rng.choice("ijklmnop") for _ in now[b : b + k]]
            snaps.append(now[: len(snaps[0])] + [rng.choice("xyz") for _ in range(len(snaps[0]) - len(now))])
        want += [(f"s{n}", *r) for r in sequential(snaps)]
        rows += [(f"s{n}", s, p, c, 1) for s, now in enumerate(snaps) for p, c in enumerate(now)]
    chunks = spark.createDataFrame(rows, "stream_id string, snap_id int, pos long, content string, n_bytes long")
    labelled = classify.classify(chunking.leaves(chunks)).cache()
    found = regions.regions(labelled).cache()
    got = [(r.stream_id, r.snap_id, r.kind, r.level, r.idx, r.src_snap, None if r.src_pos is None else r.src_pos >> r.level) for r in found.collect()]
    assert sorted(map(str, got)) == sorted(map(str, want))
    deltas = packing.pack(labelled, chunks, found=found).cache()
    read = packing.restore(deltas).select("stream_id", "snap_id", "pos", F.col("piece").cast("string"))
    assert sorted(map(tuple, read.collect())) == sorted(r[:4] for r in rows)
    back = lineage.restore(found, lineage.payload(labelled, chunks), lineage.extents(labelled))
    assert sorted(map(tuple, back.collect())) == sorted(r[:4] for r in rows)
    again = lineage.restore_bitmap(labelled, chunks).select("stream_id", "snap_id", "pos", "content")
    assert sorted(map(tuple, again.collect())) == sorted(r[:4] for r in rows)


def test_worked_example(spark):
    rows = catalog.labelled(spark, SMALL, "example")
    last = {m: lineage.manifest(rows, m).filter("snap_id = 1").first() for m in lineage.METHODS}
    assert {m: r.bytes_total - columns.HEADER_BYTES for m, r in last.items()} == {"full": 512, "bitmap": 449, "flat": 308, "tree": 284}
    assert (last["flat"].n_entries, last["tree"].n_entries) == (7, 3)


def test_orbits(spark):
    assert len({o for k in (2, 3, 4, 5) for _, _, o in graphs.orbit_table(k)}) == 73
    star = spark.createDataFrame([(0, i) for i in range(1, 5)], "src long, dst long")
    got = {(r.vertex, r.orbit): r.n for r in graphs.gdv(star, 4).collect()}
    assert got[0, 0] == 4 and got[0, 2] == 6 and got[0, 7] == 4 and got[1, 6] == 3


def test_guard():
    for size in (0, 16, 31):
        with pytest.raises(ValueError):
            columns.check_chunk_size(size)
    with pytest.warns(UserWarning):
        columns.check_chunk_size(32)
    columns.check_chunk_size(33)
