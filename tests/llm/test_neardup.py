import random

import pytest

from snapdelta.llm import components, neardup, queries
from tests.llm import plain
from tests.llm.test_native import odd_docs


def test_components(spark):
    rng = random.Random(2)
    edges = [(i, i + 1) for i in range(40)] + [(100 + rng.randint(0, 60), 100 + rng.randint(0, 60)) for _ in range(50)] + [(7, 7)]
    parent = {}
    for a, b in edges:
        x, y = parent.setdefault(a, {a}), parent.setdefault(b, {b})
        if x is not y:
            x |= y
            parent.update(dict.fromkeys(y, x))
    got = dict(map(tuple, components.connected_components(spark.createDataFrame(edges, "a long, b long")).collect()))
    assert got == {k: min(v) for k, v in parent.items() if len(v) > 1}


def test_near_duplicates(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()
    want = plain.near_groups([tuple(d) for d in docs])
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in queries.op5_near_duplicates(spark, sf).collect()}
    assert got == want


def family(rng, base, n, edits):
    out = []
    for _ in range(n):
        w = list(base)
        for _ in range(rng.randint(0, edits)):
            w[rng.randrange(len(w))] = f"x{rng.randrange(10**6)}"
        out.append(" ".join(w))
    return out


def test_large_families(spark, monkeypatch):
    """A family around the threshold, a passage that all share, and buckets split by further bands."""
    rng = random.Random(4)
    word = lambda: f"w{rng.randrange(10**5)}"
    passage = [word() for _ in range(60)]
    texts = family(rng, [word() for _ in range(100)], 150, 9)
    texts += [" ".join(passage + [word() for _ in range(60)]) for _ in range(150)]
    texts += family(rng, passage + [word() for _ in range(30)], 60, 4)
    rows = list(enumerate(texts))
    rng.shuffle(rows)
    want = plain.near_groups(rows)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for block, mass in ((2048, 2_000_000), (20, 2_000)):
        monkeypatch.setattr(neardup, "BLOCK", block)
        monkeypatch.setattr(neardup, "MASS", mass)
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.link(df, size=4).collect()}
        assert got == want


def test_odd_rows(spark):
    df = odd_docs(spark)
    rows = neardup.link(df).collect()
    assert len(rows) == df.count()
    none = [r for r in rows if r.n_shingles == 0]
    assert none and all(r.component_id == r.doc_id for r in none)
    kept = neardup.keep_one_of_each(df)
    assert kept.columns == df.columns
    texts = [r.text for r in kept.collect() if r.text and r.text.strip()]
    assert len(texts) == len(set(texts))
    assert neardup.link(df.limit(0)).count() == 0


def test_other_thresholds(spark):
    rng = random.Random(5)
    base = [f"w{i}" for i in range(30)]
    texts = [" ".join(base), " ".join([*base[:22], *[f"v{i}" for i in range(8)]]), *family(rng, base, 40, 12)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for percent in (50, 60, 100):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.link(df, size=4, percent=percent).collect()}
        assert got == plain.near_groups(list(enumerate(texts)), 4, percent)
    assert neardup.shape(80) == (32, 4)
    for bad in (0, 3, 101):
        with pytest.raises(ValueError):
            neardup.shape(bad)


def test_recall(spark):
    """Documents whose id 50 divides, against all documents: every pair at the threshold or above is linked."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text").collect()
    sets = {r.doc_id: plain.shingle_set(r.text, 4) for r in docs}
    asked = [k for k in sets if k % 50 == 0]
    wanted = set().union(*(sets[k] for k in asked))
    holders = {}
    for k, own in sets.items():
        for x in own & wanted:
            holders.setdefault(x, []).append(k)
    pairs = []
    for k in asked:
        shared = {}
        for x in sets[k]:
            for other in holders[x]:
                shared[other] = shared.get(other, 0) + 1
        pairs += [(k, o) for o, n in shared.items() if o != k and 100 * n >= 80 * (len(sets[k]) + len(sets[o]) - n)]
    df = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    comp = {r.doc_id: r.component_id for r in neardup.link(df, size=4).collect()}
    found = sum(comp[a] == comp[b] for a, b in pairs)
    print(f"{found} of {len(pairs)} pairs linked")
    assert pairs and found == len(pairs)
