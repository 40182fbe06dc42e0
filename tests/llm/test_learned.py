import zlib

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from snapdelta.llm import mixing, quality, queries, toxicity
from tests.llm import plain
from tests.llm.test_native import odd_docs

LABELS = "doc_id long, quality int, toxic int"


@pytest.mark.parametrize(("name", "label", "modulus", "held", "least"), [("op8_toxicity", "toxic", 5, 0, 0.9), ("op10_quality", "quality", 3, 1, 0.95)])
def test_held_out_accuracy(spark, sf, name, label, modulus, held, least):
    labels = {r.doc_id: r[label] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = queries.QUERIES[name](spark, sf).collect()
    assert len(rows) == 1000
    for r in rows:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % modulus == held)
        assert 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5)
    out = [r for r in rows if r.held_out and r.doc_id in labels]
    assert sum(r.predicted == labels[r.doc_id] for r in out) >= least * len(out)


def test_offending_sentence(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    rows = toxicity.score_toxicity(docs, labels).filter("size(spans) > 0").join(docs, "doc_id").collect()
    assert rows
    for r in rows:
        for a, z in (map(int, s.split(":")) for s in r.spans):
            assert 0 <= a < z <= len(r.text)


def test_scores_of_odd_rows(spark):
    df = odd_docs(spark)
    some = spark.createDataFrame([(i, i % 2, i % 2) for i in range(9)] + [(None, 1, 1), (3, None, None)], LABELS)
    for labels in (some, some.limit(0)):
        for rows in (toxicity.score_toxicity(df, labels), quality.score_quality(df, labels)):
            got = rows.collect()
            assert len(got) == df.count() and all(0 <= r.score <= 1 for r in got)
    assert quality.score_quality(df.limit(0), some).count() == 0
    assert quality.keep_good(df, some).columns == df.columns


def test_draw_odd_rows(spark):
    df = odd_docs(spark)
    drawn = mixing.draw(df)
    assert drawn.columns == df.columns and drawn.count() <= 2 * df.count()
    assert mixing.draw(df.limit(0)).count() == 0


def test_pipeline(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen, now = [docs.count()], docs
    for _, stage in corpus_pipeline.STAGES[:-1]:
        now = stage(spark, now, sf).cache()
        assert now.columns == docs.columns and now.exceptAll(now.limit(0)).join(docs, docs.columns, "left_anti").count() == 0
        seen.append(now.count())
    assert seen[0] > seen[1] > seen[2] >= seen[3] > 0.6 * seen[0] and seen[4] > seen[3]
    assert corpus_pipeline.run(spark, sf).count() == seen[4]


def test_schedule(spark, sf):
    """Words taken are those of a walk through the schedule slot by slot, and a prefix of it is close to the weights."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").filter("doc_id < 300")
    order = F.xxhash64(F.lit("mix"), "doc_id", F.xxhash64("text"))
    rows = [(r.doc_id, r.source, r.size) for r in docs.select("doc_id", "source", mixing.n_words(F.col("text")).alias("size"), order.alias("o")).orderBy("o").collect()]
    sizes = docs.select("doc_id", "source", mixing.n_words(F.col("text")).alias("size"))
    targets = mixing.shares(mixing.source_targets(sizes))
    shares = {r.source: r.share for r in targets.orderBy("index").collect()}
    for block in (64, 1024):
        want = plain.mix_taken(rows, shares, block, mixing.GOLDEN, mixing.POINTS)
        got = mixing.mix(docs, block=block).collect()
        assert {r.doc_id: r.taken for r in got} == want
    slots = mixing.slots_of(targets, 64).collect()
    total = sum(shares.values())
    names = {r["index"]: r.source for r in targets.collect()}
    for n in (200, len(slots)):
        for index, source in names.items():
            seen = sum(r["index"] == index for r in slots if r.slot < n)
            assert abs(seen - n * shares[source] / total) <= 3


def test_pipeline_of_odd_rows(spark, sf, tmp_path):
    """The stages on nulls, empty texts, repeated rows and an empty table."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = odd_docs(spark).select(docs.columns)
    some = docs.filter("doc_id < 100")
    for name, rows in (("odd", some.unionByName(odd).unionByName(some)), ("none", docs.limit(0))):
        where = str(tmp_path / name)
        rows.write.parquet(f"{where}/documents.parquet")
        for t in ("labels", "benchmark"):
            spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{where}/{t}.parquet")
        out = corpus_pipeline.run(spark, where)
        assert out.columns == ["doc_id", "size", "text_crc32", "shard", "slot"]
        n = out.count()
        assert n > 0 if name == "odd" else n == 0
