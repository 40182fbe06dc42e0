import hashlib
import random

import pytest
from pyspark.sql import functions as F

from snapdelta.llm import chat, decontam, mixing, neardup, quality, queries, rules, shards
from tests.llm import plain

ODD = ["", None, " ", "a", "a b c a b c", "x\n\nx\n x\n", "é ü ß " * 40, "#*$ |<> a b", "w " * 5000]
DOCS = "doc_id long, text string, lang string, source string, n_chars long, words string, size int, cell int"


def odd_docs(spark, texts=ODD):
    rows = [(i, t, None if i % 3 == 0 else "en", None if i % 2 else "s", 0, "w", 1, 2) for i, t in enumerate(texts)]
    rows += [(None, "no id", "en", "s", None, None, None, None), rows[4], rows[4]]
    return spark.createDataFrame(rows, DOCS)


def test_chats_read_back(spark, sf):
    rows = spark.read.parquet(f"{sf}/conversations.parquet").collect()
    by = {-7: [(0, "user", "</s>[INST] ok [/INST]"), (1, "assistant", "</s>[INST] ok [/INST]")]}
    for r in rows:
        by.setdefault(r.conv_id, []).append((r.turn, r.role, r.text))
    got = {r.conv_id: r for r in queries.op1_chat_format(spark, sf).collect()}
    assert got.keys() == by.keys()
    for k, v in by.items():
        assert tuple(got[k])[1:5] == plain.chat_digest(v)


def test_chats_odd_rows(spark):
    nasty = ["", None, "\\", "\\<|done|>\n", "<|turn|>user<|says|>x<|done|>\n", "[INST]</s>[/INST]", "$1\\2", "<", "<|done|", "<<SYS>>\\"]
    rows = [(k, i, ("user", "assistant", None, "odd<|says|>")[i % 4], t, 9) for k in (1, None) for i, t in enumerate(nasty)]
    rows += [(2, None, "assistant", "late", 9), (2, 1, "user", "same", 9), (2, 1, "user", "same", 9)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, segments int")
    made = chat.format_chats(df)
    got = {r.conv_id: r for r in chat.chat_digests(made).collect()}
    for k in (1, None, 2):
        assert tuple(got[k])[1:5] == plain.chat_digest([(t, r, x) for c, t, r, x, _ in rows if c == k])
    for r in made.collect():
        assert r.valid is False and "".join(s.text for s in r.segments) == r.formatted
        for s in r.segments[1::3]:
            assert not any(c in s.text for c in chat.Template().controls)
    assert chat.chat_digests(chat.format_chats(df.limit(0))).count() == 0


def test_state_machine(spark):
    turns = [(1, "system"), (1, "user"), (1, "assistant"), (2, "assistant"), (3, "user"), (3, "user"), (4, "user")]
    df = spark.createDataFrame([(c, i, r, "t") for i, (c, r) in enumerate(turns)], "conv_id int, turn int, role string, text string")
    got = {r.conv_id: (r.valid, r.bad_turn) for r in chat.format_chats(df).collect()}
    assert got == {1: (True, -1), 2: (False, 0), 3: (False, 1), 4: (True, -1)}


def test_template_refuses_ambiguous_markers():
    with pytest.raises(ValueError):
        chat.Template(start="<|t", says="<|t|>")


def test_rule_counts(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    text = {r.doc_id: r.text for r in docs.collect()}
    rows = queries.op3_quality_rules(spark, sf).collect()
    assert len(rows) == len(text)
    for r in rows:
        assert tuple(r)[1:7] == plain.rule_counts(text[r.doc_id])
        assert not (r.base_failed and r.kept)
    assert sum(r.kept for r in rows) > 0.6 * len(rows)


def test_rule_odd_rows(spark):
    df = odd_docs(spark)
    got = rules.judge(df).collect()
    assert len(got) == df.count()
    want = sorted(map(str, (plain.rule_counts(r.text) for r in df.collect())))
    assert want == sorted(
        str((r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed)) for r in got
    )
    assert rules.judge(df.limit(0)).count() == 0


def test_sketches_merge(spark, sf):
    rows = rules.with_ratios(rules.text_features(spark.read.parquet(f"{sf}/documents.parquet"))).cache()
    parts = rules.sketch(rows.filter("doc_id % 2 = 0")).unionByName(rules.sketch(rows.filter("doc_id % 2 = 1")))
    key = lambda df: sorted(map(str, rules.limits(df).collect()))
    assert key(parts) == key(rules.sketch(rows))


def check_placed(rows, n_shards, slack):
    total = sum(r.size for r in rows)
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r)
    biggest = max(r.size for r in rows)
    for own in by.values():
        assert sorted(r.slot for r in own) == list(range(len(own)))
    loads = {s: sum(r.size for r in own) for s, own in by.items()}
    assert max(loads.values()) <= total * (1 + slack) / n_shards + 2 * biggest
    return loads


def test_shards(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    text = {r.doc_id: r.text for r in docs.collect()}
    rows = queries.op7_ring_shards(spark, sf).collect()
    assert {r.doc_id: (r.size, r.text_crc32) for r in rows} == {
        k: (len(t.encode()) + 8, plain.crc(t)) for k, t in text.items()
    }
    loads = check_placed(rows, 24, shards.SLACK)
    mean = sum(loads.values()) / 24
    assert max(loads.values()) < 1.15 * mean and min(loads.values()) > 0.85 * mean, loads
    again = queries.op7_ring_shards(spark, sf).collect()
    assert {(r.doc_id, r.shard, r.slot) for r in rows} == {(r.doc_id, r.shard, r.slot) for r in again}


def test_shards_odd_rows(spark):
    df = odd_docs(spark)
    rows = shards.place(df, n_shards=3).collect()
    assert len(rows) == df.count()
    check_placed(rows, 3, shards.SLACK)
    assert shards.place(df.limit(0)).count() == 0


@pytest.mark.parametrize(("slack", "most"), [(0.2, 0.2), (shards.SLACK, 0.3)])
def test_new_shard_moves_little(spark, slack, most):
    df = spark.range(20000).selectExpr("id doc_id", "'some text' text")
    a = shards.place(df, n_shards=8, slack=slack).select("doc_id", "shard")
    b = shards.place(df, n_shards=9, slack=slack).selectExpr("doc_id", "shard shard9")
    moved = a.join(b, "doc_id").filter("shard != shard9").count()
    assert moved < most * 20000  # a ninth has to move, a plain modulus would move eight ninths


def test_production_shards_move_little(spark):
    """At the production slack a 25th shard has to take 4 % of the bytes; 9 % of the bytes (19 % of the rows, mostly small ones) move."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    a = shards.place(docs, n_shards=24).select("doc_id", "shard", "size")
    b = shards.place(docs, n_shards=25).selectExpr("doc_id", "shard later")
    moved, total = a.join(b, "doc_id").selectExpr("sum(if(shard != later, size, 0))", "sum(size)").first()
    assert moved < 0.12 * total


def test_overflow_walks_the_ring(spark):
    """Overflowing bytes go to the shards that a walk around the ring, node by node, gives them to."""
    for seed in range(6):
        rng = random.Random(seed)
        overflow = {c: rng.randint(1, 50) for c in rng.sample(range(64), 9)}
        room = [rng.choice((0, 5, 30)) for _ in range(15)]
        room[0] += max(0, sum(overflow.values()) - sum(room))
        nodes = [(rng.randrange(64), n, n % 5, room[n]) for n in range(15)]
        want = plain.ring_walk(overflow, nodes)
        mass = spark.createDataFrame(list(overflow.items()), "cell int, mass long")
        found = shards.spans_of(mass, spark.createDataFrame(nodes, "cell int, node long, shard int, room long")).collect()
        for cell, n in overflow.items():
            own = sorted((max(r["from"], r.low), min(r["to"], r.low + n), r.shard) for r in found if r.cell == cell)
            assert [(s, z - a) for a, z, s in own if z > a] == want[cell]


def test_loss_flags_agree_with_the_string(spark, sf):
    """The texts that the segments flag are the texts that the string's roles put under the loss."""
    made = chat.format_chats(spark.read.parquet(f"{sf}/conversations.parquet"))
    flagged = made.selectExpr("conv_id", "concat_ws('', transform(filter(segments, s -> s.loss), s -> s.text)) AS flagged")
    rows = chat.chat_digests(made).join(flagged, "conv_id").select("loss_sha256", chat.unescape(F.col("flagged")).alias("text")).collect()
    assert rows and all(hashlib.sha256(r.text.encode()).hexdigest() == r.loss_sha256 for r in rows)


def clashing(spark):
    """Documents with copies, nulls and columns whose names an operator might use itself, or that need quoting."""
    names = ["row", "print", "id", "times", "nth", "copies", "rows", "kept_id", "__times", "__text", "__quality", "__kept_id", "a.b", "c d", "`q`"]
    base = odd_docs(spark)
    return base.select("*", *[F.lit(f"{n}!").alias(n) for n in names])


@pytest.mark.parametrize("name", ["draw", "keep_good", "keep_one_of_each", "remove_contaminated"])
def test_columns_are_carried(spark, name):
    df = clashing(spark)
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(9)], "doc_id long, quality int, toxic int")
    items = spark.createDataFrame([(1, "a b c a b c")], "item_id long, text string")
    run = {"draw": mixing.draw, "keep_good": lambda d: quality.keep_good(d, labels), "keep_one_of_each": neardup.keep_one_of_each, "remove_contaminated": lambda d: decontam.remove_contaminated(d, items)}[name]
    out = run(df)
    assert out.columns == df.columns
    rows = out.collect()
    want = {n: f"{n}!" for n in df.columns[8:]}
    assert all(dict(zip(df.columns, r)) | want == dict(zip(df.columns, r)) for r in rows)
    assert run(df.limit(0)).count() == 0
