import random

from snapdelta import _tokenizer_assets
import pytest
import tokenizers

from snapdelta.llm import decontam, mixing, queries, secrets, tokens
from tests.llm import plain
from tests.llm.test_native import odd_docs

ITEMS = "item_id string, text string, n int"


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet").collect()


def test_decontamination(spark, sf, docs):
    items = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    got = {r.doc_id: tuple(r)[1:] for r in queries.op2_decontaminate(spark, sf).collect()}
    assert got == {d.doc_id: plain.contamination(d.text, items) for d in docs}
    assert sum(v[-1] for v in got.values()) > 5


def test_decontamination_odd_rows(spark):
    rng = random.Random(3)
    vocab = ["a", "B", "c", "éa", "1", "x-y"]
    text = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    items = [("i1", text(40)), ("i2", text(5)), ("i3", "a a"), ("i3", "a a"), ("i4", ""), (None, "c 1 c"), ("i5", None), ("i6", "..."), ("i7", text(13))]
    texts = [text(rng.randint(0, 80)) for _ in range(60)] + [items[0][1] * 2, items[8][1].upper(), "", None, "a"]
    df = odd_docs(spark, texts)
    got = decontam.find_windows(df, spark.createDataFrame([(*i, 1) for i in items], ITEMS)).collect()
    named = [(i or "", t) for i, t in items]
    want = sorted(str((d.doc_id, *plain.contamination(d.text, named)[:3])) for d in df.collect())
    assert want == sorted(str((r.doc_id, r.n_words, r.n_hit, r.n_items)) for r in got)
    empty = spark.createDataFrame([], ITEMS)
    assert {r.n_hit for r in decontam.find_windows(df, empty).collect()} == {0}
    assert decontam.find_windows(df.limit(0), empty).count() == 0
    kept = decontam.remove_contaminated(df, spark.createDataFrame([(*i, 1) for i in items], ITEMS))
    assert kept.columns == df.columns
    assert kept.count() == sum(not plain.contamination(d.text, named)[-1] for d in df.collect())


def test_mix(spark, sf, docs):
    rows = queries.op4_mix_sources(spark, sf).collect()
    size = {d.doc_id: len(plain.WORD.findall(d.text)) for d in docs}
    source = {d.doc_id: d.source for d in docs}
    total = {}
    for k, s in source.items():
        total[s] = total.get(s, 0) + size[k]
    want = plain.targets(total)
    taken = {}
    for r in rows:
        assert r["size"] == size[r.doc_id] and r.source_size == total[source[r.doc_id]] and 0 <= r.taken <= 2 * r["size"]
        assert r.target == pytest.approx(want[source[r.doc_id]])
        taken[source[r.doc_id]] = taken.get(source[r.doc_id], 0) + r.taken
    assert len(rows) == len(docs)
    for s, n in taken.items():
        assert abs(n - want[s]) < 0.01 * want[s]
    assert sorted(map(tuple, rows)) == sorted(map(tuple, queries.op4_mix_sources(spark, sf).collect()))


def test_mix_odd_rows(spark):
    df = odd_docs(spark)
    rows = mixing.mix(df).collect()
    assert len(rows) == df.count() and sum(r.taken for r in rows) == pytest.approx(1.5 * sum(r["size"] for r in rows), rel=0.05)
    assert mixing.mix(df.limit(0)).count() == 0


def test_mix_small_sources(spark):
    # 1.5 million words in two sources beside sources of 1, 3 and 60 words: all meet their targets to the word.
    sizes = {"a": [1500] * 400, "b": [1500] * 600, "c": [1], "d": [1, 0, 2], "e": [20, 40]}
    df = spark.createDataFrame([(f"{s}{i}", s, " ".join(["w"] * n)) for s, own in sizes.items() for i, n in enumerate(own)], "doc_id string, source string, text string")
    rows = mixing.mix(df).collect()
    want = plain.targets({s: sum(own) for s, own in sizes.items()})
    for s in sizes:
        own = [r for r in rows if r.source == s]
        assert abs(sum(r.taken for r in own) - want[s]) < 1 and all(r.taken <= 2 * r["size"] for r in own)
    assert sum(r.taken for r in rows) == pytest.approx(sum(want.values()), abs=1)


def test_secrets(spark, sf, docs):
    got = {r.doc_id: tuple(r)[1:5] for r in queries.op6_secrets(spark, sf).collect()}
    assert got == {d.doc_id: plain.secret_spans(d.text) for d in docs}


def test_secrets_odd_rows(spark):
    rng = random.Random(5)
    bits = ["password", "PASSWD", "secret", "Token", "api_key", "apiKey", "=", ":", " ", '"', "'", "abcdefghijkl", "0123456789abcdef", "AKIA", "ABCDEFGHIJKLMNOPQR", "é", "ſ", "K", "-", "\n", "f"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 30))) for _ in range(400)] + ["", None]
    df = odd_docs(spark, texts)
    got = secrets.scan_secrets(df).collect()
    assert sorted(str(tuple(r)[1:5]) for r in got) == sorted(str(plain.secret_spans(d.text)) for d in df.collect())
    assert secrets.scan_secrets(df.limit(0)).count() == 0


def test_secret_checksums():
    import zlib

    body = "a" * 30
    value, tail = zlib.crc32(body.encode()), ""
    for _ in range(6):
        value, r = divmod(value, 62)
        tail = secrets.BASE62[r] + tail
    find = lambda s: {k for _, k, _ in secrets.scan(s.encode(), [])}
    assert find(f"x ghp_{body}{tail} y") == {"hubtoken"}
    assert find(f"x ghp_{body}{tail[:-1]}! y") == set()
    assert find("card: 4111 1111 1111 1111") == {"card"} and find("card: 4111 1111 1111 1112") == set()
    assert find("IBAN: GB82 WEST 1234 5698 7654 32") == {"iban"} and find("IBAN: GB83 WEST 1234 5698 7654 32") == set()


def test_tokens(spark, sf, docs):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib = tokenizers.Tokenizer.from_file(path)
    count = lambda t: len(lib.encode(t or "", add_special_tokens=False).ids)
    got = {r.doc_id: tuple(r)[1:] for r in queries.op9_token_counts(spark, sf).collect()}
    assert got == {d.doc_id: (len(d.text.encode()), n := count(d.text), n > 2048) for d in docs}
    rng = random.Random(1)
    alpha = list("abAB '’sStTreĂΣςİẞé́①½٣12\t\n\u0085\xa0\x1c!?-日本한<|endoftext|>") + ["<|endoftext|>", "aaaa", "🙂"]
    texts = ["".join(rng.choice(alpha) for _ in range(rng.randint(0, 25))) for _ in range(3000)] + ["ab" * 20000, "-" * 9999]
    df = odd_docs(spark, texts)
    rows = tokens.count_tokens(df, path).collect()
    assert sorted(r.n_tokens for r in rows) == sorted(count(d.text) for d in df.collect())
    assert tokens.count_tokens(df.limit(0), path).count() == 0
