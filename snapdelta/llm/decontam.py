"""Benchmark decontamination as a prefix-filtered set join.

A window is ``size`` consecutive words of an item (all its words, if fewer).  A window is a set of ``gram``-word shingles, and
a document holds the window only if it holds all of them, so one shingle is a sufficient prefix: the rarest of
the window, ordered by how many documents of the whole corpus have it (counted in a first pass).  A second pass
over the documents emits the places of prefix shingles with the words around them; these join the windows on
the shingle; bounds of length (the document has as many words) and position (the shingle's place in the window
leaves room on both sides) come before the exact comparison of the words.

Only bit maps of a fixed size, never the benchmark itself, are sent to the tasks; false hits of the bit map
vanish in the join.  Verdicts go by text, so copies agree.

Defined results: null and empty texts have no words and no hits; null item ids count as the empty string's item in the digest,
null item texts have no window; repeated items count once per id; empty tables give no hits; extra columns are ignored;
texts of any length are read whole.  A popular passage joins its hits by a shuffle that adaptive skew handling splits.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.llm.bitmaps import bit_map, in_map
from snapdelta.llm.textscan import ALNUM, gram_rows, grams, slabs, word_hashes, words
from snapdelta.scratch import materialise
from snapdelta.ship import arrow_map

SIZE = 13
GRAM = 4
MAP_BITS = 24
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


def _spelt(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> list[bytes]:
    raw = data.tobytes().translate(_LOWER)
    return [raw[a:z] for a, z in zip(starts.tolist(), ends.tolist(), strict=True)]


def benchmark_windows(items: DataFrame, size: int, gram: int) -> DataFrame:
    """item_id, window (its words), n, shingles: one row per distinct window of an item."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("item_id").to_pylist()
            rows: list[tuple] = []
            for lo, hi, data, offsets in slabs(batch.column("text")):
                starts, ends, first = words(data, offsets, ALNUM)
                spelt, hashes = _spelt(data, starts, ends), word_hashes(data, starts, ends)
                for r in range(hi - lo):
                    a, z = int(first[r]), int(first[r + 1])
                    n = min(size, z - a)
                    own = grams(hashes[a:z], min(gram, n)) if n else ()
                    width = n - min(gram, n) + 1
                    seen = set()
                    for i in range(z - a - n + 1) if n else ():
                        window = b" ".join(spelt[a + i : a + i + n]).decode()
                        if window not in seen:
                            seen.add(window)
                            rows.append((ids[lo + r], window, n, own[i : i + width].view(np.int64).tolist()))
            if rows:
                a, b, c, d = zip(*rows, strict=True)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(a, pa.string()), pa.array(b, pa.string()), pa.array(c, pa.int32()), pa.array(d, pa.list_(pa.int64()))],
                    names=["item_id", "window", "n", "shingles"],
                )

    bare = items.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item_id"), "text")
    return bare.transform(arrow_map, cut, "item_id string, window string, n int, shingles array<long>")


def _gram_hits(hashes: np.ndarray, first: np.ndarray, lengths: list[int], table: np.ndarray) -> list[tuple]:
    """For each gram length: (length, row, place in the row, hash) of the grams that the bit map holds."""
    out = []
    for k in lengths:
        at, begin = gram_rows(first, k)
        own = grams(hashes, k)[at] if len(at) else np.zeros(0, np.uint64)
        hit = np.flatnonzero(in_map(own, table, MAP_BITS))
        row = np.searchsorted(begin, hit, side="right") - 1
        out.append((k, row, at[hit] - first[row], own[hit]))
    return out


def document_frequency(docs: DataFrame, table, lengths: list[int]) -> DataFrame:
    """hash, df: in how many documents each shingle of the benchmark occurs."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.frombuffer(table.value, np.uint8)
        for batch in batches:
            got = []
            for _, _, data, offsets in slabs(batch.column("text")):
                starts, ends, first = words(data, offsets, ALNUM)
                for _, row, _, own in _gram_hits(word_hashes(data, starts, ends), first, lengths, bits):
                    pairs = np.unique(np.rec.fromarrays([own, row], names="h,r"))
                    got.append(pairs["h"])
            hashes, n = np.unique(np.concatenate(got), return_counts=True) if got else (np.zeros(0, np.uint64), np.zeros(0, int))
            yield pa.RecordBatch.from_arrays([pa.array(hashes.view(np.int64)), pa.array(n, pa.int64())], names=["hash", "n"])

    return docs.select("text").transform(arrow_map, count, "hash long, n long").groupBy("hash").agg(F.sum("n").alias("df"))


def candidates(docs: DataFrame, table, lengths: list[int], size: int) -> DataFrame:
    """doc_id, row, n_words, hits(hash, place, around, before) of every document."""
    kind = pa.struct([("hash", pa.int64()), ("place", pa.int32()), ("around", pa.list_(pa.string())), ("before", pa.int32())])

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits = np.frombuffer(table.value, np.uint8)
        for batch in batches:
            counts: list[int] = []
            hits: list[list[dict]] = []
            for _, _, data, offsets in slabs(batch.column("text")):
                starts, ends, first = words(data, offsets, ALNUM)
                counts += np.diff(first).tolist()
                own_rows: list[list[dict]] = [[] for _ in range(len(first) - 1)]
                for k, row, place, own in _gram_hits(word_hashes(data, starts, ends), first, lengths, bits):
                    for r, p, h in zip(row.tolist(), place.tolist(), own.view(np.int64).tolist(), strict=True):
                        a, z = int(first[r]), int(first[r + 1])
                        lo, hi = max(a, a + p - size + k), min(z, a + p + size)
                        around = [w.decode() for w in _spelt(data[starts[lo] : ends[hi - 1]], starts[lo:hi] - starts[lo], ends[lo:hi] - starts[lo])]
                        own_rows[r].append({"hash": h, "place": p, "around": around, "before": a + p - lo})
                hits += own_rows
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in batch.schema.names if c != "text"), pa.array(counts, pa.int64()), pa.array(hits, pa.list_(kind))],
                names=[*(c for c in batch.schema.names if c != "text"), "n_words", "hits"],
            )

    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, print long, n_words long, hits array<struct<hash:long,place:int,around:array<string>,before:int>>"
    return docs.select("doc_id", F.xxhash64("text").alias("print"), "text").transform(arrow_map, emit, schema)


def union_length(spans: DataFrame, key: str) -> DataFrame:
    """key, n_hit: how many words the intervals [begin, end) of a row cover."""
    seen = F.max("end").over(Window.partitionBy(key).orderBy("begin", "end").rowsBetween(Window.unboundedPreceding, -1))
    fresh = F.col("end") - F.greatest(F.col("begin"), F.coalesce(seen, F.lit(0)))
    return spans.select(key, F.greatest(fresh, F.lit(0)).alias("fresh")).groupBy(key).agg(F.sum("fresh").cast("long").alias("n_hit"))


def find_windows(docs: DataFrame, items: DataFrame, size: int = SIZE, gram: int = GRAM) -> DataFrame:
    """doc_id, print, n_words, n_hit, n_items, items, contaminated of every row (print: hash of the text)."""
    spark = docs.sparkSession
    context = spark.sparkContext
    found = materialise(benchmark_windows(items, size, gram), "bench-windows")
    each = found.withColumn("hash", F.explode("shingles"))
    lengths = sorted({min(gram, r.n) for r in found.select("n").distinct().collect()})  # at most ``gram`` values
    all_grams = context.broadcast(bit_map(each.select("hash"), MAP_BITS))
    df = document_frequency(docs, all_grams, lengths)
    # The rarest shingle of each distinct window and its place in the window.
    windows = found.select("window", "n", "shingles").distinct().select("window", "n", F.posexplode("shingles").alias("offset", "hash"))
    prefix = (
        windows.join(df, "hash", "left")
        .groupBy("window", "n")
        .agg(F.min(F.struct(F.coalesce("df", F.lit(0)).alias("df"), "hash", "offset")).alias("best"))
        .filter("best.df > 0")  # a shingle that no document has ends the search for its window
        .select("window", "n", "best.hash", "best.offset")
    )
    prefix = materialise(prefix, "bench-prefix")
    rare = context.broadcast(bit_map(prefix.select("hash"), MAP_BITS))
    rows = candidates(docs, rare, lengths, size).withColumn("row", F.monotonically_increasing_id())
    rows = materialise(rows, "bench-candidates")

    hits = rows.filter(F.size("hits") > 0).select("row", "n_words", F.explode("hits").alias("hit")).select("row", "n_words", "hit.*")
    fits = (F.col("place") >= F.col("offset")) & (F.col("place") - F.col("offset") + F.col("n") <= F.col("n_words")) & (F.col("n") <= F.col("n_words"))
    there = F.concat_ws(" ", F.slice("around", F.col("before") - F.col("offset") + 1, F.col("n")))
    exact = (
        hits.join(prefix, "hash")
        .filter(fits)
        .filter(there == F.col("window"))
        .select("row", "window", (F.col("place") - F.col("offset")).alias("begin"), (F.col("place") - F.col("offset") + F.col("n")).alias("end"))
    )
    exact = materialise(exact, "bench-exact")
    covered = union_length(exact.select("row", "begin", "end").distinct(), "row")
    named = (
        exact.select("row", "window").distinct()
        .join(found.select("window", "item_id"), "window")
        .groupBy("row")
        .agg(F.sort_array(F.collect_set("item_id")).alias("items"))
    )
    none = F.array().cast("array<string>")
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    return (
        rows.select("row", "doc_id", "print", "n_words")
        .join(covered.join(named, "row"), "row", "left")
        .select(
            "doc_id",
            "print",
            "n_words",
            n_hit.alias("n_hit"),
            F.coalesce("items", none).alias("items"),
        )
        .withColumn("n_items", F.size("items").cast("long"))
        .withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))
    )


def items_digest(items: Column) -> Column:
    return F.sha2(F.concat_ws(",", items), 256)


def remove_contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The rows of ``docs`` that are not contaminated, with their own columns."""
    bad = find_windows(docs, items).filter("contaminated").select("doc_id", "print").distinct()
    bad = materialise(bad.select(F.col("doc_id").alias("__bad_id"), F.col("print").alias("__bad_print")), "bench-bad")
    return docs.join(bad, docs["doc_id"].eqNullSafe(bad["__bad_id"]) & (F.xxhash64(docs["text"]) == bad["__bad_print"]), "left_anti")
