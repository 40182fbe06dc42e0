"""Near-duplicate documents: hash minima with banding, verification of signatures, exact check, components.

A document's set holds the hashes of its distinct ``shingle``-word runs.  Equal sets collapse to one representative
first, so copies never meet each other.  Representatives get ``bands * rows`` minima of universal hash functions; a
band's minima name a bucket.  A bucket is never paired with itself as a whole:

1. every member meets one pivot of its bucket (another one in each band), pairs pass the estimate of their
   signatures and then the exact comparison of both sets, and star rounds join them to components;
2. buckets in which several components remain are searched exactly for links across components only.  Buckets with the
   same least component form one group; groups of bounded size are searched in one task each through an
   inverted index over the full sets, which returns only links that join what was not joined before.  Larger buckets are first split by
   the minima of further bands, which near copies share in most bands, and at last compared chunk by chunk.

With a similarity at the threshold a pair misses all bands with a probability of 5e-8 at most (``shape`` derives their number from the
threshold: 32 of 4 minima at 0.8), or the estimate's lower bound, six standard deviations below the threshold, with 1e-9.
In a bucket too large for one task that is split k times, a pair is also lost if it shares no more than k bands: at 0.8 with a
probability of 1.1e-6, 1.2e-5 or 9.1e-5 for k = 1, 2 or 3.  That matters only where the pair is the sole tie between two components.
The exact check has no false links.  Frequent band keys, pivots and star centres are reduced before they join; the joins that carry a
frequent pivot's text to its partners rest on the engine's adaptive splitting of skewed partitions.

Defined results: documents without words are linked with nothing; null ids are linked like others, come last
in the order of ids and so name a component only where all its ids are null; repeated rows are copies, of which
``best_row`` names one; an empty table gives an empty table; extra columns are ignored (``keep_one_of_each`` carries them,
whatever their names); texts of any length are compared whole.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.llm.bitmaps import possible_rows
from snapdelta.llm.components import connected_components
from snapdelta.llm.names import carried, named, restored
from snapdelta.llm.textscan import SPACED, grams, mix, slabs, word_hashes, words
from snapdelta.scratch import materialise
from snapdelta.ship import arrow_map

SHINGLE = 5
PERCENT = 80
#: chance to share no band at exactly the threshold, and the most minima spent on that
MISS = 5e-8
MINIMA = 256
#: members of a bucket that are compared in one task; larger buckets are split by further bands
BLOCK = 2048
#: shingles of a bucket that are compared in one task
MASS = 2_000_000
#: how often large buckets are split by further bands before they are compared chunk by chunk
SPLITS = 3
_SLICE = 1 << 14


def shape(percent: int) -> tuple[int, int]:
    """Bands and minima in each: the longest bands with which a pair at the threshold misses all of them no oftener than ``MISS``."""
    if not 0 < percent <= 100:
        raise ValueError(f"a similarity of {percent} percent is none")
    for rows in (4, 3, 2, 1):
        hit = (percent / 100) ** rows
        bands = 1 if hit == 1 else math.ceil(math.log(MISS) / math.log1p(-hit))
        if bands * rows <= MINIMA:
            return bands, rows
    raise ValueError(f"a similarity of {percent} percent needs more than {MINIMA} minima")


def _hash_family(n: int) -> tuple[np.ndarray, np.ndarray]:
    seeds = mix(np.arange(1, 2 * n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return seeds[:n] | np.uint64(1), seeds[n:]


def shingle_sets(data: np.ndarray, offsets: np.ndarray, size: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of every row; shorter texts are one shingle, texts without words none."""
    starts, ends, first = words(data, offsets, SPACED)
    hashes = word_hashes(data, starts, ends)
    runs = grams(hashes, size)
    sets = []
    for a, z in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if z - a >= size:
            own = np.sort(runs[a : z - size + 1])
            sets.append(own[np.append(True, own[1:] != own[:-1])])
        else:
            sets.append(grams(hashes[a:z], z - a) if z > a else np.zeros(0, np.uint64))
    return sets


def minima(sets: list[np.ndarray], n: int) -> np.ndarray:
    """Row i: the minima of ``n`` universal hash functions over set i (32 bits each); sets must not be empty."""
    a, b = _hash_family(n)
    out = np.full((len(sets), n), 0xFFFFFFFF, np.uint32)
    lo = 0
    while lo < len(sets):
        hi, total = lo, 0
        while hi < len(sets) and (hi == lo or total + len(sets[hi]) <= _SLICE):
            total += len(sets[hi])
            hi += 1
        for flat, heads in _pieces(sets[lo:hi]):
            for k in range(n):
                h = ((flat * a[k] + b[k]) >> np.uint64(32)).astype(np.uint32)
                out[lo:hi, k] = np.minimum(out[lo:hi, k], np.minimum.reduceat(h, heads))
        lo = hi
    return out


def _pieces(sets: list[np.ndarray]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Several small sets end to end, or one large set piece by piece."""
    if len(sets) == 1:
        for at in range(0, len(sets[0]), _SLICE):
            yield sets[0][at : at + _SLICE], np.zeros(1, np.int64)
    else:
        yield np.concatenate(sets), np.concatenate(([0], np.cumsum([len(s) for s in sets[:-1]])))


def describe(docs: DataFrame, size: int, bands: int, rows: int) -> DataFrame:
    """doc_id, print (hash of the text), n_shingles, digest of the set and signature of every row (null without words)."""
    n = bands * rows

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts: list[int] = []
            digests: list[bytes | None] = []
            signs: list[bytes | None] = []
            for _, _, data, offsets in slabs(batch.column("text")):
                sets = shingle_sets(data, offsets, size)
                full = [s for s in sets if len(s)]
                own = iter(minima(full, n))
                counts += map(len, sets)
                digests += [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]
                signs += [next(own).tobytes() if len(s) else None for s in sets]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("print"), pa.array(counts, pa.int64()), pa.array(digests, pa.binary()), pa.array(signs, pa.binary())],
                names=["doc_id", "print", "n_shingles", "digest", "sign"],
            )

    bare = docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.xxhash64("text").alias("print"), "text")
    return bare.transform(arrow_map, run, "doc_id long, print long, n_shingles long, digest binary, sign binary")


def band_keys(reps: DataFrame, bands: int, rows: int) -> DataFrame:
    """rep, band, key: the bucket of every representative in every band."""
    width = 4 * rows
    keys = F.transform(
        F.sequence(F.lit(0), F.lit(bands - 1)),
        lambda i: F.xxhash64(i, F.substring(F.col("sign"), i * width + 1, F.lit(width))),
    )
    return reps.select("rep", F.posexplode(keys).alias("band", "key"))


def estimate_passes(pairs: DataFrame, signs: DataFrame, n: int, least: int, percent: int) -> DataFrame:
    """Pairs whose sizes allow the similarity and whose signatures agree in ``least`` places."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            left, right = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint32).reshape(-1, n) for c in ("sign_a", "sign_b"))
            ok = pa.array((left == right).sum(axis=1) >= least)
            yield batch.select(["a", "b"]).filter(ok)

    a = signs.select(F.col("rep").alias("a"), F.col("sign").alias("sign_a"), F.col("n_shingles").alias("n_a"))
    b = signs.select(F.col("rep").alias("b"), F.col("sign").alias("sign_b"), F.col("n_shingles").alias("n_b"))
    fits = 100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b")
    return pairs.join(a, "a").join(b, "b").filter(fits).select("a", "b", "sign_a", "sign_b").transform(arrow_map, run, "a long, b long")


def verified(pairs: DataFrame, texts: DataFrame, size: int, percent: int) -> DataFrame:
    """Pairs whose full sets have the similarity."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            both = [[s for _, _, d, o in slabs(batch.column(c)) for s in shingle_sets(d, o, size)] for c in ("text_a", "text_b")]
            ok = []
            for x, y in zip(*both, strict=True):
                shared = len(np.intersect1d(x, y, assume_unique=True))
                ok.append(100 * shared >= percent * (len(x) + len(y) - shared))
            yield batch.select(["a", "b"]).filter(pa.array(ok, pa.bool_()))

    a = texts.select(F.col("rep").alias("a"), F.col("text").alias("text_a"))
    b = texts.select(F.col("rep").alias("b"), F.col("text").alias("text_b"))
    return pairs.join(a, "a").join(b, "b").select("a", "b", "text_a", "text_b").transform(arrow_map, run, "a long, b long")


def spanning_links(sets: list[np.ndarray], comp: np.ndarray, percent: int) -> Iterator[tuple[int, int]]:
    """Links between members of different components, each of which joins two groups not joined before.

    Shared shingles are counted through an inverted index; members of the most frequent component need no search of their own.
    """
    m = len(sets)
    _, root = np.unique(comp, return_inverse=True)
    size = np.array([len(s) for s in sets])
    flat = np.concatenate(sets)
    owner = np.repeat(np.arange(m), size)
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    names, begin = np.unique(flat, return_index=True)
    begin = np.append(begin, len(flat))
    for i in np.flatnonzero(root != np.bincount(root).argmax()).tolist():
        at = np.searchsorted(names, sets[i])
        a, n = begin[at], begin[at + 1] - begin[at]
        a, n = a[n > 1], n[n > 1]
        if not len(a):
            continue
        where = np.arange(n.sum()) + np.repeat(a - np.concatenate(([0], np.cumsum(n)[:-1])), n)
        shared = np.bincount(owner[where], minlength=m)
        near = np.flatnonzero((100 * shared >= percent * (size + size[i] - shared)) & (root != root[i]))
        for j in near.tolist():
            if root[j] != root[i]:
                root[root == root[i]] = root[j]
                yield i, j


def across_components(members: DataFrame, texts: DataFrame, size: int, percent: int) -> DataFrame:
    """Exact links across components within each group ``key`` of (key, rep, comp); at most members - 1 for each group."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, own = None, []

        def flush():
            if len(own) > 1:
                rep, comp, held = zip(*own, strict=True)
                links = [(rep[i], rep[j]) for i, j in spanning_links(list(held), np.array(comp), percent)]
                if links:
                    a, b = zip(*links, strict=True)
                    yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

        for batch in batches:
            sets = (s for _, _, d, o in slabs(batch.column("text")) for s in shingle_sets(d, o, size))
            columns = (batch.column(c).to_pylist() for c in ("key", "rep", "comp"))
            for k, rep, comp, held in zip(*columns, sets, strict=True):
                if k != key:
                    yield from flush()
                    key, own = k, []
                own.append((rep, comp, held))
        yield from flush()

    dealt = members.join(texts, "rep").select("key", "rep", "comp", "text").repartition("key").sortWithinPartitions("key")
    return dealt.transform(arrow_map, run, "a long, b long").distinct()


def rep_texts(docs: DataFrame, described: DataFrame, reps: DataFrame) -> DataFrame:
    """rep, text of the representatives in ``reps``."""
    wanted = described.join(reps.distinct(), described["row"] == reps["rep"]).select("rep", F.col("doc_id").alias("id"), "print")
    wanted = materialise(wanted, "near-wanted")
    bare = docs.select(docs["doc_id"].cast("long").alias("doc_id"), F.xxhash64("text").alias("own"), "text")
    bare = possible_rows(bare, "own", wanted.select(F.col("print").alias("hash")))  # few texts travel
    found = bare.join(wanted, bare["doc_id"].eqNullSafe(wanted["id"]) & (bare["own"] == wanted["print"])).select("rep", "text")
    return materialise(found.groupBy("rep").agg(F.first("text").alias("text")), "near-texts")  # repeated rows


def unresolved(keys: DataFrame, comps: DataFrame, sizes: DataFrame, least: int) -> DataFrame:
    """Rows of the buckets of ``least`` members or more in which two components or more remain.

    key, band, rep, comp, n_shingles, n and mass (members and shingles of the bucket) and lo (its least component).
    """
    labelled = keys.join(comps, keys["rep"] == comps["node"], "left").select("key", "band", "rep", F.coalesce("component", "rep").alias("comp"))
    labelled = labelled.join(sizes, "rep")
    open_keys = (
        labelled.groupBy("key")
        .agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("n"), F.sum("n_shingles").alias("mass"))
        .filter((F.col("lo") != F.col("hi")) & (F.col("n") >= least))
        .drop("hi")
    )
    return labelled.join(open_keys, "key")


def fits_one_task() -> Column:
    """Groups bounded in members and shingles; few members go to one task whatever their length, as splitting them only repeats their texts."""
    return (F.col("n") <= BLOCK) & ((F.col("mass") <= MASS) | (F.col("n") <= 64))


def deal(rest: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(groups for one task each, rows of buckets too large for one task).

    Buckets with the same least component hold mostly the same members and form one group where that fits.
    """
    clustered = rest.select(F.xxhash64(F.lit("cluster"), "lo").alias("cluster"), "rep", "comp", "n_shingles").distinct()
    facts = clustered.groupBy("cluster").agg(F.count("*").alias("n"), F.sum("n_shingles").alias("mass"))
    fit = materialise(facts.filter(fits_one_task()).select("cluster"), "near-fit")
    groups = clustered.join(fit, "cluster").select(F.col("cluster").alias("key"), "rep", "comp")
    alone = materialise(rest.join(fit, F.xxhash64(F.lit("cluster"), "lo") == fit["cluster"], "left_anti"), "near-alone")
    return groups.unionByName(alone.filter(fits_one_task()).select("key", "rep", "comp")), alone.filter(~fits_one_task())


def by_chunks(large: DataFrame) -> DataFrame:
    """Groups that hold every pair of chunks of a bucket: the way for buckets that no further band splits."""
    pieces = F.ceil(2 * F.greatest(F.col("n") / BLOCK, F.col("mass") / MASS)).cast("int")
    own = F.pmod(F.xxhash64("rep"), F.col("pieces")).cast("int")
    rows = large.withColumn("pieces", pieces).withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("pieces") - 1)))
    return rows.select(F.xxhash64("key", F.least("own", "other"), F.greatest("own", "other")).alias("key"), "rep", "comp")


def split_further(members: DataFrame, keys: DataFrame) -> DataFrame:
    """Members of large buckets under (bucket, one later band's bucket): near copies share several bands."""
    own = keys.select(F.col("rep").alias("rep2"), F.col("band").alias("band2"), F.col("key").alias("key2"))
    wide = members.join(own, (members["rep"] == own["rep2"]) & (own["band2"] > members["band"]))
    return wide.select(F.xxhash64("key", "key2").alias("key"), F.col("band2").alias("band"), "rep")


def link(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """doc_id, print, row, n_shingles, component_id, best_row of every row; ``best_row`` is the row to keep of its component."""
    bands, rows = shape(percent)
    n = bands * rows
    share = percent / 100
    least = int(n * share - 6 * (n * share * (1 - share)) ** 0.5)
    described = describe(docs, size, bands, rows).withColumn("row", F.monotonically_increasing_id())
    described = materialise(described, "near-described")
    order = F.struct(F.col("doc_id").isNull().alias("late"), "doc_id", "row")
    reps = (
        described.filter("digest is not null")
        .groupBy("digest")
        .agg(F.min(order).alias("best"), F.min_by("sign", order).alias("sign"), F.first("n_shingles").alias("n_shingles"))
        .select("digest", "best", F.col("best.row").alias("rep"), "sign", "n_shingles")
    )
    reps = materialise(reps, "near-reps")
    signs = reps.select("rep", "sign", "n_shingles")
    keys = band_keys(reps, bands, rows)
    # Only buckets with two members or more matter; each chooses a pivot of its own.
    pick = F.struct(F.xxhash64("key", "rep").alias("h"), "rep")
    shared = keys.groupBy("key").agg(F.min(pick).alias("pivot"), F.count("*").alias("n")).filter("n > 1").select("key", F.col("pivot.rep").alias("pivot"))
    shared = materialise(keys.join(shared, "key"), "near-shared")
    pairs = shared.filter("rep != pivot").select(F.least("rep", "pivot").alias("a"), F.greatest("rep", "pivot").alias("b")).distinct()
    pairs = materialise(estimate_passes(pairs, signs, n, least, percent), "near-pairs")
    both = pairs.select(F.col("a").alias("rep")).unionByName(pairs.select(F.col("b").alias("rep")))
    texts = rep_texts(docs, described, both)
    links = materialise(verified(pairs, texts, size, percent), "near-links")
    comps = materialise(connected_components(links), "near-comps")

    # Links that no pivot saw.  A bucket of two is done: its pivot has met the other one.
    sizes = reps.select("rep", "n_shingles")
    rest = materialise(unresolved(shared.select("key", "band", "rep"), comps, sizes, 3), "near-open")
    groups, large = deal(rest)
    for _ in range(SPLITS):
        if large.isEmpty():
            break
        rest = materialise(unresolved(split_further(large, shared.select("rep", "band", "key")), comps, sizes, 2), "near-open")
        more, large = deal(rest)
        groups = groups.unionByName(more)
    groups = materialise(groups.unionByName(by_chunks(large)).distinct(), "near-groups")
    extra = materialise(across_components(groups, rep_texts(docs, described, groups.select("rep")), size, percent), "near-extra")
    if not extra.isEmpty():
        comps = materialise(connected_components(links.unionByName(extra)), "near-comps")

    labelled = reps.join(comps, reps["rep"] == comps["node"], "left").select("digest", "best", F.coalesce("component", "rep").alias("comp"))
    best = labelled.groupBy("comp").agg(F.min("best").alias("best"))
    named = labelled.drop("best").join(best, "comp").select(
        F.col("digest").alias("set"), F.col("best.doc_id").alias("component_id"), F.col("best.row").alias("best_row")
    )
    named = materialise(named, "near-named")
    out = described.join(named, described["digest"] == named["set"], "left")
    alone = F.col("digest").isNull()
    return out.select(
        "doc_id",
        "print",
        "row",
        "n_shingles",
        F.when(alone, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"),
        F.when(alone, F.col("row")).otherwise(F.col("best_row")).alias("best_row"),
    )


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` without near-duplicates: of each component the one with the least id, with its own columns."""
    linked = materialise(link(docs), "near-linked")
    keys = linked.groupBy(F.col("doc_id").alias("kept_id"), F.col("print").alias("kept_print")).agg(
        F.max((F.col("row") == F.col("best_row")).cast("int")).alias("kept"), F.count("*").alias("copies")
    )
    keys = materialise(keys.filter("kept = 1").drop("kept"), "near-kept")
    rows = carried(docs, named("doc_id").cast("long").alias("id"), F.xxhash64(named("text")).alias("print"))
    same = F.col("id").eqNullSafe(F.col("kept_id")) & (F.col("print") == F.col("kept_print"))
    if keys.filter("copies > 1").isEmpty():
        return restored(rows.join(keys, same, "left_semi"), docs)
    # Rows that share id and text are interchangeable.
    once = F.row_number().over(Window.partitionBy("kept_id", "kept_print").orderBy(F.lit(0)))
    return restored(rows.join(keys, same).withColumn("nth", once).filter("nth = 1"), docs)
