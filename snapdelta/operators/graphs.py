"""Graphs derived from the tables and graphlet degree vectors over them."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from functools import lru_cache
from itertools import combinations, permutations
from math import gcd, lcm

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.operators import graphlets, regions
from snapdelta.operators.classify import PLACE_BITS
from snapdelta.operators.nearest import nearest
from snapdelta.operators.order import numbered
from snapdelta.scratch import materialise, release
from snapdelta.ship import ship

#: orbits of graphlets of 2 to 4 vertices: (vertices, edges, greatest degree, own degree) -> orbit.  Fixed values.
ORBITS = {
    (2, 1, 1, 1): 0,
    (3, 2, 2, 1): 1, (3, 2, 2, 2): 2, (3, 3, 2, 2): 3,
    (4, 3, 2, 1): 4, (4, 3, 2, 2): 5, (4, 3, 3, 1): 6, (4, 3, 3, 3): 7, (4, 4, 2, 2): 8,
    (4, 4, 3, 1): 9, (4, 4, 3, 2): 10, (4, 4, 3, 3): 11, (4, 5, 3, 2): 12, (4, 5, 3, 3): 13, (4, 6, 3, 3): 14,
}


def undirected(df: DataFrame) -> DataFrame:
    """Distinct edges (src, dst) with src < dst."""
    return df.filter("a != b").select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()


def event_race(events: DataFrame) -> DataFrame:
    """Each event and the user's previous one; receiving kinds also link to the previous event of their kind and day."""
    own = F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    kind = F.lag("event_id").over(Window.partitionBy("event_type", F.date_trunc("DAY", F.col("ts"))).orderBy("ts", "event_id"))
    receives = F.col("event_type").isin("click", "view") | ((F.col("event_type") == "purchase") & (F.col("event_id") % 2 == 0))
    links = events.select(F.col("event_id").alias("a"), own.alias("own"), F.when(receives, kind).alias("kind"))
    both = links.select("a", F.explode(F.array("own", "kind")).alias("b"))
    return undirected(both.filter("b is not null"))


def customer_road(customer: DataFrame) -> DataFrame:
    """In every nation a ring by key and a ring by balance."""
    out = None
    for order in (["c_custkey"], ["c_acctbal", "c_custkey"]):
        w = Window.partitionBy("c_nationkey").orderBy(*order)
        whole = Window.partitionBy("c_nationkey").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
        nxt = F.coalesce(F.lead("c_custkey").over(w), F.first("c_custkey").over(whole))
        part = customer.select(F.col("c_custkey").alias("a"), nxt.alias("b"))
        out = part if out is None else out.unionByName(part)
    return undirected(out)


def part_mesh(part: DataFrame) -> DataFrame:
    """Successors by (brand, price, key), by (type, size, key) and by (size, key)."""
    out = None
    for group, order in ((["p_brand"], ["p_retailprice", "p_partkey"]), (["p_type"], ["p_size", "p_partkey"]), (["p_size"], ["p_partkey"])):
        nxt = F.lead("p_partkey").over(Window.partitionBy(*group).orderBy(*order))
        own = part.select(F.col("p_partkey").alias("a"), nxt.alias("b")).filter("b is not null")
        out = own if out is None else out.unionByName(own)
    return undirected(out)


def supplier_part(lineitem: DataFrame) -> DataFrame:
    """Bipartite: parts (even numbers) and their suppliers (odd numbers)."""
    return undirected(lineitem.select((F.col("l_partkey") * 2).alias("a"), (F.col("l_suppkey") * 2 + 1).alias("b")))


def profile(edges: DataFrame) -> DataFrame:
    """n_vertices, n_edges, vector_bytes (73 counts of 4 bytes per vertex)."""
    v = edges.select("src").union(edges.select("dst")).distinct().agg(F.count("*").alias("n_vertices"))
    return v.crossJoin(edges.agg(F.count("*").alias("n_edges"))).withColumn("vector_bytes", F.col("n_vertices") * 292)  # one row each


@lru_cache(maxsize=4)
def orbit_table(k: int) -> list[tuple[int, int, int]]:
    """(mask, place, orbit) of every connected graph on k labelled vertices.

    Sizes 2 to 4 follow ``ORBITS``.  Size 5 is numbered from 15 on by edges, degrees, canonical mask, own degree and least
    place, with orbits as classes of places under the graph's automorphisms.
    """
    pairs = list(combinations(range(k), 2))
    bit = {p: 1 << n for n, p in enumerate(pairs)}
    moved = [[(bit[p], bit[tuple(sorted((m[p[0]], m[p[1]])))]) for p in pairs] for m in permutations(range(k))]
    maps = list(permutations(range(k)))

    def degrees(mask: int) -> list[int]:
        return [sum(1 for p in pairs if v in p and mask & bit[p]) for v in range(k)]

    def connected(mask: int) -> bool:
        seen, todo = {0}, [0]
        while todo:
            v = todo.pop()
            for p in pairs:
                if v in p and mask & bit[p] and (u := p[0] + p[1] - v) not in seen:
                    seen.add(u)
                    todo.append(u)
        return len(seen) == k

    rows: list[tuple[int, int, int]] = []
    canonical: dict[int, tuple[int, tuple[int, ...]]] = {}
    for mask in range(1 << len(pairs)):
        if connected(mask):
            canonical[mask] = min((sum(b for a, b in mv if mask & a), m) for mv, m in zip(moved, maps, strict=True))
    if k < 5:
        for mask in canonical:
            own = degrees(mask)
            rows += [(mask, v, ORBITS[k, mask.bit_count(), max(own), own[v]]) for v in range(k)]
        return rows
    number, orbits = 15, {}
    for mask in sorted({c for c, _ in canonical.values()}, key=lambda c: (c.bit_count(), sorted(degrees(c)), c)):
        same = [m for mv, m in zip(moved, maps, strict=True) if sum(b for a, b in mv if mask & a) == mask]
        own = degrees(mask)
        for cls in sorted({tuple(sorted({m[v] for m in same})) for v in range(k)}, key=lambda c: (own[c[0]], c[0])):
            orbits |= {(mask, v): number for v in cls}
            number += 1
    for mask, (c, m) in canonical.items():
        rows += [(mask, v, orbits[c, m[v]]) for v in range(k)]
    return rows


def credits(edges: DataFrame, k: int = 5, class_of: Callable[[np.ndarray], np.ndarray] | None = None) -> DataFrame:
    """root, vertex, orbit, n: counts of graphlets of 2..k vertices by the least vertex of each, or by ``class_of`` of it."""
    return graphlets.credits(edges, k, {size: orbit_table(size) for size in range(2, k + 1)}, class_of or (lambda roots: roots))


def parts_of(n: int, n_vertices: int) -> Callable[[np.ndarray], np.ndarray]:
    """The first of the roots that are in the same of n equal parts: ``cells_of`` sees the same vectors for n moments, or for a divisor of n."""
    return lambda roots: -(-(roots * n // n_vertices) * n_vertices // n)


def gdv(edges: DataFrame, k: int = 5) -> DataFrame:
    """vertex, orbit, n: graphlet degree vectors without their zeros."""
    return credits(edges, k, lambda roots: roots * 0).select("vertex", "orbit", "n")


def _four_bytes(n: Column) -> Column:
    """A count that four bytes hold; a larger one is an error, as a cell cannot tell it."""
    return F.when(n < 1 << 32, n).otherwise(F.raise_error(F.concat(F.lit("a count does not fit four bytes: "), n.cast("string"))))


def cells_of(found: DataFrame, n: int, n_vertices: int, streams: int = 1, width: int = 73) -> DataFrame:
    """stream, snap_id, cell, n: the counts that are not zero in ``streams`` arrays of ``width`` counts per vertex, at n moments.

    Stream s enumerates the roots s, s + streams, ... in their order; snapshot k comes after the k-th of n equal parts of them.  ``found`` is
    what ``credits`` gives over labels 0..n_vertices - 1.
    """
    stream = F.col("root") % streams
    share = F.ceil((F.lit(n_vertices) - stream) / streams)
    bucket = F.floor(F.floor(F.col("root") / streams) * n / share).cast("int")
    each = found.select(stream.alias("stream"), (F.col("vertex") * width + F.col("orbit")).alias("cell"), "n", F.explode(F.sequence(bucket, F.lit(n - 1))).alias("snap_id"))
    return each.groupBy("stream", "snap_id", "cell").agg(_four_bytes(F.sum("n")).alias("n"))


def buffers(cells: DataFrame, n: int, n_vertices: int, size: int, streams: int = 1, width: int = 73) -> DataFrame:
    """chunk_size, stream_id, snap_id, pos, content, n_bytes: the arrays cut into chunks.

    A buffer holds ``width`` counts of 4 bytes for each vertex in turn.  ``content`` lists the counts of a chunk that are not zero, by
    their places: equal exactly where the bytes are equal, and empty for the many chunks of zeros, whose bytes never travel
    (``packing.counter_bytes`` makes them).
    """
    spark = cells.sparkSession
    total = n_vertices * width
    per = size // 4
    pair = F.concat_ws(":", (F.col("cell") % per).cast("string"), F.col("n").cast("string"))
    rows = cells.select("stream", "snap_id", F.floor(F.col("cell") / per).cast("long").alias("pos"), F.struct((F.col("cell") % per).alias("o"), pair.alias("t")).alias("x"))
    text = F.array_join(F.transform(F.array_sort(F.collect_list("x")), lambda x: x["t"]), ",")  # size / 4 entries at most
    held = rows.groupBy("stream", "snap_id", "pos").agg(text.alias("content"))
    places = spark.range(-(-4 * total // size)).select(F.col("id").alias("pos"))
    grid = places.withColumn("stream", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(streams - 1).cast("long")))).withColumn("snap_id", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    return grid.join(held, ["stream", "snap_id", "pos"], "left").select(
        F.lit(size).cast("long").alias("chunk_size"), F.concat(F.lit("gdv"), F.col("stream").cast("string")).alias("stream_id"), "snap_id", "pos", F.coalesce("content", F.lit("")).alias("content"),
        F.least(F.lit(size), 4 * total - F.col("pos") * size).cast("long").alias("n_bytes"),
    )


def changes(found: DataFrame, n: int, n_vertices: int, size: int, width: int = 73) -> DataFrame:
    """What ``buffers`` of one stream gives, without the chunks that equal the one at their place in the snapshot before."""
    return changes_of(found, {"gdv0": (n, size)}, n_vertices, width)


def changes_of(found: DataFrame, series: dict[str, tuple[int, int]], n_vertices: int, width: int = 73) -> DataFrame:
    """What ``changes`` gives of several series (snapshots, chunk size) at once, each a stream of the name it has.

    Counts only grow: a chunk changes exactly at the moments at which it is credited.  Snapshot 0 is whole.  A chunk's credits meet once, by
    its place, and its contents are listed there: what a snapshot shares with the one before is never shuffled.
    """
    spark, total = found.sparkSession, n_vertices * width
    cell = (F.col("vertex") * width + F.col("orbit")).alias("cell")
    rows = None
    for n in sorted({n for n, _ in series.values()}):
        cuts = F.array(*(F.struct(F.lit(name).alias("name"), F.lit(size).cast("long").alias("size")) for name, (m, size) in series.items() if m == n))
        own = found.groupBy(F.floor(F.col("root") * n / n_vertices).cast("int").alias("snap_id"), cell).agg(F.sum("n").alias("n")).withColumn("cut", F.explode(cuts))
        per = (F.col("cut.size") / 4).cast("long")
        own = own.select(F.col("cut.name").alias("stream_id"), F.col("cut.size").alias("size"), F.floor(F.col("cell") / per).cast("long").alias("pos"), "snap_id", (F.col("cell") % per).alias("o"), "n")
        rows = own if rows is None else rows.unionByName(own)
    for name, (_, size) in series.items():  # every place has a content in snapshot 0, also if nothing is credited to it
        places = spark.range(-(-4 * total // size)).select(F.lit(name).alias("stream_id"), F.lit(size).cast("long").alias("size"), F.col("id").alias("pos"), F.lit(0).alias("snap_id"))
        rows = rows.unionByName(places.select("*", F.lit(-1).cast("long").alias("o"), F.lit(0).cast("long").alias("n")))
    history = Window.partitionBy("stream_id", "pos", "o").orderBy("snap_id")
    rows = rows.repartition("stream_id", "pos").withColumns({"upto": _four_bytes(F.sum("n").over(history.rowsBetween(Window.unboundedPreceding, 0))), "until": F.lead("snap_id").over(history)})
    entry = F.struct("o", "snap_id", "until", F.concat_ws(":", F.col("o").cast("string"), F.col("upto").cast("string")).alias("t"))
    chunk = rows.groupBy("stream_id", "size", "pos").agg(F.array_sort(F.collect_list(entry)).alias("told"))  # size / 4 entries a moment at most
    held = chunk.select("stream_id", "size", "pos", "told", F.explode(F.array_distinct(F.transform("told", lambda x: x["snap_id"]))).alias("snap_id"))
    shown = lambda x: (x["o"] >= 0) & (x["snap_id"] <= F.col("snap_id")) & (x["until"].isNull() | (x["until"] > F.col("snap_id")))
    text = F.array_join(F.transform(F.filter("told", shown), lambda x: x["t"]), ",")
    return held.select("stream_id", "snap_id", "pos", text.alias("content"), F.least("size", 4 * total - F.col("pos") * F.col("size")).cast("long").alias("n_bytes"))


#: vertices whose counts one task holds at every moment of a series, a multiple of what aligns with all chunk sizes
HELD_VERTICES = 1 << 10


def _by_vertices(found: DataFrame, n_vertices: int, span: int, width: int) -> DataFrame:
    """block, root, at, n: the credits by blocks of ``span`` vertices, with a row for blocks without a count."""
    rows = found.select(F.floor(F.col("vertex") / span).cast("long").alias("block"), "root", (F.col("vertex") % span * width + F.col("orbit")).cast("int").alias("at"), F.col("n").cast("long").alias("n"))
    none = F.lit(0).cast("long")
    return rows.unionByName(found.sparkSession.range(-(-n_vertices // span)).select(F.col("id").alias("block"), none.alias("root"), F.lit(0).alias("at"), none.alias("n")))


def _told(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, ...]:
    return tuple(np.concatenate(c) for c in zip(*([b.column(c).to_numpy() for c in ("root", "at", "n")] for b in batches), strict=True))


def _added(root: np.ndarray, at: np.ndarray, count: np.ndarray, n: int, n_vertices: int, cells: int) -> np.ndarray:
    """What each of n moments adds to each cell."""
    out = np.zeros((n, cells), np.int64)
    np.add.at(out, (root * n // n_vertices, at), count)
    return out


def _fit_four_bytes(held: np.ndarray) -> None:
    if held.max(initial=0) >> 32:
        raise ValueError(f"a count does not fit four bytes: {held.max()}")


def changed_leaves(found: DataFrame, series: dict[str, tuple[int, int]], n_vertices: int, width: int = 73) -> DataFrame:
    """stream_id, snap_id, pos, digest (binary), n_bytes: the chunks of ``changes_of``, digested where their counts are added up.

    The credits of some vertices meet in one task, which makes their bytes at every moment and keeps only digests: no contents are written
    or shuffled.  Digests are equal exactly where contents are; a short last chunk is digested as if zeros followed.
    """
    spark = found.sparkSession
    aligned = lcm(*(size // 4 // gcd(size // 4, width) for _, size in series.values()))
    span = aligned * max(1, HELD_VERTICES // aligned)
    rows = _by_vertices(found, n_vertices, span, width)
    schema = pa.schema([("stream_id", pa.string()), ("snap_id", pa.int32()), ("pos", pa.int64()), ("digest", pa.binary()), ("n_bytes", pa.int64())])

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = key[0].as_py() * span
        root, at, count = _told(batches)
        cells = min(span, n_vertices - first) * width
        for n in sorted({n for n, _ in series.values()}):
            added = _added(root, at, count, n, n_vertices, cells)
            held = np.cumsum(added, axis=0)
            _fit_four_bytes(held)
            for name, (m, size) in series.items():
                if m != n:
                    continue
                per = size // 4
                short = -cells % per
                cut = lambda a: np.pad(a, ((0, 0), (0, short))).reshape(n, -1, per)  # noqa: B023, E731
                moved = cut(added != 0).any(axis=2)
                moved[0] = True  # snapshot 0 is whole
                snap, place = np.nonzero(moved)
                data = cut(held.astype(np.uint32))
                pos = place + first * width // per
                n_bytes = np.minimum(size, 4 * width * n_vertices - pos * size)
                for i in range(0, len(snap), 1 << 16):
                    s = slice(i, i + (1 << 16))
                    whole = memoryview(data[snap[s], place[s]].tobytes())
                    digests = [hashlib.md5(whole[j : j + size], usedforsecurity=False).digest() for j in range(0, len(whole), size)]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([name] * len(digests)), pa.array(snap[s].astype(np.int32)), pa.array(pos[s]), pa.array(digests, pa.binary()), pa.array(n_bytes[s])], schema=schema
                    )

    ship(spark)
    return rows.groupBy("block").applyInArrow(run, "stream_id string, snap_id int, pos long, digest binary, n_bytes long")


def packed_credits(edges: DataFrame, series: dict[str, tuple[int, int]], n_vertices: int, k: int = 5, width: int = 73) -> DataFrame:
    """block, root, held, told: what ``credits`` gives, packed by the blocks of cells that ``packed_counts`` asks for."""
    class_of = parts_of(lcm(*(n for n, _ in series.values())), n_vertices)
    return graphlets.packed_credits(edges, k, {size: orbit_table(size) for size in range(2, k + 1)}, class_of, _block_cells(series), width)


def _block_cells(series: dict[str, tuple[int, int]]) -> int:
    """Cells of a block that holds whole blocks of ``regions``' places of every chunk size."""
    return lcm(*(size // 4 for _, size in series.values())) << regions.BLOCK_BITS


_COUNTS = ("n_chunks", "n_first", "n_shift", "n_spatial", "n_temporal", "first_bytes", "changed_bytes")


def packed_counts(found: DataFrame, series: dict[str, tuple[int, int]], n_vertices: int, width: int = 73) -> tuple[DataFrame, DataFrame]:
    """The label mix of the chunks of ``changes_of`` and their ``regions.counted``, from ``packed_credits``: neither counts nor chunks are rows.

    A task makes the bytes of its block of cells and tells each digest once, with the first moment and place that it has in the block; which
    chunk has which digest is packed beside.  Only digests meet others, and each block hears where its own come from.
    """
    spark, cells, total, bits = found.sparkSession, _block_cells(series), n_vertices * width, regions.BLOCK_BITS
    none = spark.range(-(-total // cells)).select(F.col("id").alias("block"), F.lit(0).cast("long").alias("root"), F.lit(0).alias("held"), F.lit(b"").alias("told"))
    schema = pa.schema([("stream_id", pa.string()), ("block", pa.int64()), ("id", pa.int32()), ("digest", pa.binary()), ("at", pa.int64()), ("told", pa.binary())])

    def digests(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = key[0].as_py()
        here = min(cells, total - block * cells)
        rows = [(root, *graphlets.unpacked(told, held)) for b in batches for root, held, told in zip(*(b.column(c).to_pylist() for c in ("root", "held", "told")), strict=True) if held]
        for n in sorted({n for n, _ in series.values()}):
            held = np.zeros((n, here), np.int64)
            for root, at, count in rows:
                held[root * n // n_vertices, at] += count  # a row has each place once
            added = held != 0
            np.cumsum(held, axis=0, out=held)
            _fit_four_bytes(held)
            held = held.astype(np.uint32)
            for name, (m, size) in series.items():
                if m != n:
                    continue
                per = size // 4
                cut = lambda a: np.pad(a, ((0, 0), (0, -here % per))).reshape(n, -1, per)  # noqa: B023, E731
                moved = cut(added).any(axis=2)
                moved[0] = True  # snapshot 0 is whole
                data, ids, own = cut(held), {}, []
                for snap in range(n):
                    whole = memoryview(data[snap][moved[snap]].tobytes())
                    own += [ids.setdefault(hashlib.md5(whole[j : j + size], usedforsecurity=False).digest(), len(ids)) for j in range(0, len(whole), size)]
                own = np.array(own, np.int64)
                snap, place = np.nonzero(moved)
                first = np.unique(own, return_index=True)[1]  # numbered as they come
                at = (snap[first] << PLACE_BITS) + place[first] + block * cells // per
                for i in range(0, len(at), 1 << 16):
                    s = slice(i, i + (1 << 16))
                    count = len(at[s])
                    columns = [[name] * count, [block] * count, np.arange(i, i + count, dtype=np.int32), list(ids)[s], at[s], [None] * count]
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)
                raw = np.packbits(moved).tobytes() + graphlets.planes(own.astype("<u4"))
                told = len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)
                yield pa.RecordBatch.from_arrays([pa.array([c], f.type) for c, f in zip((name, block, None, None, None, told), schema, strict=True)], schema=schema)

    later = [("pos", pa.int64()), ("kind", pa.string()), ("src_stream", pa.string()), ("src_snap", pa.int32()), ("shift", pa.int64())]
    out = pa.schema([("stream_id", pa.string()), ("snap_id", pa.int32()), *((c, pa.int64()) for c in (*_COUNTS, "nodes_first", "nodes_shift")), *later])

    def labels(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, block = key[0].as_py(), key[1].as_py()
        n, size = series[name]
        per = size // 4
        table = pa.Table.from_batches(batches)
        told = next(t for t in table.column("told").to_pylist() if t is not None)
        heard = table.filter(table.column("id").is_valid())
        source = np.zeros(heard.num_rows, np.int64)
        source[heard.column("id").to_numpy()] = heard.column("origin").to_numpy()
        raw = np.frombuffer(pa.decompress(told[8:], decompressed_size=int.from_bytes(told[:8], "little"), codec="zstd", asbytes=True), np.uint8)
        places = -(-min(cells, total - block * cells) // per)
        mask = -(-n * places // 8)
        snap, place = np.nonzero(np.unpackbits(raw[:mask], count=n * places).reshape(n, places))
        pos = place + block * cells // per
        origin = source[plane_of(raw[mask:])]
        fresh = origin == (snap << PLACE_BITS) + pos
        src_snap, src_pos = np.where(fresh, 0, origin >> PLACE_BITS), origin & (1 << PLACE_BITS) - 1
        n_bytes = np.minimum(size, 4 * total - pos * size)
        near = ~fresh & (src_snap == snap)
        far = ~fresh & (src_snap != snap)
        add = lambda at, of=None: np.bincount(at, of, minlength=n).astype(np.int64)
        begin, nodes, whole, shift, source_of, first_kind, moment = regions.runs_within(pos, bits, np.where(fresh, 0, src_pos - pos), src_snap, fresh, snap)
        columns = [add(snap), add(snap[fresh]), add(snap[~fresh]), add(snap[near]), add(snap[far]), add(snap[fresh], n_bytes[fresh]), add(snap, n_bytes), add(moment[first_kind], nodes[first_kind]), add(moment[~first_kind], nodes[~first_kind])]
        held = add(snap) > 0
        rows = [(name, k, *(int(c[k]) for c in columns), *[None] * 5) for k in np.flatnonzero(held).tolist()]
        for i in np.flatnonzero(whole):
            own = (None, None, None) if first_kind[i] else (name, int(source_of[i]), int(shift[i]) >> bits)
            rows.append((name, int(moment[i]), *[0] * len(columns), int(begin[i]) >> bits, "FIRST" if first_kind[i] else "SHIFT", *own))
        yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True), out, strict=True)], schema=out)

    plane_of = lambda raw: graphlets.plane(raw, "<u4")
    ship(spark)
    leaves = found.unionByName(none).groupBy("block").applyInArrow(digests, "stream_id string, block long, id int, digest binary, at long, told binary")
    leaves = materialise(leaves, "block-digests")
    origin = F.min("at").over(Window.partitionBy("stream_id", "digest"))  # a digest comes once from a block
    heard = leaves.filter("digest is not null").select("stream_id", "block", "id", origin.alias("origin"), F.lit(None).cast("binary").alias("told"))
    both = heard.unionByName(leaves.filter("told is not null").select("stream_id", "block", "id", F.lit(None).cast("long").alias("origin"), "told"))
    names = ", ".join(f"{c} long" for c in (*_COUNTS, "nodes_first", "nodes_shift"))
    done = both.groupBy("stream_id", "block").applyInArrow(labels, f"stream_id string, snap_id int, {names}, pos long, kind string, src_stream string, src_snap int, shift long")
    done = materialise(done, "block-counts")
    release(leaves)
    mix = done.groupBy("stream_id", "snap_id").agg(*(F.sum(c).cast("long").alias(c) for c in _COUNTS))
    told = done.select("stream_id", "snap_id", F.col("nodes_first").alias("n_first"), F.col("nodes_shift").alias("n_shift"), "pos", "kind", "src_stream", "src_snap", "shift")
    return mix, regions.with_later_rounds(told)


def counter_chunks(found: DataFrame, n: int, n_vertices: int, size: int, width: int = 73) -> DataFrame:
    """What ``buffers`` gives of one stream, with bytes as ``content``: big-endian counts, ``size`` bytes also for a short last chunk.

    A task adds up the counts of some vertices and cuts their bytes at every moment; ``counter_piece`` takes what the chunk holds.
    """
    spark = found.sparkSession
    aligned = size // 4 // gcd(size // 4, width)
    span = aligned * max(1, HELD_VERTICES // aligned)
    rows = _by_vertices(found, n_vertices, span, width)
    schema = pa.schema([("stream_id", pa.string()), ("snap_id", pa.int32()), ("pos", pa.int64()), ("content", pa.binary()), ("n_bytes", pa.int64())])

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = key[0].as_py() * span
        cells = min(span, n_vertices - first) * width
        root, at, count = _told(batches)
        held = np.cumsum(_added(root, at, count, n, n_vertices, cells), axis=0)
        _fit_four_bytes(held)
        held = np.pad(held, ((0, 0), (0, -cells % (size // 4)))).astype(">u4")
        pos = np.arange(held.shape[1] * 4 // size) + first * width // (size // 4)
        n_bytes = np.minimum(size, 4 * width * n_vertices - pos * size)
        for k in range(n):
            whole = held[k].tobytes()
            pieces = pa.array([whole[j : j + size] for j in range(0, len(whole), size)], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(["gdv0"] * len(pos)), pa.array([k] * len(pos), pa.int32()), pa.array(pos), pieces, pa.array(n_bytes)], schema=schema)

    ship(spark)
    return rows.groupBy("block").applyInArrow(run, "stream_id string, snap_id int, pos long, content binary, n_bytes long")


def counter_piece(content: Column, n_bytes: Column) -> Column:
    """The bytes of a chunk of ``counter_chunks``."""
    return F.substring(content, F.lit(1), n_bytes.cast("int"))


def reduced(found: DataFrame, streams: int) -> DataFrame:
    """vertex, orbit, n: the partial vectors of all streams added up at the end."""
    partial = found.groupBy((F.col("root") % streams).alias("stream"), "vertex", "orbit").agg(F.sum("n").alias("n"))
    return partial.groupBy("vertex", "orbit").agg(F.sum("n").cast("long").alias("n"))


def event_mesh(events: DataFrame) -> DataFrame:
    """Each event and the user's previous one; even events also link to the latest earlier event of the next user (as-of)."""
    own = F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    program = events.select(F.col("event_id").alias("a"), own.alias("b"))
    seen = events.select(F.col("user_id").alias("who"), "ts", "event_id", F.col("event_id").alias("held"))
    asks = events.filter("event_id % 2 = 0").select((F.col("user_id") + 1).alias("who"), "ts", "event_id", F.lit(None).cast("long").alias("held"))
    before = Window.partitionBy("who").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    both = seen.unionByName(asks).withColumn("last", F.last("held", ignorenulls=True).over(before))
    return undirected(program.unionByName(both.filter("held is null").select(F.col("event_id").alias("a"), F.col("last").alias("b"))).filter("b is not null"))


def copurchase(lineitem: DataFrame) -> DataFrame:
    """Parts that share an order; an order has few lines, so pairs stay few."""
    line = lineitem.select("l_orderkey", F.col("l_partkey").alias("a")).distinct()
    return undirected(line.join(line.withColumnRenamed("a", "b"), "l_orderkey").filter("a < b"))


def nation_trade(lineitem: DataFrame, orders: DataFrame, customer: DataFrame, supplier: DataFrame) -> DataFrame:
    """Nations whose suppliers and customers trade."""
    sold = lineitem.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select("o_custkey", "l_suppkey")
    sold = sold.join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
    return undirected(sold.select(F.col("c_nationkey").cast("long").alias("a"), F.col("s_nationkey").cast("long").alias("b")))


def vector_knn(embeddings: DataFrame, k: int = 10) -> DataFrame:
    """Each vector and its k nearest by squared distance."""
    rows = embeddings.select(F.col("vec_id").alias("id"), F.col("embedding").alias("vec"))
    return undirected(nearest(rows, rows, k, itself=False).select(F.col("query").alias("a"), F.col("id").alias("b")))


def vectors_of(counts: DataFrame, k: int = 3) -> DataFrame:
    """vertex, vec: dense degree vectors from the rows of ``gdv``."""
    cells = 1 + max(o for s in range(2, k + 1) for _, _, o in orbit_table(s))
    held = counts.groupBy("vertex").agg(F.map_from_entries(F.collect_list(F.struct("orbit", "n"))).alias("m"))  # one entry per orbit
    return held.select("vertex", F.transform(F.sequence(F.lit(0), F.lit(cells - 1)), lambda o: F.coalesce(F.element_at("m", o), F.lit(0).cast("long"))).alias("vec"))


def match(a: DataFrame, b: DataFrame) -> DataFrame:
    """vertex, twin, distance: for each vertex of ``a`` the vertex of ``b`` with the nearest vector, the least among equals.

    Equal vectors are compared once: only distinct ones meet.
    """
    distinct = lambda df: df.groupBy("vec").agg(F.min("vertex").alias("id"))
    left = distinct(a)
    found = nearest(left, distinct(b), 1, metric="l1")
    twins = left.join(found, F.col("query") == left["id"]).select("vec", found["id"].alias("twin"), "distance")
    return a.join(twins, "vec").select("vertex", "twin", F.col("distance").cast("long").alias("distance"))


def degree_rank(edges: DataFrame) -> DataFrame:
    """vertex, degree, label: relabelling by falling degree, ties by number."""
    d = edges.select(F.explode(F.array("src", "dst")).alias("vertex")).groupBy("vertex").agg(F.count("*").alias("degree"))
    # One small row per degree is summed in order; numbers within a degree come in blocks.
    whole = Window.partitionBy(F.lit(0)).orderBy(F.desc("degree")).rowsBetween(Window.unboundedPreceding, -1)
    base = d.groupBy("degree").agg(F.count("*").alias("n")).select("degree", F.coalesce(F.sum("n").over(whole), F.lit(0)).alias("base"))
    return numbered(d, "vertex", "own", ("degree",)).join(base, "degree").select("vertex", "degree", (F.col("base") + F.col("own")).cast("long").alias("label"))


def breadth_first(edges: DataFrame) -> DataFrame:
    """vertex, root, level, label: relabelling by distance from the least vertex of the component, ties by number.

    Every vertex keeps the least (root, level) it has heard of from its neighbours until no one changes; ``label`` counts within the component.
    """
    both = materialise(edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))), "adjacency")
    now = both.select(F.col("src").alias("vertex")).distinct().select("vertex", F.struct(F.col("vertex").alias("root"), F.lit(0).alias("level")).alias("best"))
    while True:
        told = both.join(now, F.col("src") == F.col("vertex")).groupBy("dst").agg(F.min(F.struct(F.col("best.root").alias("root"), (F.col("best.level") + 1).alias("level"))).alias("heard"))
        joined = now.join(told, F.col("vertex") == F.col("dst"))
        now = materialise(joined.select("vertex", F.least("best", "heard").alias("best"), (F.col("heard") < F.col("best")).alias("moved")), "levels")
        if not now.filter("moved").head(1):
            break
        now = now.drop("moved")
    rows = now.select("vertex", "best.root", F.col("best.level").cast("long").alias("level"))
    upto = Window.partitionBy("root").orderBy("level").rowsBetween(Window.unboundedPreceding, -1)
    base = rows.groupBy("root", "level").agg(F.count("*").alias("n")).select("root", "level", F.coalesce(F.sum("n").over(upto), F.lit(0)).alias("base"))
    return numbered(rows, "vertex", "own", ("root", "level")).join(base, ["root", "level"]).select("vertex", "root", "level", (F.col("base") + F.col("own")).cast("long").alias("label"))
