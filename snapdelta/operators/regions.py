"""Regions: the maximal tree nodes that hold only FIRST chunks, or only chunks moved together from one place.

``regions`` is the production path.  In a record that keeps the first place of every digest, a node over moved chunks has its
digest in the record exactly if its chunks come from consecutive places of one snapshot that form a node themselves.  So nodes follow
from runs: maximal stretches of FIRST chunks, or of SHIFT chunks with one source snapshot and one distance.  Each run is cut
into aligned nodes by arithmetic, block by block, of a level that the distance allows; no level is ever hashed.

``build_nodes`` and ``regions_by_digest`` work with real digests, level by level; they serve the variants in which the record holds
other places (whole first snapshot, one interleaved pass, moved nodes entered as well) and check the fast path.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.functions.columns import entry_bytes, inner_digest
from snapdelta.scratch import materialise
from snapdelta.ship import ship

MAX_LEVEL = 40
BLOCK_BITS = 14
#: rounds of blocks: nodes reach up to level ROUNDS * BLOCK_BITS
ROUNDS = 3
_SAME = ["stream_id", "snap_id", "kind", "src_stream", "src_snap", "shift"]


def _pieces(rows: DataFrame) -> DataFrame:
    """block, first_pos, n_chunks: maximal runs of (``_SAME``, pos) within blocks of 2**14 places."""
    rows = rows.withColumn("block", F.shiftright("pos", BLOCK_BITS))
    number = F.row_number().over(Window.partitionBy(*_SAME, "block").orderBy("pos"))
    rows = rows.withColumn("island", F.col("pos") - number)
    return rows.groupBy(*_SAME, "block", "island").agg(F.min("pos").alias("first_pos"), F.count("*").alias("n_chunks")).drop("island")


def _moves(labelled: DataFrame) -> DataFrame:
    """The chunks that are not FIXED, with the distance to their source."""
    return labelled.filter("label != 'FIXED'").select(
        "stream_id", "snap_id", "pos", F.col("label").alias("kind"), "src_stream", "src_snap", (F.col("src_pos") - F.col("pos")).alias("shift")
    )


def runs(labelled: DataFrame) -> DataFrame:
    """stream_id, snap_id, kind, first_pos, n_chunks, src_stream, src_snap, shift: maximal runs of chunks of one kind.

    Runs are found within blocks of 2**14 places; only those that touch an edge of their block, two to a block at most, are
    joined with their neighbours.
    """
    pieces = _pieces(_moves(labelled))
    size = F.lit(1 << BLOCK_BITS)
    edge = (F.col("first_pos") % size == 0) | ((F.col("first_pos") + F.col("n_chunks")) % size == 0)
    order = Window.partitionBy(*_SAME).orderBy("first_pos")
    fresh = F.coalesce((F.lag(F.col("first_pos") + F.col("n_chunks")).over(order) != F.col("first_pos")).cast("int"), F.lit(1))
    joined = (
        pieces.filter(edge)
        .withColumn("fresh", fresh)
        .withColumn("run", F.sum("fresh").over(order))
        .groupBy(*_SAME, "run")
        .agg(F.min("first_pos").alias("first_pos"), F.sum("n_chunks").alias("n_chunks"))
        .drop("run")
    )
    return pieces.filter(~edge).drop("block").unionByName(joined)


def _nodes_of_run(first: Column, end: Column, top: Column) -> Column:
    """Array of (level, idx): the maximal aligned nodes within [first, end) of level ``top`` at most."""

    def at(level: Column) -> Column:
        step = F.pow(F.lit(2), level).cast("long")
        lo, hi = F.floor((first + step - 1) / step).cast("long"), F.floor(end / step).cast("long")
        node = lambda i: F.struct(level.cast("int").alias("level"), i.cast("long").alias("idx"))
        left = F.when((lo < hi) & (lo % 2 == 1), F.array(node(lo)))
        right = F.when((lo < hi) & ((hi - 1) % 2 == 0), F.array(node(hi - 1)))
        none = F.array().cast("array<struct<level:int,idx:bigint>>")
        every = F.when(lo < hi, F.transform(F.sequence(lo, hi - 1), node)).otherwise(none)
        edges = F.concat(F.coalesce(left, none), F.coalesce(right, none))
        return F.when(level == top, every).otherwise(edges)

    return F.flatten(F.transform(F.sequence(F.lit(0), top), at))


def regions(labelled: DataFrame) -> DataFrame:
    """stream_id, snap_id, kind, level, idx, first_pos, n_chunks, src_stream, src_snap, src_pos of every region.

    A run within a block of 2**14 places is cut into nodes; a whole block that moved by whole blocks becomes one row of the next
    round, in which blocks are the places.  No array is longer than a block and no window wider than one.
    """
    return _rounds(_moves(labelled), 0)


def _rounds(rows: DataFrame, start: int) -> DataFrame:
    """Regions of the rounds from ``start`` on, whose places are the ``pos`` of ``rows``."""
    out = None
    full = (F.col("n_chunks") == 1 << BLOCK_BITS) & (F.coalesce("shift", F.lit(0)) % (1 << BLOCK_BITS) == 0)
    for k in range(start, ROUNDS):
        last = k == ROUNDS - 1
        pieces = _pieces(rows)
        cut = pieces if last else pieces.filter(~full)
        length = F.length(F.bin("n_chunks")) - 1  # no node is longer than its run
        valuation = F.when(F.coalesce("shift", F.lit(0)) == 0, F.lit(MAX_LEVEL)).otherwise(F.length(F.bin(F.col("shift").bitwiseAND(-F.col("shift")))) - 1)
        top = F.least(length, valuation).cast("int")
        nodes = cut.withColumn("node", F.explode(_nodes_of_run(F.col("first_pos"), F.col("first_pos") + F.col("n_chunks"), top)))
        level = F.col("node.level") + k * BLOCK_BITS
        step = F.pow(F.lit(2), level).cast("long")
        own = nodes.select(
            "stream_id",
            "snap_id",
            "kind",
            level.alias("level"),
            F.col("node.idx").alias("idx"),
            (F.col("node.idx") * step).alias("first_pos"),
            step.alias("n_chunks"),
            "src_stream",
            "src_snap",
            (F.col("node.idx") * step + F.col("shift") * F.lit(1 << (k * BLOCK_BITS))).alias("src_pos"),
        )
        out = own if out is None else out.unionByName(own)
        rows = pieces.filter(full).select(
            "stream_id", "snap_id", F.col("block").alias("pos"), "kind", "src_stream", "src_snap", F.shiftright("shift", BLOCK_BITS).alias("shift")
        )
    return out


def _n_nodes(first: np.ndarray, end: np.ndarray, top: np.ndarray) -> np.ndarray:
    """How many nodes ``_nodes_of_run`` gives."""
    out = np.zeros(len(first), np.int64)
    for level in range(int(top.max(initial=-1)) + 1):
        lo, hi = -(-first >> level), end >> level
        held = (top >= level) & (lo < hi)
        out += held * np.where(top == level, hi - lo, (lo & 1) + (hi & 1))
    return out


def runs_within(pos: np.ndarray, bits: int, shift: np.ndarray, *same: np.ndarray) -> tuple[np.ndarray, ...]:
    """begin, nodes, whole, shift, ``same`` of the maximal runs within blocks of 2**bits places: nodes tells how many regions a run is cut into, whole that it fills its block and moved by whole blocks, which leaves it to the next round."""
    same = (shift, *same)
    order = np.lexsort([pos, *same])
    pos, same = pos[order], [c[order] for c in same]
    fresh = np.ones(len(pos), bool)
    fresh[1:] = (pos[1:] != pos[:-1] + 1) | (pos[1:] >> bits != pos[:-1] >> bits)
    for c in same:
        fresh[1:] |= c[1:] != c[:-1]
    at = np.flatnonzero(fresh)
    n = np.diff(np.append(at, len(pos)))
    begin, far = pos[at], same[0][at]
    whole = (n == 1 << bits) & (far % (1 << bits) == 0)
    log = lambda x: np.frexp(x.astype(float))[1] - 1
    top = np.minimum(log(n), np.where(far == 0, MAX_LEVEL, log(far & -far)))
    return begin, np.where(whole, 0, _n_nodes(begin, begin + n, top)), whole, *(c[at] for c in same)


def counted(labelled: DataFrame) -> DataFrame:
    """What ``entries`` gives of ``regions``: a block's runs are found and counted in one task, and only blocks that moved as a whole go on."""
    rows = _moves(labelled).withColumn("block", F.shiftright("pos", BLOCK_BITS))
    bits = BLOCK_BITS
    schema = pa.schema(
        [("stream_id", pa.string()), ("snap_id", pa.int32()), ("n_first", pa.int64()), ("n_shift", pa.int64()), ("pos", pa.int64()), ("kind", pa.string()), ("src_stream", pa.string()),
         ("src_snap", pa.int32()), ("shift", pa.int64())]
    )

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches)  # 2**14 places at most
        streams = table.column("src_stream").combine_chunks().dictionary_encode()
        number = lambda c: table.column(c).combine_chunks().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        kinds = np.array([k == "FIRST" for k in table.column("kind").to_pylist()])
        stream_of = streams.indices.fill_null(-1).to_numpy(zero_copy_only=False)
        begin, nodes, whole, far, snap, stream, first_kind = runs_within(number("pos"), bits, number("shift"), number("src_snap"), stream_of, kinds)
        told = [(int(nodes[first_kind].sum()), int(nodes[~first_kind].sum()), None, None, None, None, None)]
        for i in np.flatnonzero(whole):
            own = (None, None, None) if first_kind[i] else (streams.dictionary[int(stream[i])].as_py(), int(snap[i]), int(far[i]) >> bits)
            told.append((0, 0, int(begin[i]) >> bits, "FIRST" if first_kind[i] else "SHIFT", *own))
        columns = [[key[0].as_py()] * len(told), [key[1].as_py()] * len(told), *map(list, zip(*told, strict=True))]
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)

    ship(labelled.sparkSession)
    told = rows.groupBy("stream_id", "snap_id", "block").applyInArrow(run, "stream_id string, snap_id int, n_first long, n_shift long, pos long, kind string, src_stream string, src_snap int, shift long")
    return with_later_rounds(materialise(told, "region-counts"))


def with_later_rounds(told: DataFrame) -> DataFrame:
    """stream_id, snap_id, n_entries, bytes_meta from the regions counted in blocks (n_first, n_shift) and the blocks that moved whole (pos not null, as in ``_rounds``)."""
    later = _rounds(told.filter("pos is not null").drop("n_first", "n_shift"), 1).groupBy("stream_id", "snap_id", "kind").agg(F.count("*").alias("n"))
    n_of = lambda k: F.when(F.col("kind") == k, F.col("n")).otherwise(0).cast("long").alias(f"n_{k.lower()}")
    both = told.select("stream_id", "snap_id", "n_first", "n_shift").unionByName(later.select("stream_id", "snap_id", n_of("FIRST"), n_of("SHIFT")))
    size = lambda k: F.col(f"n_{k.lower()}") * entry_bytes(F.lit(k))
    return both.groupBy("stream_id", "snap_id").agg(F.sum(F.col("n_first") + F.col("n_shift")).cast("long").alias("n_entries"), F.sum(size("FIRST") + size("SHIFT")).cast("long").alias("bytes_meta"))


def build_nodes(labelled: DataFrame, algo: str = "md5") -> DataFrame:
    """stream_id, snap_id, level, idx, digest, label of every node all of whose chunks are FIRST, or all SHIFT.

    Siblings of unlike kind end the climb, so each level holds the homogeneous nodes only, half as many at most.
    """
    level = labelled.filter("label != 'FIXED'").select(
        "stream_id", "snap_id", F.lit(0).alias("level"), F.col("pos").alias("idx"), "digest", "label"
    )
    level = materialise(level, "nodes")
    every = level
    for k in range(1, MAX_LEVEL):
        pair = level.groupBy("stream_id", "snap_id", F.shiftright("idx", 1).alias("idx")).agg(
            F.count("*").alias("n"),
            F.min("label").alias("label"),
            F.max("label").alias("other"),
            F.min_by("digest", "idx").alias("left"),
            F.max_by("digest", "idx").alias("right"),
        )
        pair = pair.filter("n = 2 and label = other").select(
            "stream_id", "snap_id", F.lit(k).alias("level"), "idx", inner_digest(F.col("left"), F.col("right"), algo).alias("digest"), "label"
        )
        level = materialise(pair, "nodes")
        if level.isEmpty():
            return every
        every = every.unionByName(level)
    return every


def node_record(nodes: DataFrame) -> DataFrame:
    """Record of all FIRST nodes: the least (snapshot, place) for each digest and level."""
    return nodes.filter("label = 'FIRST'").groupBy("stream_id", "level", "digest").agg(F.min(F.struct("snap_id", "idx")).alias("source"))


def regions_by_digest(nodes: DataFrame, stages: str = "two", register: str = "first") -> DataFrame:
    """Regions found through digests.

    ``stages="one"`` models a single interleaved pass at its worst: inner nodes that the same snapshot enters stay unseen.
    ``register="first+shifted"`` also enters moved nodes, which later snapshots may name.
    """
    record = node_record(nodes)
    if register == "first+shifted":
        every = nodes.groupBy("stream_id", "level", "digest").agg(F.min(F.struct("snap_id", "idx")).alias("any_source"))
        record = every.join(record, ["stream_id", "level", "digest"], "left")
    moved = nodes.filter("label = 'SHIFT'").join(record, ["stream_id", "level", "digest"])
    if register == "first+shifted":
        earlier = F.col("any_source.snap_id") < F.col("snap_id")
        seen = F.col("source").isNotNull() & (F.col("source.snap_id") <= F.col("snap_id"))
        moved = moved.withColumn("source", F.when(seen, F.col("source")).when(earlier, F.col("any_source"))).filter("source is not null")
    limit = F.col("source.snap_id") <= F.col("snap_id")
    if stages == "one":
        limit = limit & ((F.col("level") == 0) | (F.col("source.snap_id") < F.col("snap_id")))
    moved = materialise(moved.filter(limit).select("stream_id", "snap_id", "level", "idx", "source"), "moved")
    first = nodes.filter("label = 'FIRST'").select("stream_id", "snap_id", "level", "idx", F.lit(None).cast(moved.schema["source"].dataType).alias("source"))

    def maximal(df: DataFrame, kind: str) -> DataFrame:
        up = df.select("stream_id", "snap_id", (F.col("level") - 1).alias("level"), F.explode(F.array(F.col("idx") * 2, F.col("idx") * 2 + 1)).alias("idx"))
        return df.join(up, ["stream_id", "snap_id", "level", "idx"], "left_anti").withColumn("kind", F.lit(kind))

    both = maximal(first, "FIRST").unionByName(maximal(moved, "SHIFT"))
    step = F.pow(F.lit(2), F.col("level")).cast("long")
    return both.select(
        "stream_id",
        "snap_id",
        "kind",
        "level",
        "idx",
        (F.col("idx") * step).alias("first_pos"),
        step.alias("n_chunks"),
        F.when(F.col("kind") == "SHIFT", F.col("stream_id")).alias("src_stream"),
        F.col("source.snap_id").alias("src_snap"),
        (F.col("source.idx") * step).alias("src_pos"),
    )


def entries(found: DataFrame) -> DataFrame:
    """n_entries and bytes_meta of every snapshot."""
    return found.groupBy("stream_id", "snap_id").agg(
        F.count("*").cast("long").alias("n_entries"), F.sum(entry_bytes(F.col("kind"))).cast("long").alias("bytes_meta")
    )
