"""Deltas as bytes: a header, metadata entries and the payload, written in bounded parts, and read back.

Parts of an object are rows (stream_id, snap_id, section, part_no, packed); joined in the order of ``SECTIONS`` and ``part_no`` they are
one consolidated object.  Sizes come first: running sums give every chunk and entry its offset, the offset names its part, and each
part is gathered on its own, so no row grows with the snapshot.

Header, 32 bytes, numbers big-endian: mark ``SD``, method (1 byte), height of the tree (1), chunk size (4), bytes of the snapshot (8), FIRST
entries (4), SHIFT entries (4), bytes of the payload (8).  A FIRST entry is the number of its node in the flat tree (4 bytes: root 0,
children 2i + 1 and 2i + 2); a SHIFT entry adds the number of the source node, in a tree of the same height, and the source's snapshot.
The ``bitmap`` method has a bit per chunk in place of entries, lowest bit first; ``full`` and codecs have none.

Buffers are dense: chunks 0 to n - 1 of one size, the last may be shorter.  The record is that of the stream.
"""

from __future__ import annotations

import bz2
import hashlib
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.functions.columns import HEADER_BYTES, heap_node, tree_height
from snapdelta.operators import regions as r
from snapdelta.operators.hot import lookup
from snapdelta.operators.order import running
from snapdelta.plans import lineage
from snapdelta.scratch import materialise, release
from snapdelta.ship import arrow_map, ship

SECTIONS = ("head", "bits", "first", "shift", "payload")
CODES = {"full": 0, "bitmap": 1, "flat": 2, "tree": 3}
CODECS = ("zstd", "lz4", "snappy", "gzip", "brotli", "bz2")
#: bytes of a payload part, entries of a metadata part
PART_BYTES = 1 << 18
PART_ENTRIES = 1 << 14


def chunk_bytes(content: Column, n_bytes: Column) -> Column:
    """The bytes of a chunk from its content: the text itself, or hex of twice its length."""
    return F.when(F.octet_length(content) == 2 * n_bytes, F.unhex(content)).otherwise(content.cast("binary"))


def counter_bytes(content: Column, n_bytes: Column) -> Column:
    """The bytes of a chunk of 4-byte counts that is given as the ``place:count`` pairs that are not zero, in the order of their places."""
    pairs = F.split(content, ",")
    at = lambda x: F.substring_index(x, ":", 1).cast("int")
    gap = lambda x, i: at(x) - F.when(i == 0, 0).otherwise(at(F.get(pairs, i - 1)) + 1)
    number = lambda x: F.lpad(F.hex(F.substring_index(x, ":", -1).cast("long")), 8, "0")
    held = F.array_join(F.transform(pairs, lambda x, i: F.concat(F.repeat(F.lit("00000000"), gap(x, i)), number(x))), "")
    width = (2 * n_bytes).cast("int")
    return F.unhex(F.rpad(F.when(content == "", F.lit("")).otherwise(held), width, F.lit("0")))


def big_endian(number: Column, width: int) -> Column:
    """An integer as ``width`` bytes; one that does not fit is an error."""
    fits = (number >= 0) & (number < F.lit(1 << min(8 * width, 62)))
    text = F.lpad(F.hex(number.cast("long")), 2 * width, "0")
    return F.unhex(F.when(fits, text).otherwise(F.raise_error(F.concat(F.lit(f"does not fit {width} bytes: "), number.cast("string")))))


def _gather(rows: DataFrame, section: str, part: Column, order: str) -> DataFrame:
    """Parts of a section from (stream_id, snap_id, piece): pieces of a part joined in their order, a bounded number of them."""
    rows = rows.withColumn("part_no", part.cast("long"))
    joined = F.expr(f"listagg(piece, X'') WITHIN GROUP (ORDER BY {order})")
    return rows.groupBy("stream_id", "snap_id", "part_no").agg(joined.alias("packed")).select(
        "stream_id", "snap_id", F.lit(section).alias("section"), "part_no", "packed"
    )


def _by_offset(rows: DataFrame, section: str) -> DataFrame:
    """Payload parts of chunks (stream_id, snap_id, pos, size, piece): a chunk belongs to the part in which it begins."""
    rows = running(rows, "pos", F.col("size"), "offset", ("stream_id", "snap_id"))
    return _gather(rows, section, F.floor(F.col("offset") / PART_BYTES), "pos")


def _entries(rows: DataFrame, section: str) -> DataFrame:
    """Metadata parts of entries (stream_id, snap_id, first_pos, piece)."""
    rows = running(rows, "first_pos", F.lit(1), "number", ("stream_id", "snap_id"))
    return _gather(rows, section, F.floor(F.col("number") / PART_ENTRIES), "first_pos")


def facts_of(labelled: DataFrame) -> DataFrame:
    """stream_id, snap_id, n_chunks, n_bytes, chunk_size and height of every snapshot; a hole in a buffer is an error."""
    facts = labelled.groupBy("stream_id", "snap_id").agg(
        F.count("*").alias("n_chunks"), F.max("pos").alias("last"), F.sum("n_bytes").cast("long").alias("n_bytes"), F.max("n_bytes").cast("long").alias("chunk_size")
    )
    n = F.when(F.col("last") + 1 == F.col("n_chunks"), F.col("n_chunks")).otherwise(F.raise_error(F.lit("packing needs dense buffers")))
    facts = facts.withColumn("n_chunks", n).withColumn("height", tree_height(F.col("n_chunks")))
    return facts.drop("last")


def pack(labelled: DataFrame, chunks: DataFrame, method: str = "tree", found: DataFrame | None = None, encode=chunk_bytes, codec: str | None = None, mode: str = "consolidated") -> DataFrame:
    """stream_id, snap_id, section, part_no, packed: everything that ``method`` stores.

    ``method`` is ``tree``, ``flat``, ``bitmap``, ``full`` or ``codec:<name>``.  ``codec`` compresses payload parts.  ``encode`` makes a chunk's
    bytes from (content, n_bytes).  ``mode="scattered"`` leaves every entry and chunk a row of its own, as without consolidation.
    """
    if method.startswith("codec:"):
        return compressed(pack(labelled, chunks, "full", encode=encode), method.partition(":")[2])
    if method not in CODES:
        raise ValueError(f"no method called {method!r}")
    keys = ["stream_id", "snap_id"]
    facts = facts_of(labelled)
    bytes_ = chunks.select(*keys, "pos", encode(F.col("content"), F.col("n_bytes")).alias("piece"), F.col("n_bytes").cast("long").alias("size"))
    parts, entries = [], None
    if method in ("tree", "flat"):
        if method == "flat":
            found = lineage.flat_regions(labelled)
        elif found is None:
            found = materialise(r.regions(labelled), "pack-regions")
        known = found.join(facts.select(*keys, "height"), keys)
        node = big_endian(heap_node(F.col("level"), F.col("idx"), F.col("height")), 4)
        source = big_endian(heap_node(F.col("level"), F.expr("shiftright(src_pos, level)"), F.col("height")), 4)
        first = known.filter("kind = 'FIRST'").select(*keys, "first_pos", node.alias("piece"))
        shift = known.filter("kind = 'SHIFT'").select(*keys, "first_pos", F.concat(node, source, big_endian(F.col("src_snap"), 4)).alias("piece"))
        parts += [("first", first, "first_pos"), ("shift", shift, "first_pos")]
        count = lambda k: F.count(F.when(F.col("kind") == k, 1)).alias(f"n_{k.lower()}")
        entries = found.groupBy(*keys).agg(count("FIRST"), count("SHIFT"))
        stored = labelled.filter("label = 'FIRST'").select(*keys, "pos")
    elif method == "bitmap":
        stored = labelled.filter("label != 'FIXED' or snap_id = 0").select(*keys, "pos")
        bit = F.when(F.col("label") != "FIXED", F.expr("shiftleft(1, cast(pos % 8 as int))")).otherwise(0)
        octets = labelled.filter("snap_id > 0").groupBy(*keys, F.shiftright("pos", 3).alias("first_pos")).agg(F.bit_or(bit).alias("bits"))
        parts.append(("bits", octets.select(*keys, "first_pos", big_endian(F.col("bits"), 1).alias("piece")), "first_pos"))
    else:
        stored = None
    payload = bytes_ if stored is None else bytes_.join(stored, [*keys, "pos"])
    parts.append(("payload", payload, "pos"))
    out = _heads(facts, entries, payload, CODES[method])
    for section, rows, order in parts:
        if mode == "scattered":
            own = rows.select(*keys, F.lit(section).alias("section"), F.col(order).alias("part_no"), F.col("piece").alias("packed"))
        elif section == "payload":
            own = _by_offset(rows, section)
        else:
            own = _entries(rows, section)
        out = out.unionByName(own)
    return compressed(out, codec) if codec else out


def _heads(facts: DataFrame, entries: DataFrame | None, payload: DataFrame, code: int) -> DataFrame:
    keys = ["stream_id", "snap_id"]
    held = payload.groupBy(*keys).agg(F.sum("size").alias("stored"))
    rows = facts.join(held, keys, "left")
    zero = F.lit(0).cast("long")
    if entries is None:
        rows = rows.withColumns({"n_first": zero, "n_shift": zero})
    else:
        rows = rows.join(entries, keys, "left")
    field = lambda c, width: big_endian(F.coalesce(c, zero), width)
    head = F.concat(
        F.lit(b"SD"), field(F.lit(code).cast("long"), 1), field(F.col("height"), 1), field(F.col("chunk_size"), 4), field(F.col("n_bytes"), 8),
        field(F.col("n_first"), 4), field(F.col("n_shift"), 4), field(F.col("stored"), 8),
    )
    return rows.select(*keys, F.lit("head").alias("section"), zero.alias("part_no"), head.alias("packed"))


def _press(name: str, data: bytes) -> bytes:
    """A part compressed; its plain length leads where the codec does not keep it."""
    return bz2.compress(data) if name == "bz2" else len(data).to_bytes(8) + pa.compress(data, codec=name, asbytes=True)


def _unpress(name: str, data: bytes) -> bytes:
    return bz2.decompress(data) if name == "bz2" else pa.decompress(data[8:], decompressed_size=int.from_bytes(data[:8]), codec=name, asbytes=True)


def _codec(name: str, back: bool):
    if name not in CODECS:
        raise ValueError(f"no codec called {name!r}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = _unpress if back else _press
        for batch in batches:
            at = batch.schema.get_field_index("packed")
            made = [one(name, d) if s == "payload" else d for s, d in zip(batch.column("section").to_pylist(), batch.column("packed").to_pylist(), strict=True)]
            yield batch.set_column(at, "packed", pa.array(made, pa.binary()))

    return run


def compressed(deltas: DataFrame, codec: str) -> DataFrame:
    """The parts with their payload compressed, each part on its own."""
    return arrow_map(deltas, _codec(codec, False), deltas.schema)


def decompressed(deltas: DataFrame, codec: str) -> DataFrame:
    return arrow_map(deltas, _codec(codec, True), deltas.schema)


def codec_sizes(whole: DataFrame, codecs: tuple[str, ...] = CODECS) -> DataFrame:
    """stream_id, snap_id, codec, bytes_full, stored of packed objects under each codec, all in one pass over the parts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            streams, snaps, sections, parts = (batch.column(c).to_pylist() for c in ("stream_id", "snap_id", "section", "packed"))
            rows = [(s, k, c, len(d) * (x == "payload"), len(_press(c, d) if x == "payload" else d)) for s, k, x, d in zip(streams, snaps, sections, parts, strict=True) for c in codecs]
            kinds = (pa.string(), pa.int32(), pa.string(), pa.int64(), pa.int64())
            columns = [pa.array(v, t) for v, t in zip(zip(*rows, strict=True) if rows else [[]] * 5, kinds, strict=True)]
            yield pa.RecordBatch.from_arrays(columns, names=["stream_id", "snap_id", "codec", "n", "m"])

    rows = arrow_map(whole.select("stream_id", "snap_id", "section", "packed"), run, "stream_id string, snap_id int, codec string, n long, m long")
    return rows.groupBy("stream_id", "snap_id", "codec").agg(F.sum("n").cast("long").alias("bytes_full"), F.sum("m").cast("long").alias("stored"))


def counter_codec_sizes(told: DataFrame, n_cells: int, counts: tuple[int, ...], codecs: tuple[str, ...] = CODECS) -> DataFrame:
    """n_snaps, codec, full, stored after the first snapshot: what ``codec_sizes`` gives of arrays of ``n_cells`` counts of 4 bytes packed in full.

    ``told`` holds (n_snaps, snap_id, cell, n): what is added to a count at each moment of each series of ``counts`` snapshots.  The additions to
    a part meet in one task, which makes the part's bytes at every moment and keeps only their lengths: no bytes are written or shuffled.
    Moments of different series at which a part holds the same bytes are compressed once.
    """
    per = PART_BYTES // 4
    spark = told.sparkSession
    rows = told.select("n_snaps", F.floor(F.col("cell") / per).cast("long").alias("part"), "snap_id", (F.col("cell") % per).cast("int").alias("at"), F.col("n").cast("long").alias("n"))
    every = spark.range(-(-n_cells // per)).select(F.explode(F.array(*map(F.lit, counts))).alias("n_snaps"), F.col("id").alias("part"))
    rows = rows.unionByName(every.select("*", F.lit(0).alias("snap_id"), F.lit(0).alias("at"), F.lit(0).cast("long").alias("n")))  # parts that nothing is added to

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = key[0].as_py()
        series, snaps, at, n = (np.concatenate(c) for c in zip(*([b.column(c).to_numpy() for c in ("n_snaps", "snap_id", "at", "n")] for b in batches), strict=True))
        known: dict[bytes, dict[str, int]] = {}
        rows = []
        for n_snaps in counts:
            held = np.zeros(min(per, n_cells - part * per), np.int64)
            full, stored, sizes = 0, dict.fromkeys(codecs, 0), None
            for k in range(n_snaps):
                now = (series == n_snaps) & (snaps == k)
                if now.any():
                    np.add.at(held, at[now], n[now])
                    sizes = None
                if held.max(initial=0) >> 32:
                    raise ValueError("a count does not fit four bytes")
                if not k:
                    continue
                if sizes is None:
                    data = held.astype(">u4").tobytes()
                    name = hashlib.sha256(data).digest()
                    sizes = known.get(name) or {c: len(_press(c, data)) for c in codecs}
                    known[name] = sizes
                full += 4 * len(held)
                for c in codecs:
                    stored[c] += sizes[c]
            rows += [(n_snaps, c, full, stored[c]) for c in codecs]
        columns = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.string(), pa.int64(), pa.int64()), strict=True)]
        yield pa.RecordBatch.from_arrays(columns, names=["n_snaps", "codec", "full", "stored"])

    ship(spark)
    each = rows.groupBy("part").applyInArrow(run, "n_snaps int, codec string, full long, stored long")
    heads = HEADER_BYTES * (F.col("n_snaps") - 1)
    return each.groupBy("n_snaps", "codec").agg(F.sum("full").cast("long").alias("full"), F.sum("stored").alias("stored")).select(
        F.col("n_snaps").cast("long").alias("n_snaps"), "codec", "full", (F.col("stored") + heads).cast("long").alias("stored")
    )


def number_at(packed: Column, at: Column | int, width: int) -> Column:
    """The big-endian number of ``width`` bytes that begins at byte ``at`` (from 0)."""
    at = F.lit(at) if isinstance(at, int) else at
    return F.conv(F.hex(F.substring(packed, (at + 1).cast("int"), F.lit(width))), 16, 10).cast("long")


def heads(deltas: DataFrame) -> DataFrame:
    """The fields of every header."""
    rows = deltas.filter("section = 'head'")
    at = {"code": (2, 1), "height": (3, 1), "chunk_size": (4, 4), "n_bytes": (8, 8), "n_first": (16, 4), "n_shift": (20, 4), "bytes_payload": (24, 8)}
    rows = rows.select("stream_id", "snap_id", *(number_at(F.col("packed"), *where).alias(name) for name, where in at.items()))
    return rows.withColumn("n_chunks", F.coalesce(F.ceil(F.col("n_bytes") / F.nullif(F.col("chunk_size"), F.lit(0))), F.lit(0)).cast("long"))


def sizes(deltas: DataFrame) -> DataFrame:
    """stream_id, snap_id, bytes_full, bytes_payload, bytes_meta, bytes_total: lengths of what was written."""
    long = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    of = lambda *sections: F.sum(F.when(F.col("section").isin(*sections), F.octet_length("packed")))
    full = F.max(F.when(F.col("section") == "head", number_at(F.col("packed"), 8, 8)))
    return deltas.groupBy("stream_id", "snap_id").agg(
        long(full).alias("bytes_full"),
        long(of("payload")).alias("bytes_payload"),
        long(of("bits", "first", "shift")).alias("bytes_meta"),
        long(F.sum(F.octet_length("packed"))).alias("bytes_total"),
    )


def _listed(deltas: DataFrame, section: str, width: int) -> DataFrame:
    """One row per entry of a section: its number and where it begins in its part."""
    rows = deltas.filter(F.col("section") == section)
    n = (F.octet_length("packed") / width).cast("int")
    rows = rows.withColumn("k", F.explode(F.sequence(F.lit(0), n - 1)))
    return rows.withColumn("at", F.col("k") * width)


def _placed(node: Column) -> tuple[Column, Column]:
    """Level (from the leaves, given ``height``) and index of a node by its number."""
    depth = F.length(F.bin(node + 1)) - 1
    return F.col("height") - depth, node + 1 - F.pow(F.lit(2), depth).cast("long")


def unpacked_regions(deltas: DataFrame) -> DataFrame:
    """The regions that the metadata of ``tree`` and ``flat`` objects, or the bits of ``bitmap`` ones, or whole snapshots stand for."""
    keys = ["stream_id", "snap_id"]
    top = heads(deltas).select(*keys, "height", "code", "n_chunks")

    def shape(rows: DataFrame, kind: str, node: Column, source: Column, snap: Column) -> DataFrame:
        rows = rows.select(*keys, node.alias("node"), source.alias("source"), snap.cast("int").alias("src_snap")).join(top, keys)
        level, idx = _placed(F.col("node"))
        rows = rows.withColumns({"level": level.cast("int"), "idx": idx})
        src = F.col("source") + 1 - F.pow(F.lit(2), F.col("height") - F.col("level")).cast("long")  # the source may lie beyond this tree
        step = F.pow(F.lit(2), F.col("level")).cast("long")
        return rows.select(
            *keys, F.lit(kind).alias("kind"), "level", "idx", (F.col("idx") * step).alias("first_pos"), step.alias("n_chunks"),
            F.when(F.col("src_snap").isNotNull(), F.col("stream_id")).alias("src_stream"), "src_snap", (src * step).alias("src_pos"),
        )

    none = F.lit(None)
    packed, at = F.col("packed"), F.col("at")
    first = shape(_listed(deltas, "first", 4), "FIRST", number_at(packed, at, 4), none.cast("long"), none.cast("int"))
    moved = shape(_listed(deltas, "shift", 12), "SHIFT", number_at(packed, at, 4), number_at(packed, at + 4, 4), number_at(packed, at + 8, 4))
    octet = _listed(deltas, "bits", 1).select(*keys, (F.col("part_no") * PART_ENTRIES + F.col("k")).alias("octet"), number_at(packed, at, 1).alias("bits"))
    set_ = octet.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(7)))).filter(F.expr("shiftright(bits, b) & 1 = 1"))
    changed = lineage.kept_in_place(set_.select(*keys, (F.col("octet") * 8 + F.col("b")).alias("pos")))
    zero = F.lit(0).cast("long")
    whole = top.filter((F.col("code") == CODES["full"]) | ((F.col("code") == CODES["bitmap"]) & (F.col("snap_id") == 0))).filter("n_chunks > 0")
    whole = whole.select(
        *keys, F.lit("FIRST").alias("kind"), F.col("height").cast("int").alias("level"), zero.alias("idx"), zero.alias("first_pos"), "n_chunks",
        none.cast("string").alias("src_stream"), none.cast("int").alias("src_snap"), none.cast("long").alias("src_pos"),
    )
    return first.unionByName(moved).unionByName(changed).unionByName(whole)


def read_places(places: DataFrame, found: DataFrame, deltas: DataFrame) -> DataFrame:
    """Add ``piece``, the bytes of stored places (at_stream, at_snap, at_pos), each of which is named once.

    The byte offset of a FIRST region follows from the lengths of those before it; a place adds its distance from the region's start.
    Regions and places meet within blocks of 2**14 places, then parts are looked up by (stream, snapshot, part).
    """
    keys = ["stream_id", "snap_id"]
    facts = heads(deltas).select(*keys, "chunk_size", F.col("n_bytes").alias("__total"))
    own = found.filter("kind = 'FIRST'").select(*keys, "first_pos", "n_chunks").join(facts, keys)
    length = F.least(F.col("n_chunks") * F.col("chunk_size"), F.col("__total") - F.col("first_pos") * F.col("chunk_size"))
    own = running(own.withColumn("length", length), "first_pos", F.col("length"), "base", tuple(keys))
    marks = lineage._spread(own, F.col("first_pos"), F.col("first_pos") + F.col("n_chunks") - 1).select(
        F.col("stream_id").alias("at_stream"), F.col("snap_id").alias("at_snap"), "block",
        F.greatest(F.col("first_pos"), F.shiftleft("block", r.BLOCK_BITS)).alias("at_pos"),
        F.lit(0).alias("__mark"), F.struct("first_pos", "chunk_size", "__total", "base").alias("__region"),
    )
    wanted = places.select("at_stream", "at_snap", F.shiftright("at_pos", r.BLOCK_BITS).alias("block"), "at_pos", F.lit(1).alias("__mark"), F.lit(None).cast(marks.schema["__region"].dataType).alias("__region"))
    latest = Window.partitionBy("at_stream", "at_snap", "block").orderBy("at_pos", "__mark").rowsBetween(Window.unboundedPreceding, 0)
    both = wanted.unionByName(marks).withColumn("__region", F.last("__region", ignorenulls=True).over(latest)).filter("__mark = 1")
    both = both.select("at_stream", "at_snap", "at_pos", "__region.*")
    size = F.col("chunk_size")
    both = both.withColumn("offset", F.col("base") + (F.col("at_pos") - F.col("first_pos")) * size)
    # A chunk lies in the part in which it begins; a part begins with the first chunk at or after its boundary.
    both = both.withColumn("part_no", F.floor(F.col("offset") / PART_BYTES).cast("long"))
    into = F.col("offset") - F.ceil(F.col("part_no") * PART_BYTES / size) * size
    length = F.least(size, F.col("__total") - F.col("at_pos") * size)
    parts = deltas.filter("section = 'payload'").select(F.col("stream_id").alias("at_stream"), F.col("snap_id").alias("at_snap"), "part_no", "packed")
    piece = F.substring(F.col("packed"), (into + 1).cast("int"), length.cast("int"))
    return both.join(parts, ["at_stream", "at_snap", "part_no"]).select("at_stream", "at_snap", "at_pos", piece.alias("piece"))


def restore(deltas: DataFrame, snaps: list[int] | None = None, places: tuple[int, int] | None = None, codec: str | None = None) -> DataFrame:
    """stream_id, snap_id, pos, piece (binary) of the wanted snapshots, from packed objects alone."""
    if codec:
        deltas = decompressed(deltas, codec)
    found = materialise(unpacked_regions(deltas), "unpacked-regions")
    extents = heads(deltas).select("stream_id", "snap_id", "n_chunks")
    return fetched(lineage.owners(found, extents, snaps, places), found, deltas)


def fetched(held: DataFrame, found: DataFrame, deltas: DataFrame) -> DataFrame:
    """stream_id, snap_id, pos, piece from the owners of wanted places; every stored place is read once, however often it is wanted."""
    at = ["at_stream", "at_snap", "at_pos"]
    held = materialise(held, "owners")
    named = held.groupBy(*at).agg(F.count("*").alias("__n"))
    bytes_ = read_places(named, found, deltas).join(named, at)
    full = lookup(held, bytes_, at, "piece", F.col("pos"))
    return full.select("stream_id", F.col("want").alias("snap_id"), "pos", "piece")


def throughput(labelled_of, chunks: DataFrame, methods: tuple[str, ...] = ("full", "bitmap", "flat", "tree"), encode=chunk_bytes) -> DataFrame:
    """method, bytes_full, bytes_stored, seconds, mb_per_second: original bytes by the time to make the delta and copy it to storage.

    ``labelled_of`` labels the chunks anew for every method that needs labels, so each pays for its own digests and joins; ``full`` and codecs only
    cut and copy.
    """
    spark = chunks.sparkSession
    rows = []
    for method in methods:
        began = time.perf_counter()
        plain = method == "full" or method.startswith("codec:")
        source = chunks.select("stream_id", "snap_id", "pos", "n_bytes") if plain else materialise(labelled_of(chunks), "throughput-labels")
        made = materialise(pack(source, chunks, method, encode=encode), "throughput")
        seconds = time.perf_counter() - began
        total = sizes(made).agg(F.sum("bytes_full"), F.sum("bytes_total")).first()
        rows.append((method, int(total[0] or 0), int(total[1] or 0), seconds, (total[0] or 0) / seconds / 1e6))
        release(made)
        if not plain:
            release(source)
    return spark.createDataFrame(rows, "method string, bytes_full long, bytes_stored long, seconds double, mb_per_second double")
