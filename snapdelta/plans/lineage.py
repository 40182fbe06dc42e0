"""Whole-lineage jobs: what each method stores, per snapshot, and how snapshots come back.

All methods share chunking, digests and labels; they differ in what they keep:
``full`` every byte, ``bitmap`` one bit per chunk and the changed chunks, ``flat`` one entry per FIRST and SHIFT chunk and the FIRST
bytes, ``tree`` one entry per region and the FIRST bytes.  ``plans.packing`` writes what they keep; codecs are there as well.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.functions.columns import HEADER_BYTES, NODE_BYTES, SNAP_BYTES
from snapdelta.operators import classify as c
from snapdelta.operators import regions as r
from snapdelta.operators.order import running
from snapdelta.scratch import materialise

METHODS = ("full", "bitmap", "flat", "tree")


def manifest(labelled: DataFrame, method: str, first_snapshot: str = "dedup", found: DataFrame | None = None, mix: DataFrame | None = None, counts: DataFrame | None = None) -> DataFrame:
    """method, counts, n_entries, bytes_full, bytes_payload, bytes_meta, bytes_total of every snapshot.

    Snapshot 0 is a plain full write for ``bitmap`` and, where it is kept whole, for ``flat`` and ``tree``.  ``mix`` gives the label mix where
    ``labelled`` leaves FIXED chunks out; ``counts`` gives the regions' ``entries`` where they are known.
    """
    mix = c.label_mix(labelled) if mix is None else mix
    zero = F.lit(0).cast("long")
    start = F.col("snap_id") == 0
    if method == "tree":
        counts = r.entries(r.regions(labelled) if found is None else found) if counts is None else counts
        mix = mix.join(counts, ["stream_id", "snap_id"], "left")
        n, meta, payload = F.coalesce("n_entries", zero), F.coalesce("bytes_meta", zero), F.col("first_bytes")
    elif method == "flat":
        n = F.col("n_first") + F.col("n_shift")
        meta, payload = NODE_BYTES * F.col("n_first") + (2 * NODE_BYTES + SNAP_BYTES) * F.col("n_shift"), F.col("first_bytes")
    elif method == "bitmap":
        n = F.col("n_chunks") - F.col("n_fixed")
        meta = F.when(start, zero).otherwise(F.ceil(F.col("n_chunks") / 8))
        payload = F.when(start, F.col("n_bytes")).otherwise(F.col("changed_bytes"))
    elif method == "full":
        n, meta, payload = F.col("n_chunks"), zero, F.col("n_bytes")
    else:
        raise ValueError(f"no method called {method!r}")
    if first_snapshot == "full" and method in ("flat", "tree"):
        meta = F.when(start, zero).otherwise(meta)
    return mix.select(
        F.lit(method).alias("method"),
        "stream_id",
        F.col("snap_id").cast("long").alias("snap_id"),
        "n_chunks",
        "n_fixed",
        "n_first",
        "n_shift",
        n.cast("long").alias("n_entries"),
        F.col("n_bytes").alias("bytes_full"),
        payload.cast("long").alias("bytes_payload"),
        meta.cast("long").alias("bytes_meta"),
        (payload + meta + HEADER_BYTES).cast("long").alias("bytes_total"),
    )


def auto_method(labelled: DataFrame, full_threshold: float = 0.9) -> DataFrame:
    """Which snapshots to keep whole because nearly everything changed."""
    mix = c.label_mix(labelled)
    share = (F.col("n_chunks") - F.col("n_fixed")) / F.col("n_chunks")
    return mix.select(
        "stream_id",
        F.col("snap_id").cast("long").alias("snap_id"),
        (F.col("n_chunks") - F.col("n_fixed")).alias("n_changed"),
        F.when(share >= full_threshold, "full").otherwise("tree").alias("method"),
    )


def kept_whole(leaves: DataFrame, full_threshold: float = 0.9, scope: str = "stream") -> DataFrame:
    """Labels with increments switched off for snapshots of which the share ``full_threshold`` changed.

    Only the comparison with the place before is needed to decide.  All chunks of such a snapshot are FIRST and stored, so
    neither its digests are looked up nor its tree is climbed; later snapshots may point at them.  ``method`` tells which way a
    snapshot went.
    """
    marked = c.mark_fixed(leaves)
    keys = ["stream_id", "snap_id"]
    share = F.sum((~F.col("fixed")).cast("int")) / F.count("*")
    whole = marked.groupBy(*keys).agg(F.when(share >= full_threshold, "full").otherwise("tree").alias("method"))
    marked = marked.join(whole, keys)
    kept = marked.filter("method = 'full'")
    rest = marked.filter("method = 'tree' and not fixed")
    record = c.origins(kept.unionByName(rest), scope)
    by = ["stream_id", "digest"] if scope == "stream" else ["digest"]
    found = rest.join(record, by, "left")
    first = F.col("origin") == F.struct("snap_id", "stream_id", "pos")
    source = lambda f: F.when(~first, F.col("origin")[f])
    none = lambda t: F.lit(None).cast(t)
    columns = ["stream_id", "snap_id", "pos", "digest", "n_bytes", "method"]
    name = lambda label, stream, snap, pos, scope_: [label.alias("label"), stream.alias("src_stream"), snap.cast("int").alias("src_snap"), pos.alias("src_pos"), scope_.alias("dup_scope")]
    scope_of = F.when(~first, F.when(F.col("origin.snap_id") == F.col("snap_id"), "spatial").otherwise("temporal"))
    moved = found.select(*columns, *name(F.when(first, "FIRST").otherwise("SHIFT"), source("stream_id"), source("snap_id"), source("pos"), scope_of))
    plain = lambda df, label: df.select(*columns, *name(F.lit(label), none("string"), none("int"), none("long"), none("string")))
    return moved.unionByName(plain(kept, "FIRST")).unionByName(plain(marked.filter("method = 'tree' and fixed"), "FIXED"))


def first_offsets(labelled: DataFrame) -> DataFrame:
    """stream_id, snap_id, pos, n_bytes, offset of every FIRST chunk: sums per block of places, then within the block."""
    first = labelled.filter("label = 'FIRST'").select("stream_id", "snap_id", "pos", F.col("n_bytes").cast("long").alias("n_bytes"))
    return running(first, "pos", F.col("n_bytes"), "offset", ("stream_id", "snap_id"))


def pack_offsets(labelled: DataFrame, found: DataFrame | None = None) -> DataFrame:
    """FIRST regions with the offset of their bytes in the consolidated payload.

    Offsets come before any byte moves.  A region looks up the running sums at its two ends; its chunks are never listed.
    """
    found = (r.regions(labelled) if found is None else found).filter("kind = 'FIRST'")
    ends = F.array(F.col("first_pos"), F.col("first_pos") + F.col("n_chunks") - 1)
    looked = found.select("stream_id", "snap_id", "level", "idx", "first_pos", F.explode(F.array_distinct(ends)).alias("pos"))
    held = looked.join(first_offsets(labelled), ["stream_id", "snap_id", "pos"])
    start = F.min("offset")
    return held.groupBy("stream_id", F.col("snap_id").cast("long").alias("snap_id"), F.col("level").cast("long").alias("level"), "idx", "first_pos").agg(
        (F.max(F.col("offset") + F.col("n_bytes")) - start).cast("long").alias("n_bytes"), start.cast("long").alias("payload_offset")
    )


def payload(labelled: DataFrame, chunks: DataFrame) -> DataFrame:
    """The bytes that deltas hold: content of the FIRST chunks."""
    first = labelled.filter("label = 'FIRST'").select("stream_id", "snap_id", "pos")
    return chunks.select("stream_id", "snap_id", "pos", "content").join(first, ["stream_id", "snap_id", "pos"])


def _spread(df: DataFrame, first: Column, last: Column) -> DataFrame:
    """One row per block of 2**14 places between two places, in two steps so that no array exceeds 2**14 entries."""
    bits = r.BLOCK_BITS
    wide = df.withColumn("__top", F.explode(F.sequence(F.shiftright(first, 2 * bits), F.shiftright(last, 2 * bits))))
    low = F.greatest(F.shiftright(first, bits), F.shiftleft("__top", bits))
    high = F.least(F.shiftright(last, bits), F.shiftleft(F.col("__top") + 1, bits) - 1)
    return wide.withColumn("block", F.explode(F.sequence(low, high))).drop("__top")


def expand(found: DataFrame, places: tuple[int, int] | None = None) -> DataFrame:
    """One row per chunk that a region covers (within ``places``), with its block and the place its bytes are stored at.

    Regions are cut into blocks before their chunks are listed, so a region of any length is the work of many tasks.
    """
    last = F.col("first_pos") + F.col("n_chunks") - 1
    rows = found.withColumn("__first", F.col("first_pos")).withColumn("__last", last)
    if places is not None:
        rows = rows.withColumns({"__first": F.greatest("__first", F.lit(places[0])), "__last": F.least("__last", F.lit(places[1]))}).filter("__first <= __last")
    rows = _spread(rows, F.col("__first"), F.col("__last"))
    rows = rows.repartition("stream_id", "block", "snap_id")  # pieces travel before their chunks are listed
    bits = r.BLOCK_BITS
    low = F.greatest(F.col("__first"), F.shiftleft("block", bits))
    high = F.least(F.col("__last"), F.shiftleft(F.col("block") + 1, bits) - 1)
    rows = rows.withColumn("pos", F.explode(F.sequence(low, high)))
    moved = F.col("kind") == "SHIFT"
    return rows.select(
        "stream_id",
        "snap_id",
        "block",
        "pos",
        F.when(moved, F.col("src_stream")).otherwise(F.col("stream_id")).alias("at_stream"),
        F.when(moved, F.col("src_snap")).otherwise(F.col("snap_id")).alias("at_snap"),
        F.when(moved, F.col("src_pos") + F.col("pos") - F.col("first_pos")).otherwise(F.col("pos")).alias("at_pos"),
    )


def owners(found: DataFrame, extents: DataFrame, snaps: list[int] | None = None, places: tuple[int, int] | None = None) -> DataFrame:
    """stream_id, want, pos, at_stream, at_snap, at_pos: where the bytes of every place of the wanted snapshots are stored.

    ``extents`` holds (stream_id, snap_id, n_chunks).  The owner of a place in snapshot k is the region that covers it in the
    latest snapshot up to k.  Regions meet the wanted snapshots by (stream, block).
    """
    grid = extents if snaps is None else extents.filter(F.col("snap_id").isin(snaps))
    wanted = grid.filter("n_chunks > 0").select("stream_id", F.col("snap_id").alias("want"), "n_chunks")
    low, high = F.lit(0).cast("long"), F.col("n_chunks").cast("long") - 1
    if places is not None:
        low, high = F.greatest(low, F.lit(places[0])), F.least(high, F.lit(places[1]))
    wanted = _spread(wanted.filter(low <= high), low, high)
    if snaps is not None:
        found = found.filter(F.col("snap_id") <= max(snaps, default=-1))
    owned = expand(found, places)
    at = ["at_stream", "at_snap", "at_pos"]
    if snaps is not None and len(snaps) == 1:
        top = owned.groupBy("stream_id", "block", "pos").agg(F.max_by(F.struct(*at), "snap_id").alias("at"))
        held = top.select("stream_id", "block", "pos", "at.*").join(wanted, ["stream_id", "block"])
    else:
        # A place belongs to a region from its snapshot until the place's next region.
        owned = owned.withColumn("until", F.lead("snap_id").over(Window.partitionBy("stream_id", "block", "pos").orderBy("snap_id")))
        held = owned.join(wanted, ["stream_id", "block"]).filter((F.col("want") >= F.col("snap_id")) & (F.col("until").isNull() | (F.col("want") < F.col("until"))))
    return held.filter("pos < n_chunks").select("stream_id", "want", "pos", *at)


def restore(found: DataFrame, stored: DataFrame, extents: DataFrame, snaps: list[int] | None = None, places: tuple[int, int] | None = None) -> DataFrame:
    """stream_id, snap_id, pos, content of the wanted snapshots, from regions and stored bytes alone.

    Moved chunks always name a FIRST chunk, so one join fetches the bytes.
    """
    held = owners(found, extents, snaps, places)
    bytes_ = stored.select(F.col("stream_id").alias("at_stream"), F.col("snap_id").alias("at_snap"), F.col("pos").alias("at_pos"), "content")
    return held.join(bytes_, ["at_stream", "at_snap", "at_pos"]).select("stream_id", F.col("want").alias("snap_id"), "pos", "content")


def replay(found: DataFrame, stored: DataFrame, extents: DataFrame, order: str = "desc"):
    """Snapshot number and restored chunks, one snapshot after the other, the latest first: what a backward pass asks for.

    The owners of all snapshots are found once; each step filters them and fetches its bytes.
    """
    held = materialise(owners(found, extents), "replay-owners")
    bytes_ = stored.select(F.col("stream_id").alias("at_stream"), F.col("snap_id").alias("at_snap"), F.col("pos").alias("at_pos"), "content")
    numbers = sorted((row[0] for row in extents.select("snap_id").distinct().collect()), reverse=order == "desc")  # one number per snapshot
    for k in numbers:
        own = held.filter(F.col("want") == k).drop("want")
        yield k, own.join(bytes_, ["at_stream", "at_snap", "at_pos"]).select("stream_id", "pos", "content")


def restore_bitmap(labelled: DataFrame, chunks: DataFrame, snaps: list[int] | None = None) -> DataFrame:
    """The same from changed chunks: the latest change of every place up to the wanted snapshot."""
    changed = labelled.filter("label != 'FIXED'").select("stream_id", "snap_id", "pos")
    stored = chunks.select("stream_id", "snap_id", "pos", "content").join(changed, ["stream_id", "snap_id", "pos"])
    return restore(kept_in_place(changed), stored, extents(labelled), snaps)


def kept_in_place(changed: DataFrame) -> DataFrame:
    """Changed chunks in the shape of regions: each is stored where it stands."""
    none = lambda t, n: F.lit(None).cast(t).alias(n)
    return changed.select(
        "stream_id", "snap_id", F.lit("FIRST").alias("kind"), F.lit(0).alias("level"), F.col("pos").alias("idx"), F.col("pos").alias("first_pos"),
        F.lit(1).cast("long").alias("n_chunks"), none("string", "src_stream"), none("int", "src_snap"), none("long", "src_pos"),
    )


def extents(labelled: DataFrame) -> DataFrame:
    """stream_id, snap_id, n_chunks: places up to the last one of each snapshot."""
    return labelled.groupBy("stream_id", "snap_id").agg((F.max("pos") + 1).alias("n_chunks"))


def flat_regions(labelled: DataFrame) -> DataFrame:
    """Level-0 entries of the flat method in the shape of regions."""
    one = F.lit(1).cast("long")
    return labelled.filter("label != 'FIXED'").select(
        "stream_id", "snap_id", F.col("label").alias("kind"), F.lit(0).alias("level"), F.col("pos").alias("idx"), F.col("pos").alias("first_pos"), one.alias("n_chunks"), "src_stream", "src_snap", "src_pos"
    )


def bitmap_words(labelled: DataFrame) -> DataFrame:
    """stream_id, snap_id, word, bits: one bit per chunk that differs from the snapshot before, 32 to a word."""
    bit = F.when(F.col("label") != "FIXED", F.pow(F.lit(2), F.col("pos") % 32).cast("long")).otherwise(0)
    return labelled.groupBy("stream_id", F.col("snap_id").cast("long").alias("snap_id"), F.floor(F.col("pos") / 32).cast("long").alias("word")).agg(
        F.bit_or(bit).cast("long").alias("bits")
    )


def diff_runs(leaves: DataFrame, a: int, b: int) -> DataFrame:
    """stream_id, first_pos, n_chunks: runs of places in which two snapshots differ."""
    side = lambda k, n: leaves.filter(F.col("snap_id") == k).select("stream_id", "pos", F.col("digest").alias(n))
    both = side(a, "x").join(side(b, "y"), ["stream_id", "pos"], "full_outer").filter(~F.col("x").eqNullSafe(F.col("y")))
    labelled = both.select("stream_id", F.lit(b).alias("snap_id"), "pos", F.lit("FIRST").alias("label"), F.lit(None).cast("string").alias("src_stream"), F.lit(None).cast("int").alias("src_snap"), F.lit(None).cast("long").alias("src_pos"))
    return r.runs(labelled).select("stream_id", "first_pos", F.col("n_chunks").cast("long").alias("n_chunks"))


def ratio(full: Column, stored: Column) -> Column:
    return F.round(full / stored, 6)


def dedup_ratio(m: DataFrame, skip_first: bool = True) -> DataFrame:
    """method, stream_id, n_snaps, full, stored, ratio over a lineage; the first snapshot can be left out."""
    rows = m.filter("snap_id > 0") if skip_first else m
    return rows.groupBy("method", "stream_id").agg(
        F.count("*").cast("long").alias("n_snaps"), F.sum("bytes_full").cast("long").alias("full"), F.sum("bytes_total").cast("long").alias("stored")
    ).withColumn("ratio", ratio(F.col("full"), F.col("stored")))


def total_size(m: DataFrame, first_n: int = 10) -> DataFrame:
    return m.filter(F.col("snap_id") < first_n).groupBy("method").agg(F.sum("bytes_total").cast("long").alias("stored"), F.sum("bytes_full").cast("long").alias("full"))


def record_stats(nodes: DataFrame) -> DataFrame:
    """stream_id, n_leaf_digests, n_digests, bound_holds: what the record of a stream holds for ``flat`` and for ``tree``, at most twice as much."""
    kept = r.node_record(nodes)
    rows = kept.groupBy("stream_id").agg(F.count(F.when(F.col("level") == 0, 1)).alias("n_leaf_digests"), F.count("*").alias("n_digests"))
    return rows.withColumn("bound_holds", F.col("n_digests") <= 2 * F.col("n_leaf_digests"))


def region_lengths(found: DataFrame) -> DataFrame:
    """kind, n_regions, mean, median, p90, longest: chunks per region."""
    return found.groupBy("kind").agg(
        F.count("*").alias("n_regions"),
        F.round(F.avg("n_chunks"), 6).alias("mean"),
        F.percentile("n_chunks", F.lit(0.5)).alias("median"),
        F.percentile("n_chunks", F.lit(0.9)).alias("p90"),
        F.max("n_chunks").cast("long").alias("longest"),
    )


def io_overhead(m: DataFrame, bandwidth: float, codec_rate: float) -> DataFrame:
    """seconds_full, seconds_method, pays: reduction pays if the time to reduce is below the transfer time it saves."""
    rows = m.groupBy("method").agg(F.sum("bytes_full").alias("full"), F.sum("bytes_total").alias("stored"))
    plain = F.col("full") / bandwidth
    own = F.col("stored") / bandwidth + F.when(F.col("method") == "full", 0.0).otherwise(F.col("full") / codec_rate)
    return rows.select("method", F.round(plain, 6).alias("seconds_full"), F.round(own, 6).alias("seconds_method"), (own < plain).alias("pays"))
