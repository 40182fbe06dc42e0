"""Labels of chunks: FIXED, FIRST, SHIFT, and where moved chunks come from.

A chunk is FIXED when it equals the chunk at its place in the snapshot before.  Otherwise the least
(snapshot, place) that holds its digest anywhere in the lineage decides: there it is FIRST, elsewhere SHIFT.  This needs no
order of execution: one window over places, one partially aggregated minimum and one join on digests.  Digests of more than a
thousandth of the rows (the chunk of zeros) join by broadcast, of which there are a thousand at most; the others by shuffling.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.functions.columns import digest
from snapdelta.operators.hot import lookup
from snapdelta.scratch import materialise

def mark_fixed(leaves: DataFrame) -> DataFrame:
    """Add ``fixed``."""
    history = Window.partitionBy("stream_id", "pos").orderBy("snap_id")
    before = F.lag(F.struct("snap_id", "digest")).over(history)
    same = (before["snap_id"] == F.col("snap_id") - 1) & (before["digest"] == F.col("digest"))
    return leaves.withColumn("fixed", F.coalesce(same, F.lit(False)))


def origins(rows: DataFrame, scope: str = "stream") -> DataFrame:
    """Record of digests: the first (snapshot, stream, place) of each, by a partial minimum that hot digests do not skew."""
    keys = ["stream_id", "digest"] if scope == "stream" else ["digest"]
    least = F.min(F.struct("snap_id", "stream_id", "pos"))
    return rows.groupBy(*keys).agg(least.alias("origin"))


def with_origins(rows: DataFrame, scope: str = "stream") -> DataFrame:
    """Add ``origin``: the first place of the digest."""
    keys = ["stream_id", "digest"] if scope == "stream" else ["digest"]
    least = F.min(F.struct("snap_id", "stream_id", "pos")).alias("origin")
    return lookup(rows, rows.groupBy(*keys).agg(least, F.count("*").alias("__n")), keys, "origin", F.col("pos"))


def verified(chunks: DataFrame, weak_digest: Column) -> DataFrame:
    """Leaves whose digests are equal exactly where their bytes are: others that collide get a salt by first appearance.

    Each (digest, bytes) is reduced to one row before rows of a digest meet, so frequent chunks do not gather.
    """
    rows = chunks.select("stream_id", "snap_id", "pos", "content", weak_digest.alias("weak"), F.col("n_bytes").cast("long").alias("n_bytes"))
    seen = rows.groupBy("stream_id", "weak", "content").agg(F.min(F.struct("snap_id", "pos")).alias("at"))
    salt = F.row_number().over(Window.partitionBy("stream_id", "weak").orderBy("at")) - 1
    seen = seen.select("stream_id", "weak", "content", salt.alias("salt"))
    name = F.when(F.col("salt") == 0, F.col("weak")).otherwise(F.concat_ws("#", "weak", F.col("salt").cast("string")))
    return rows.join(seen, ["stream_id", "weak", "content"]).select("stream_id", "snap_id", "pos", name.alias("digest"), "n_bytes")


def classify(leaves: DataFrame, first_snapshot: str = "dedup", scope: str = "stream") -> DataFrame:
    """Add label, src_stream, src_snap, src_pos and dup_scope (spatial or temporal) to every chunk.

    ``first_snapshot="full"`` keeps snapshot 0 whole: all its chunks are FIRST.  ``scope="global"`` lets all streams share the record.
    """
    return label_marked(materialise(mark_fixed(leaves), "marked"), first_snapshot, scope)  # read three times


def changed_blocks(chunks: DataFrame, bits: int = 6) -> DataFrame:
    """stream_id, snap_id, block, same: one digest over the bytes of every block of 2**bits chunks, compared with the snapshot before."""
    joined = F.expr("md5(listagg(content, '') WITHIN GROUP (ORDER BY pos))").alias("root")
    roots = chunks.groupBy("stream_id", "snap_id", F.shiftright("pos", bits).alias("block")).agg(joined, F.sum("n_bytes").alias("size"))
    before = F.lag(F.struct("snap_id", "root", "size")).over(Window.partitionBy("stream_id", "block").orderBy("snap_id"))
    same = (before["snap_id"] == F.col("snap_id") - 1) & (before["root"] == F.col("root")) & (before["size"] == F.col("size"))
    return roots.select("stream_id", "snap_id", "block", F.coalesce(same, F.lit(False)).alias("same"))


def mark_fixed_topdown(chunks: DataFrame, blocks: DataFrame, bits: int = 6, algo: str = "md5") -> DataFrame:
    """What ``mark_fixed`` gives, but only chunks of changed blocks and of the same blocks one snapshot earlier are digested.

    ``hashed`` tells which; chunks of unchanged blocks are FIXED without a look at them and have no digest unless the next snapshot asks.
    """
    keys = ["stream_id", "snap_id", "block"]
    moved = blocks.filter("not same").select(*keys)
    look = moved.unionByName(moved.withColumn("snap_id", F.col("snap_id") - 1)).distinct()
    rows = chunks.select("stream_id", "snap_id", "pos", "content", F.col("n_bytes").cast("long").alias("n_bytes"), F.shiftright("pos", bits).alias("block"))
    seen = rows.join(look, keys, "left_semi").withColumn("digest", digest(F.col("content"), algo)).drop("content")
    seen = mark_fixed(seen).withColumn("hashed", F.lit(True))
    seen = seen.join(blocks, keys).withColumn("fixed", F.col("fixed") | F.col("same")).drop("same")
    rest = rows.drop("content").join(look, keys, "left_anti")
    rest = rest.withColumns({"digest": F.lit(None).cast("string"), "fixed": F.lit(True), "hashed": F.lit(False)})
    return seen.unionByName(rest).drop("block")


def mark_dirty(chunks: DataFrame, touched: DataFrame, algo: str = "md5") -> DataFrame:
    """Leaves with ``fixed`` from a change feed (stream_id, snap_id, pos): what was not touched since the snapshot before is FIXED unread.

    Snapshot 0 is touched everywhere.  Touched places count as changed even where they hold the same bytes again.
    """
    keys = ["stream_id", "snap_id", "pos"]
    rows = chunks.select(*keys, "content", F.col("n_bytes").cast("long").alias("n_bytes"))
    first = F.col("snap_id") == 0
    seen = rows.filter(first).unionByName(rows.filter(~first).join(touched.select(*keys), keys, "left_semi"))
    seen = seen.withColumns({"digest": digest(F.col("content"), algo), "fixed": F.lit(False)}).drop("content")
    rest = rows.filter(~first).join(touched.select(*keys), keys, "left_anti").drop("content")
    return seen.unionByName(rest.withColumns({"digest": F.lit(None).cast("string"), "fixed": F.lit(True)}))


def label_marked(marked: DataFrame, first_snapshot: str = "dedup", scope: str = "stream") -> DataFrame:
    """Labels of chunks that carry ``fixed``."""
    moving = marked.filter("not fixed")
    seen = with_origins(moving, scope)
    own = F.struct("snap_id", "stream_id", "pos")
    first = F.col("origin") == own
    if first_snapshot == "full":
        first = first | (F.col("snap_id") == 0)
    seen = seen.withColumn("label", F.when(first, "FIRST").otherwise("SHIFT"))
    moved = F.col("label") == "SHIFT"
    part = lambda f: F.when(moved, F.col("origin")[f]).alias(f"src_{f.split('_')[0]}")
    scope_of = F.when(moved, F.when(F.col("origin")["snap_id"] == F.col("snap_id"), "spatial").otherwise("temporal"))
    columns = ["stream_id", "snap_id", "pos", "digest", "n_bytes"]
    seen = seen.select(
        *columns, "label", part("stream_id"), part("snap_id"), part("pos"), scope_of.alias("dup_scope")
    )
    still = marked.filter("fixed").select(
        *columns,
        F.lit("FIXED").alias("label"),
        *(F.lit(None).cast(t).alias(n) for n, t in (("src_stream", "string"), ("src_snap", marked.schema["snap_id"].dataType), ("src_pos", "long"), ("dup_scope", "string"))),
    )
    return seen.unionByName(still)


#: places that a moment's number leaves room for
PLACE_BITS = 44


def label_changed(changed: DataFrame) -> DataFrame:
    """What ``label_marked`` gives of (stream_id, snap_id, pos, digest, n_bytes) that all changed, without digests.

    A moment and its place are one number, so that the first of a digest is found by hashing alone.
    """
    at = F.shiftleft(F.col("snap_id").cast("long"), PLACE_BITS) + F.col("pos")
    rows = changed.select("stream_id", "digest", at.alias("at"), "n_bytes")
    seen = lookup(rows, rows.groupBy("stream_id", "digest").agg(F.min("at").alias("origin"), F.count("*").alias("__n")), ["stream_id", "digest"], "origin", F.col("at"))
    snap = lambda c: F.shiftright(c, PLACE_BITS).cast("int")
    place = lambda c: F.col(c).bitwiseAND(F.lit((1 << PLACE_BITS) - 1))
    moved = F.col("origin") != F.col("at")
    return seen.select(
        "stream_id", snap("at").alias("snap_id"), place("at").alias("pos"), "n_bytes", F.when(moved, "SHIFT").otherwise("FIRST").alias("label"), F.when(moved, F.col("stream_id")).alias("src_stream"),
        F.when(moved, snap("origin")).alias("src_snap"), F.when(moved, place("origin")).alias("src_pos"), F.when(moved, F.when(snap("origin") == snap("at"), "spatial").otherwise("temporal")).alias("dup_scope"),
    )


def label_mix(labelled: DataFrame) -> DataFrame:
    """n_fixed, n_first, n_shift, n_spatial, n_temporal, n_chunks, n_bytes of every snapshot."""
    count = lambda c: F.count(F.when(c, 1)).cast("long")
    return labelled.groupBy("stream_id", "snap_id").agg(
        *(count(F.col("label") == k).alias(f"n_{k.lower()}") for k in ("FIXED", "FIRST", "SHIFT")),
        *(count(F.col("dup_scope") == k).alias(f"n_{k}") for k in ("spatial", "temporal")),
        F.count("*").cast("long").alias("n_chunks"),
        F.sum("n_bytes").cast("long").alias("n_bytes"),
        F.sum(F.when(F.col("label") == "FIRST", F.col("n_bytes")).otherwise(0)).cast("long").alias("first_bytes"),
        F.sum(F.when(F.col("label") != "FIXED", F.col("n_bytes")).otherwise(0)).cast("long").alias("changed_bytes"),
    )
