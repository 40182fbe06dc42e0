"""Queries that build a store snapshot by snapshot and read it back."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.plans import catalog, oracles
from snapdelta.scratch import shared_root
from snapdelta.sources.store import Store
from snapdelta.streaming import capture


def empty(spark: SparkSession) -> Store:
    return Store(spark, f"{shared_root(spark)}/snapdelta/store-{uuid.uuid4().hex}")


def built(spark: SparkSession, sf_dir: str, work: str, **options) -> Store:
    """A store of all snapshots of the workload."""
    store = empty(spark)
    chunks = catalog.chunks_of(spark, sf_dir, work)
    for k in range(catalog.n_snaps(chunks)):
        store.append(chunks.filter(F.col("snap_id") == k), k, **options)
    return store


def digests(rows: DataFrame) -> DataFrame:
    return rows.select("stream_id", F.col("snap_id").cast("long").alias("snap_id"), "pos", F.md5("piece").alias("digest"))


def _forked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stream forked at snapshot 2, restored through pointers into its parent."""
    store = built(spark, sf_dir, "vectors_swapped")
    store.fork("vectors", 2, "other")
    return digests(store.restore(streams=["other"]))


def _continued(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stream forked at snapshot 1 that goes on with snapshots of its own, beside the parent that goes on with others."""
    store = built(spark, sf_dir, "vectors_negated")
    store.fork("vectors", 1, "other")
    own = catalog.chunks_of(spark, sf_dir, "vectors_rotated").withColumn("stream_id", F.lit("other"))
    for k in range(2, catalog.n_snaps(own)):
        store.append(own.filter(F.col("snap_id") == k), k)
    return digests(store.restore())


def _two_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams that capture at their own pace: the second starts when the first has ended, and every append is delivered twice."""
    store = empty(spark)
    for work, stream in (("vectors_negated", "a"), ("vectors_rotated", "b")):
        chunks = catalog.chunks_of(spark, sf_dir, work).withColumn("stream_id", F.lit(stream))
        for k in range(catalog.n_snaps(chunks)):
            stored = [store.append(chunks.filter(F.col("snap_id") == k), k) for _ in range(2)]
            if stored != [1, 0]:
                raise AssertionError(f"stored {stored} streams")
    return digests(store.restore())


def _rebased(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = built(spark, sf_dir, "events")
    return digests(store.rebase(2, store.path + "-base").restore())


def _vacuumed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is left after all but two snapshots were deleted."""
    store = built(spark, sf_dir, "vectors_negated")
    freed = store.vacuum([2, 4])
    if freed <= 0:
        raise AssertionError(f"freed {freed} bytes")
    return digests(store.restore())


def _streamed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Snapshots that arrive as a stream are stored as they come; all of them are restored at the end."""
    store = empty(spark)
    capture.stream_append(catalog.chunks_of(spark, sf_dir, "vectors_negated"), store)
    return digests(store.restore())


def _views(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The store's tables by SQL."""
    built(spark, sf_dir, "vectors_swapped").register_views()
    return spark.sql(
        """SELECT m.stream_id, CAST(m.snap_id AS BIGINT) AS snap_id, m.n_entries, count(r.kind) AS n_regions, any_value(n.n_digests) AS n_digests FROM snap_manifest m
        LEFT JOIN snap_regions r ON r.stream_id = m.stream_id AND r.snap_id = m.snap_id
        LEFT JOIN (SELECT stream_id, count(*) AS n_digests FROM snap_record GROUP BY stream_id) n ON n.stream_id = m.stream_id GROUP BY ALL"""
    )


def _image(work: str, where: str = "TRUE", stream: str = "stream_id", snap: str = "CAST(snap_id AS BIGINT)") -> str:
    """Chunks of the original images by the digest of their bytes."""
    return f"SELECT {stream} AS stream_id, {snap} AS snap_id, CAST(pos AS BIGINT) AS pos, md5(content) AS digest FROM ({catalog.WORK[work].duck()}) i WHERE {where}"


_SIZES = ["stream_id", "CAST(snap_id AS BIGINT) AS snap_id", "n_entries", "bytes_payload", "bytes_meta", "bytes_total"]

QUERIES = {
    "store_append_each": lambda s, d: digests(built(s, d, "vectors_rotated").restore()),
    "store_manifest": lambda s, d: built(s, d, "events").manifest().selectExpr(*_SIZES),
    "store_two_streams": _two_streams,
    "store_auto_restore": lambda s, d: digests(built(s, d, "turnover", full_threshold=0.9).restore()),
    "store_auto_method": lambda s, d: built(s, d, "turnover", full_threshold=0.9).manifest().select("stream_id", F.col("snap_id").cast("long").alias("snap_id"), "method"),
    "store_latest": lambda s, d: digests(built(s, d, "events").latest()),
    "store_views": _views,
    "fork_restore": _forked,
    "fork_continue": _continued,
    "rebase_restore": _rebased,
    "vacuum_kept": lambda s, d: built(s, d, "vectors_negated").needed([3]),
    "vacuum_deleted": _vacuumed,
    "stream_append_final": _streamed,
}
_MAN = oracles.manifest_cte(catalog.WORK["vectors_swapped"].duck(), "tree")
ORACLES = {
    "store_append_each": _image("vectors_rotated"),
    "store_manifest": oracles.manifest_cte(catalog.WORK["events"].duck(), "tree") + " SELECT stream_id, snap_id, n_entries, bytes_payload, bytes_meta, bytes_total FROM man",
    "store_two_streams": _image("vectors_negated", stream="'a'") + " UNION ALL " + _image("vectors_rotated", stream="'b'"),
    "store_auto_restore": _image("turnover"),
    "store_auto_method": oracles.whole(catalog.WORK["turnover"].duck()) + " SELECT stream_id, snap_id, method FROM m",
    "store_latest": _image("events", f"snap_id = (SELECT max(snap_id) FROM ({catalog.WORK['events'].duck()}) j)"),
    "store_views": _MAN + ", k AS (SELECT stream_id, count(*) AS n FROM rec WHERE src IS NOT NULL AND lvl = 0 GROUP BY ALL) SELECT stream_id, snap_id, n_entries, n_entries AS n_regions, n AS n_digests FROM man JOIN k USING (stream_id)",
    "fork_restore": _image("vectors_swapped", "snap_id <= 2", "'other'"),
    "fork_continue": _image("vectors_negated") + " UNION ALL " + _image("vectors_negated", "snap_id <= 1", "'other'") + " UNION ALL " + _image("vectors_rotated", "snap_id >= 2", "'other'"),
    "rebase_restore": _image("events", "snap_id = 2", snap="0::BIGINT"),
    "vacuum_deleted": _image("vectors_negated", "snap_id IN (2, 4)"),
    "stream_append_final": _image("vectors_negated"),
    "vacuum_kept": oracles.labels(catalog.WORK["vectors_negated"].duck())
    + """, owner AS (SELECT stream_id, pos, max_by(CASE WHEN label = 'FIRST' THEN snap_id ELSE os END, snap_id) AS s, max_by(CASE WHEN label = 'FIRST' THEN pos ELSE op END, snap_id) AS p FROM lab WHERE snap_id <= 3 AND label <> 'FIXED' GROUP BY ALL),
    u AS (SELECT DISTINCT stream_id, s AS snap_id, p FROM owner), st AS (SELECT stream_id, snap_id, count(*) AS n FROM lab WHERE label = 'FIRST' GROUP BY ALL)
    SELECT st.stream_id, st.snap_id, count(u.p) AS n_needed, any_value(st.n) AS n_stored FROM st LEFT JOIN u USING (stream_id, snap_id) GROUP BY ALL""",
}
