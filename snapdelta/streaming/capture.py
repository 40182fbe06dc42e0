"""Windowed counters over events, in batch and as a stream that is written once per micro-batch."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.scratch import shared_root


def _counts(grouped) -> DataFrame:
    cents = F.sum(F.round(F.col("value") * 100)).cast("long")
    return grouped.agg(F.count("*").alias("n_events"), cents.alias("cents"))


def tumbling(events: DataFrame, length: str = "1 day") -> DataFrame:
    return _counts(events.groupBy(F.window("ts", length).alias("w"), "event_type")).select(F.col("w.start").alias("start"), "event_type", "n_events", "cents")


def sliding(events: DataFrame, length: str = "2 days", slide: str = "1 day") -> DataFrame:
    return _counts(events.groupBy(F.window("ts", length, slide).alias("w"), "event_type")).select(F.col("w.start").alias("start"), "event_type", "n_events", "cents")


def sessions(events: DataFrame, gap: str = "12 hours") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n_events")).select("user_id", F.col("w.start").alias("start"), "n_events")


def streamed_counters(spark: SparkSession, sf_dir: str, length: str = "1 day") -> DataFrame:
    """``tumbling`` as a stream over the events file: partial counts per micro-batch, added up at the end.

    A micro-batch writes a folder of its own by its number, so a repeated delivery replaces what it wrote before.
    """
    where = f"{shared_root(spark)}/snapdelta/stream-{uuid.uuid4().hex}"
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    source = spark.readStream.schema(schema).option("maxFilesPerTrigger", 4).parquet(f"{sf_dir}/events.parquet*")

    def write(batch: DataFrame, number: int) -> None:
        tumbling(batch, length).write.mode("overwrite").parquet(f"{where}/out/batch={number}")

    query = source.writeStream.foreachBatch(write).option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start()
    query.awaitTermination()
    rows = spark.read.parquet(f"{where}/out")
    return rows.groupBy("start", "event_type").agg(F.sum("n_events").cast("long").alias("n_events"), F.sum("cents").cast("long").alias("cents"))


def stream_append(chunks: DataFrame, store, late: str = "reject", trigger: dict | None = None) -> None:
    """Store the snapshots of ``chunks`` as they arrive in a stream of files, one folder per snapshot.

    A micro-batch may bring several snapshots, which are appended in their order.  Appending is idempotent on (stream, snapshot), so a batch
    that is delivered again after a failure stores nothing twice.
    """
    spark = chunks.sparkSession
    where = f"{shared_root(spark)}/snapdelta/arrivals-{uuid.uuid4().hex}"
    chunks.write.partitionBy("snap_id").parquet(f"{where}/in")
    source = spark.readStream.schema(chunks.schema).option("maxFilesPerTrigger", 1000).parquet(f"{where}/in")
    write_stream(source, store, f"{where}/log", late, trigger).awaitTermination()


def write_stream(source: DataFrame, store, log: str, late: str = "reject", trigger: dict | None = None):
    """A running query that appends (stream_id, snap_id, pos, content, n_bytes) to the store; ``trigger`` as ``writeStream.trigger`` takes it."""

    def write(batch: DataFrame, number: int) -> None:
        batch.persist()
        for k in sorted(row[0] for row in batch.select("snap_id").distinct().collect()):  # the snapshots of one micro-batch
            store.append(batch.filter(F.col("snap_id") == k), k, late)
        batch.unpersist()

    return source.writeStream.foreachBatch(write).option("checkpointLocation", log).trigger(**(trigger or {"availableNow": True})).start()


def streamed_record(chunks: DataFrame, snaps: int) -> DataFrame:
    """stream_id, digest, snap_id, pos: where each digest was first seen, kept as state of a stream of snapshots.

    State is one small row per (stream, digest), spread by key; a trigger that finds digests known changes nothing.  Snapshots arrive as
    files in their order; every micro-batch writes what changed to a folder of its own, which a repeated delivery replaces.
    """
    spark = chunks.sparkSession
    where = f"{shared_root(spark)}/snapdelta/record-{uuid.uuid4().hex}"
    leaves = chunks.select("stream_id", "snap_id", "pos", F.md5("content").alias("digest"))
    source = spark.readStream.schema(leaves.schema).option("maxFilesPerTrigger", 1000).parquet(f"{where}/in/*")
    state = source.groupBy("stream_id", "digest").agg(F.min(F.struct("snap_id", "pos")).alias("first"))

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{where}/out/batch={number}")

    for k in range(snaps):
        leaves.filter(F.col("snap_id") == k).write.parquet(f"{where}/in/{k:06d}")
        query = state.writeStream.outputMode("update").foreachBatch(write).option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start()
        query.awaitTermination()
    rows = spark.read.parquet(f"{where}/out").groupBy("stream_id", "digest").agg(F.min("first").alias("first"))
    return rows.select("stream_id", "digest", F.col("first.snap_id").cast("long").alias("snap_id"), F.col("first.pos").alias("pos"))


def deliveries(spark: SparkSession, path: str, schema, delay: str = "1 day") -> DataFrame:
    """A stream of events without repeated deliveries: ids seen within ``delay`` of the watermark pass once."""
    source = spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
    return source.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def deduplicated_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_type and n_events of a stream in which every event is delivered twice."""
    where = f"{shared_root(spark)}/snapdelta/deliveries-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    for copy in ("a", "b"):
        events.write.parquet(f"{where}/in/{copy}")

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{where}/out/batch={number}")

    once = deliveries(spark, f"{where}/in/*", events.schema, "3650 days")
    once.writeStream.foreachBatch(write).option("checkpointLocation", f"{where}/log").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{where}/out").groupBy("event_type").agg(F.count("*").alias("n_events"))


def _run(source: DataFrame, where: str, mode: str = "append", **trigger) -> DataFrame:
    """Every micro-batch of a query as a folder of its own, which a repeated delivery replaces; what they hold at the end."""
    spark = source.sparkSession

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{where}/out/batch={number}")

    query = source.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{where}/log").trigger(**(trigger or {"availableNow": True})).start()
    query.awaitTermination()
    return spark.read.schema(source.schema).parquet(f"{where}/out/*")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def enriched_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of a stream joined with a table that stands still, counted at the end."""
    customer = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    joined = _events(spark, sf_dir).join(customer, "user_id").select("c_mktsegment", "event_type")
    rows = _run(joined, f"{shared_root(spark)}/snapdelta/enriched-{uuid.uuid4().hex}")
    return rows.groupBy("c_mktsegment", "event_type").agg(F.count("*").alias("n_events"))


def interval_edges(spark: SparkSession, sf_dir: str, within: str = "12 hours") -> DataFrame:
    """sent, received: clicks of a stream and the purchases of the same user that follow within a time, from a second stream.

    Both sides have a watermark, so the join forgets what can find no partner any more.
    """
    sent = _events(spark, sf_dir).filter("event_type = 'click'").selectExpr("event_id AS sent", "user_id AS who", "ts AS at").withWatermark("at", "1 day")
    got = _events(spark, sf_dir).filter("event_type = 'purchase'").selectExpr("event_id AS received", "user_id", "ts").withWatermark("ts", "1 day")
    near = (F.col("who") == F.col("user_id")) & (F.col("ts") >= F.col("at")) & (F.col("ts") <= F.col("at") + F.expr(f"INTERVAL {within}"))
    return _run(sent.join(got, near).select("sent", "received"), f"{shared_root(spark)}/snapdelta/edges-{uuid.uuid4().hex}")


def complete_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts written whole by every micro-batch; the last batch holds the result."""
    where = f"{shared_root(spark)}/snapdelta/complete-{uuid.uuid4().hex}"
    counts = _events(spark, sf_dir).groupBy("event_type").agg(F.count("*").alias("n_events"))
    _run(counts, where, "complete")
    rows = spark.read.parquet(f"{where}/out")
    return rows.join(rows.agg(F.max("batch").alias("batch")), "batch").select("event_type", "n_events")


def evicting_record(spark: SparkSession, chunks: DataFrame, keep: str = "3650 days") -> DataFrame:
    """stream_id, digest, snap_id: the digests that a stream's record takes in, forgetting each once the watermark is ``keep`` past it.

    A digest that comes again after it was forgotten is entered, and its chunk stored, once more: the state stays bounded and restores stay
    exact.  Snapshot k counts as day k.
    """
    where = f"{shared_root(spark)}/snapdelta/evicting-{uuid.uuid4().hex}"
    day = F.timestamp_seconds(F.col("snap_id").cast("long") * 86400)
    leaves = chunks.select("stream_id", "snap_id", F.md5("content").alias("digest"), day.alias("at"))
    source = spark.readStream.schema(leaves.schema).option("maxFilesPerTrigger", 1000).parquet(f"{where}/in/*")
    once = source.withWatermark("at", keep).dropDuplicatesWithinWatermark(["stream_id", "digest"]).select("stream_id", "digest", "snap_id")
    rows = None
    for k in range(leaves.agg(F.coalesce(F.max("snap_id") + 1, F.lit(0))).first()[0]):
        leaves.filter(F.col("snap_id") == k).write.parquet(f"{where}/in/{k:06d}")
        rows = _run(once, where)
    return rows if rows is not None else leaves.select("stream_id", "digest", "snap_id")
