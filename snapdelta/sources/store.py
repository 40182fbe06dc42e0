"""A durable store of packed deltas: append, restore, fork, rebase, vacuum.

Tables lie below one folder: ``leaves`` (digests of each snapshot), ``record`` (first place of each digest of a stream), ``deltas`` (packed
objects, see ``plans.packing``), ``manifest`` and ``forks``, with one folder per commit.  A commit holds any streams at one snapshot each; its
manifest is written last and readers go by it, so it is there as a whole or not at all, and an append that died half-way is overwritten
by the next try.  One writer at a time.

A fork shares the past of its parent without a copy: ``forks`` names the parent and the last common snapshot, and the rows of both
are read under both names up to there.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.operators import chunking, classify, regions
from snapdelta.operators.hot import lookup
from snapdelta.plans import lineage, packing
from snapdelta.scratch import materialise, release

SCHEMAS = {
    "leaves": "stream_id string, snap_id int, pos long, digest string, n_bytes long",
    "record": "stream_id string, digest string, snap_id int, pos long",
    "deltas": "stream_id string, snap_id int, section string, part_no long, packed binary",
    "manifest": "stream_id string, snap_id int, commit string, method string, n_chunks long, n_fixed long, n_first long, n_shift long, n_entries long, bytes_full long, bytes_payload long, bytes_meta long, bytes_total long",
    "forks": "stream_id string, parent_stream string, parent_snap int",
}
LATE = ("reject", "as_new")


class Store:
    """Deltas below ``path``, a folder that driver and executors share."""

    def __init__(self, spark: SparkSession, path: str, chunk_algo: str = "md5") -> None:
        self.spark, self.path, self.algo = spark, path.rstrip("/"), chunk_algo

    # Files ---------------------------------------------------------------------------------------------------------

    def _hdfs(self, where: str):
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(where)
        return path, path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def _commits(self, table: str = "manifest") -> list[str]:
        root, fs = self._hdfs(f"{self.path}/{table}")
        if not fs.exists(root):
            return []
        names = [str(s.getPath().getName()) for s in fs.listStatus(root)]
        return sorted(n for n in names if fs.exists(self._hdfs(f"{self.path}/{table}/{n}/_SUCCESS")[0]))

    def read(self, table: str, commits: list[str] | None = None) -> DataFrame:
        """Rows of committed snapshots, under the names they were stored by."""
        names = self._commits("forks" if table == "forks" else "manifest") if commits is None else commits
        if not names:
            return self.spark.createDataFrame([], SCHEMAS[table])
        return self.spark.read.schema(SCHEMAS[table]).parquet(*[f"{self.path}/{table}/{n}" for n in names])

    # Forks ---------------------------------------------------------------------------------------------------------

    def ancestry(self) -> DataFrame:
        """stream_id, owner, lo, hi: snapshots lo + 1 to hi of a forked stream are those of ``owner``; one row per fork and ancestor."""
        forks = {r.stream_id: (r.parent_stream, r.parent_snap) for r in self.read("forks").collect()}  # as many as there are forks
        rows = []
        for stream in forks:
            owner, hi = forks[stream]
            while True:
                up = forks.get(owner)
                lo = min(up[1], hi) if up else -1
                rows.append((stream, owner, lo, hi))
                if up is None:
                    break
                owner, hi = up[0], min(up[1], hi)
        return self.spark.createDataFrame(rows, "stream_id string, owner string, lo int, hi int")

    def visible(self, rows: DataFrame) -> DataFrame:
        """``rows`` (stream_id, snap_id, ...) under all names they are known by, with ``owner``, the name they are stored by."""
        past = self.ancestry().withColumnRenamed("stream_id", "__name")
        own = rows.withColumn("owner", F.col("stream_id"))
        inside = (F.col("snap_id") > F.col("lo")) & (F.col("snap_id") <= F.col("hi"))
        shared = own.join(F.broadcast(past.withColumnRenamed("owner", "__owner")), (F.col("stream_id") == F.col("__owner")) & inside)  # one row per fork and ancestor
        return own.unionByName(shared.withColumn("stream_id", F.col("__name")).select(own.columns))

    def fork(self, stream: str, snap_id: int, new_stream: str) -> None:
        """A new stream that shares the history of ``stream`` up to ``snap_id`` and goes on from there: one row is written."""
        held = self.visible(self.read("manifest"))
        if held.filter((F.col("stream_id") == stream) & (F.col("snap_id") == snap_id)).isEmpty():
            raise ValueError(f"no snapshot {snap_id} of {stream}")
        if not held.filter(F.col("stream_id") == new_stream).isEmpty():
            raise ValueError(f"stream {new_stream} is there already")
        row = self.spark.createDataFrame([(new_stream, stream, snap_id)], SCHEMAS["forks"])
        row.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/forks/{len(self._commits('forks')):09d}")

    # Writing -------------------------------------------------------------------------------------------------------

    def append(self, chunks: DataFrame, snap_id: int, late: str = "reject", full_threshold: float | None = None) -> int:
        """Add one snapshot of (stream_id, pos, content, n_bytes); the number of streams that were stored.

        Streams that have this snapshot already are left alone, so a repeated delivery stores nothing and 0 comes back.  A stream that
        holds a later snapshot would change what its later deltas point at: ``late="reject"`` refuses, ``"as_new"`` stores the bytes as the
        stream's next snapshot.  With ``full_threshold`` streams of which that share changed are kept whole.
        """
        if late not in LATE:
            raise ValueError(f"late must be one of {LATE}, not {late!r}")
        known = materialise(self.visible(self.read("manifest")), "store-manifest")
        chunks = chunks.select("stream_id", "pos", "content", F.col("n_bytes").cast("long").alias("n_bytes"))
        have = known.filter(F.col("snap_id") == snap_id).select("stream_id")
        chunks = materialise(chunks.join(have, "stream_id", "left_anti"), "store-chunks")
        latest = known.groupBy("stream_id").agg(F.max("snap_id").alias("latest"))
        held = chunks.select("stream_id").distinct().join(latest, "stream_id", "left")
        number = F.when(F.col("latest") > snap_id, F.col("latest") + 1).otherwise(F.lit(snap_id))
        streams = materialise(held.select("stream_id", "latest", number.cast("int").alias("snap_id")), "store-streams")  # one row per stream
        n = streams.count()
        if n == 0:
            return 0
        if late == "reject" and not streams.filter(F.col("latest") > snap_id).isEmpty():
            raise ValueError(f"snapshot {snap_id} comes after later snapshots of its stream have been stored")
        if streams.filter(F.col("snap_id") != snap_id).isEmpty():
            chunks = chunks.withColumn("snap_id", F.lit(snap_id).cast("int"))
        else:
            chunks = chunks.join(streams.select("stream_id", "snap_id"), "stream_id")
        labelled, whole = self._labels(chunks, streams, known, full_threshold)
        self._commit(chunks, labelled, whole)
        for df in (labelled, chunks, streams, known):
            release(df)
        return n

    def _labels(self, chunks: DataFrame, streams: DataFrame, known: DataFrame, full_threshold: float | None) -> tuple[DataFrame, DataFrame]:
        """Labelled chunks, and the streams that are kept whole."""
        now = chunking.leaves(chunks, self.algo)
        before = known.join(streams.select("stream_id", "latest"), "stream_id").filter(F.col("snap_id") == F.col("latest")).select("stream_id", "owner", "snap_id", "commit")
        names = [row[0] for row in before.select("commit").distinct().collect()]  # the commits of the streams' latest snapshots
        old = self.read("leaves", names) if names else self.spark.createDataFrame([], SCHEMAS["leaves"])
        old = old.withColumnRenamed("stream_id", "owner").join(before.select("stream_id", "owner", "snap_id"), ["owner", "snap_id"]).select("stream_id", "pos", F.col("digest").alias("old"))
        marked = now.join(old, ["stream_id", "pos"], "left").withColumn("fixed", F.coalesce(F.col("old") == F.col("digest"), F.lit(False))).drop("old")
        marked = materialise(marked, "store-marked")
        share = F.sum((~F.col("fixed")).cast("int")) / F.count("*")
        limit = full_threshold if full_threshold is not None else 2.0
        whole = materialise(marked.groupBy("stream_id").agg(share.alias("share")).filter(F.col("share") >= limit).select("stream_id"), "store-whole")
        columns = ["stream_id", "snap_id", "pos", "digest", "n_bytes"]
        none = [F.lit(None).cast(t).alias(c) for c, t in (("src_stream", "string"), ("src_snap", "int"), ("src_pos", "long"))]
        kept = marked.join(whole, "stream_id").select(*columns, F.lit("FIRST").alias("label"), *none)
        rest = marked.join(whole, "stream_id", "left_anti")
        moving = rest.filter("not fixed").select(columns)
        fresh = moving.groupBy("stream_id", "digest").agg(F.min(F.struct("snap_id", "pos")).alias("fresh"), F.count("*").alias("__n"))
        record = self.visible(self.read("record")).select("stream_id", "digest", F.struct("snap_id", "pos").alias("known"))
        origin = fresh.join(record, ["stream_id", "digest"], "left").select("stream_id", "digest", "__n", F.coalesce("known", "fresh").alias("origin"))
        seen = lookup(moving, origin, ["stream_id", "digest"], "origin", F.col("pos"))
        first = F.col("origin") == F.struct("snap_id", "pos")
        moved = [F.when(~first, F.col("stream_id")).alias("src_stream"), F.when(~first, F.col("origin.snap_id")).alias("src_snap"), F.when(~first, F.col("origin.pos")).alias("src_pos")]
        labelled = seen.select(*columns, F.when(first, "FIRST").otherwise("SHIFT").alias("label"), *moved)
        still = rest.filter("fixed").select(*columns, F.lit("FIXED").alias("label"), *none)
        return materialise(labelled.unionByName(still).unionByName(kept), "store-labels"), whole

    def _commit(self, chunks: DataFrame, labelled: DataFrame, whole: DataFrame) -> None:
        name = f"{len(self._commits()):09d}"
        tree, full = labelled.join(whole, "stream_id", "left_anti"), labelled.join(whole, "stream_id", "left_semi")
        deltas = packing.pack(tree, chunks.join(whole, "stream_id", "left_anti"), "tree")
        if not whole.isEmpty():
            deltas = deltas.unionByName(packing.pack(full, chunks.join(whole, "stream_id", "left_semi"), "full"))
        known = self.visible(self.read("record")).select("stream_id", "digest")
        record = labelled.filter("label = 'FIRST'").groupBy("stream_id", "digest", "snap_id").agg(F.min("pos").alias("pos"))
        record = record.join(known, ["stream_id", "digest"], "left_anti")  # a snapshot kept whole repeats digests that are known

        def write(table: str, df: DataFrame) -> None:
            df.select(*[c.split()[0] for c in SCHEMAS[table].split(", ")]).write.mode("overwrite").parquet(f"{self.path}/{table}/{name}")

        write("leaves", labelled)
        write("record", record)
        write("deltas", deltas)
        written = self.read("deltas", [name])
        mix = labelled.groupBy("stream_id", "snap_id").agg(
            F.count("*").alias("n_chunks"), *(F.count(F.when(F.col("label") == k, 1)).alias(f"n_{k.lower()}") for k in ("FIXED", "FIRST", "SHIFT"))
        )
        head = packing.heads(written).select("stream_id", "snap_id", (F.col("n_first") + F.col("n_shift")).alias("n_entries"), F.when(F.col("code") == 0, "full").otherwise("tree").alias("method"))
        write("manifest", mix.join(head, ["stream_id", "snap_id"]).join(packing.sizes(written), ["stream_id", "snap_id"]).withColumn("commit", F.lit(name)))

    # Reading -------------------------------------------------------------------------------------------------------

    def manifest(self) -> DataFrame:
        """What is stored, under the names it was stored by."""
        return self.read("manifest")

    def extents(self) -> DataFrame:
        return self.visible(self.read("manifest")).select("stream_id", "snap_id", "n_chunks")

    def regions(self, deltas: DataFrame | None = None) -> DataFrame:
        """Regions under all names; what a forked stream shares is a pointer to where its owner stores it."""
        found = packing.unpacked_regions(self.read("deltas") if deltas is None else deltas)
        past = self.ancestry()
        # A fork's own pointers into the common past go to the owner of the snapshot they name.
        at = F.broadcast(past.select(F.col("stream_id").alias("__fork"), F.col("owner").alias("__at"), F.col("lo").alias("__lo"), F.col("hi").alias("__hi")))
        held = (F.col("stream_id") == F.col("__fork")) & (F.col("src_snap") > F.col("__lo")) & (F.col("src_snap") <= F.col("__hi"))
        found = found.join(at, held, "left").withColumn("src_stream", F.when(F.col("kind") == "SHIFT", F.coalesce("__at", "stream_id"))).drop("__fork", "__at", "__lo", "__hi")
        every = self.visible(found)
        shared = (F.col("owner") != F.col("stream_id")) & (F.col("kind") == "FIRST")
        pointer = {"src_stream": F.col("owner"), "src_snap": F.col("snap_id"), "src_pos": F.col("first_pos")}
        every = every.withColumns({c: F.when(shared, v).otherwise(F.col(c)) for c, v in pointer.items()} | {"kind": F.when(shared, "SHIFT").otherwise(F.col("kind"))})
        return every.drop("owner")

    def restore(self, snaps: list[int] | None = None, streams: list[str] | None = None, places: tuple[int, int] | None = None) -> DataFrame:
        """stream_id, snap_id, pos, piece (binary) of the wanted snapshots; of all streams, places and snapshots without a choice."""
        extents = self.extents()
        if streams is not None:
            extents = extents.filter(F.col("stream_id").isin(streams))
        deltas = self.read("deltas")
        found = self.regions(deltas)
        if streams is not None:
            found = found.filter(F.col("stream_id").isin(streams))
        held = lineage.owners(materialise(found, "store-regions"), extents, snaps, places)
        return packing.fetched(held, packing.unpacked_regions(deltas), deltas)

    def latest(self, streams: list[str] | None = None) -> DataFrame:
        """The latest snapshot of every stream, to go on from elsewhere."""
        top = self.extents().groupBy("stream_id").agg(F.max("snap_id").alias("snap_id"))
        numbers = [row[0] for row in top.select("snap_id").distinct().collect()]  # one number per snapshot
        return self.restore(numbers, streams).join(top, ["stream_id", "snap_id"])

    def rebase(self, snap_id: int, path: str) -> Store:
        """A new store whose snapshot 0 is ``snap_id`` as a whole."""
        new = Store(self.spark, path, self.algo)
        new.append(as_chunks(self.restore([snap_id])), 0, full_threshold=0.0)
        return new

    def needed(self, keep: list[int]) -> DataFrame:
        """stream_id, snap_id, n_needed, n_stored: stored chunks that restoring the kept snapshots reads; the rest can go."""
        deltas = self.read("deltas")
        held = lineage.owners(materialise(self.regions(deltas), "store-regions"), self.extents(), keep)
        used = held.select(F.col("at_stream").alias("stream_id"), F.col("at_snap").alias("snap_id"), F.col("at_pos").alias("pos")).distinct()
        used = used.groupBy("stream_id", "snap_id").agg(F.count("*").alias("n_needed"))
        facts = packing.heads(deltas).select("stream_id", "snap_id", "code", "n_chunks")
        stored = self.read("manifest").join(facts.drop("n_chunks"), ["stream_id", "snap_id"])
        stored = stored.select("stream_id", "snap_id", F.when(F.col("code") == 0, F.col("n_chunks")).otherwise(F.col("n_first")).alias("n_stored")).filter("n_stored > 0")
        return stored.join(used, ["stream_id", "snap_id"], "left").select(
            "stream_id", F.col("snap_id").cast("long").alias("snap_id"), F.coalesce("n_needed", F.lit(0)).cast("long").alias("n_needed"), "n_stored"
        )

    def vacuum(self, keep: list[int]) -> int:
        """Delete all snapshots but the kept ones, and the bytes that only they needed; the bytes that were freed.

        The kept snapshots are stored anew beside the old folder, which they then replace.  Forked streams become streams of their own.
        """
        total = lambda store: store.read("manifest").agg(F.coalesce(F.sum("bytes_total"), F.lit(0))).first()[0]
        before = total(self)
        path, fs = self._hdfs(self.path)
        fresh, old = self._hdfs(self.path + ".new")[0], self._hdfs(self.path + ".old")[0]
        fs.delete(fresh, True)
        new = Store(self.spark, self.path + ".new", self.algo)
        have = {row[0] for row in self.extents().select("snap_id").distinct().collect()}  # one number per snapshot
        for k in sorted(have & set(keep)):
            new.append(as_chunks(self.restore([k])), k)
        after = total(new)
        fs.delete(old, True)
        fs.rename(path, old)
        fs.rename(fresh, path)
        fs.delete(old, True)
        return before - after

    def register_views(self, prefix: str = "snap") -> None:
        """The store's tables as SQL views: <prefix>_manifest, <prefix>_regions, <prefix>_record."""
        self.manifest().createOrReplaceTempView(f"{prefix}_manifest")
        self.regions().createOrReplaceTempView(f"{prefix}_regions")
        self.read("record").createOrReplaceTempView(f"{prefix}_record")


def as_chunks(restored: DataFrame) -> DataFrame:
    """Restored bytes in the shape that ``append`` takes: hex text."""
    return restored.select("stream_id", "pos", F.hex("piece").alias("content"), F.octet_length("piece").cast("long").alias("n_bytes"))
