"""Queries over packed objects: their bytes, what comes back from them, codecs, throughput and ablations."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.functions import columns as fc
from snapdelta.operators import chunking, classify, regions
from snapdelta.plans import lineage, oracles, packing
from snapdelta.plans.catalog import WORK, _image_sql, _long, chunks_of, labelled, table
from snapdelta.scratch import materialise

QUERIES, ORACLES = {}, {}


def add(name, query, oracle=None):
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def packed(spark: SparkSession, sf_dir: str, work: str, method: str = "tree", **options) -> DataFrame:
    chunks = materialise(chunks_of(spark, sf_dir, work), "pack-chunks")
    return packing.pack(materialise(classify.classify(chunking.leaves(chunks)), "pack-labels"), chunks, method, **options)


def described(deltas: DataFrame) -> DataFrame:
    return deltas.select("stream_id", _long("snap_id"), "section", "part_no", F.octet_length("packed").cast("long").alias("n_bytes"), F.md5("packed").alias("digest"))


def pack_sql(image: str, method: str) -> str:
    """Sections of packed objects by SQL: entries printed as hex, payload joined in the order of places."""
    entry = lambda c: f"printf('%08x', CAST({c} AS BIGINT))"
    node = entry("(1::BIGINT << (h - lvl)) - 1 + idx")
    source = entry(f"(1::BIGINT << (h - lvl)) - 1 + src % {oracles.BIG}")
    head = (oracles.tree(image) if method == "tree" else oracles.labels(image)) + f""",
    fa AS (SELECT stream_id, snap_id, count(*) AS n, sum(n_bytes) AS total, max(n_bytes) AS size, CASE WHEN count(*) <= 1 THEN 0 ELSE CAST(ceil(log2(count(*))) AS BIGINT) END AS h FROM lab GROUP BY ALL),
    pcs AS (SELECT l.*, CASE WHEN strlen(i.content) = 2 * i.n_bytes THEN i.content ELSE hex(i.content) END AS piece FROM lab l JOIN img i ON i.stream_id = l.stream_id AND i.snap_id = l.snap_id AND i.pos = l.pos)"""
    if method == "flat":
        head += f", reg AS (SELECT label AS kind, stream_id, snap_id, 0 AS lvl, pos AS idx, os * {oracles.BIG} + op AS src FROM lab WHERE label <> 'FIXED')"
    keep = {"tree": "label = 'FIRST'", "flat": "label = 'FIRST'", "bitmap": "label <> 'FIXED' OR snap_id = 0", "full": "true"}[method]
    head += f""", st AS (SELECT *, sum(n_bytes) OVER (PARTITION BY stream_id, snap_id ORDER BY pos) - n_bytes AS off FROM pcs WHERE {keep}),
    pay AS (SELECT stream_id, snap_id, 'payload' AS section, off // {packing.PART_BYTES} AS part_no, string_agg(piece, '' ORDER BY pos) AS p FROM st GROUP BY ALL)"""
    sections, counts = ["pay"], "0 AS nf, 0 AS ns"
    if method in ("tree", "flat"):
        head += f""", e AS (SELECT r.*, fa.h, row_number() OVER (PARTITION BY r.stream_id, r.snap_id, kind ORDER BY idx * (1::BIGINT << lvl)) - 1 AS k FROM reg r JOIN fa USING (stream_id, snap_id)),
    meta AS (SELECT stream_id, snap_id, lower(kind) AS section, k // {packing.PART_ENTRIES} AS part_no,
        string_agg(CASE WHEN kind = 'FIRST' THEN {node} ELSE concat({node}, {source}, {entry(f"src // {oracles.BIG}")}) END, '' ORDER BY k) AS p FROM e GROUP BY ALL)"""
        sections.append("meta")
        counts = "(SELECT count(*) FROM reg r WHERE r.stream_id = fa.stream_id AND r.snap_id = fa.snap_id AND kind = 'FIRST') AS nf, (SELECT count(*) FROM reg r WHERE r.stream_id = fa.stream_id AND r.snap_id = fa.snap_id AND kind = 'SHIFT') AS ns"
    if method == "bitmap":
        head += f""", oc AS (SELECT stream_id, snap_id, pos // 8 AS o, printf('%02x', CAST(sum(CASE WHEN label <> 'FIXED' THEN 1 << (pos % 8) ELSE 0 END) AS BIGINT)) AS x FROM lab WHERE snap_id > 0 GROUP BY ALL),
    bi AS (SELECT stream_id, snap_id, 'bits' AS section, o // {packing.PART_ENTRIES} AS part_no, string_agg(x, '' ORDER BY o) AS p FROM oc GROUP BY ALL)"""
        sections.append("bi")
    code = packing.CODES[method]
    wide = lambda c: f"printf('%016x', CAST({c} AS BIGINT))"
    head += f""", ct AS (SELECT *, {counts}, coalesce((SELECT sum(n_bytes) FROM st WHERE st.stream_id = fa.stream_id AND st.snap_id = fa.snap_id), 0) AS held FROM fa),
    hd AS (SELECT stream_id, snap_id, 'head' AS section, 0 AS part_no, concat('53440{code}', printf('%02x', CAST(h AS BIGINT)), {entry("size")}, {wide("total")}, {entry("nf")}, {entry("ns")}, {wide("held")}) AS p FROM ct)"""
    every = " UNION ALL ".join(f"SELECT * FROM {s}" for s in ["hd", *sections])
    return head + f" SELECT stream_id, snap_id, section, CAST(part_no AS BIGINT) AS part_no, CAST(strlen(p) // 2 AS BIGINT) AS n_bytes, md5(unhex(p)) AS digest FROM ({every}) z"


for _method in ("tree", "flat", "bitmap", "full"):
    add(f"pack_{_method}", lambda s, d, m=_method: described(packed(s, d, "orders", m)), pack_sql(WORK["orders"].duck(), _method))
    add(
        f"restore_packed_{_method}",
        lambda s, d, m=_method: packing.restore(packed(s, d, "events", m)).select("stream_id", _long("snap_id"), "pos", F.md5("piece").alias("digest")),
        _image_sql("events"),
    )
add("pack_tree_documents", lambda s, d: described(packed(s, d, "documents")), pack_sql(WORK["documents"].duck(), "tree"))
add(
    "restore_packed_range",
    lambda s, d: packing.restore(packed(s, d, "orders"), snaps=[5], places=(100, 999)).select("stream_id", _long("snap_id"), "pos", F.md5("piece").alias("digest")),
    _image_sql("orders", "snap_id = 5 AND pos BETWEEN 100 AND 999"),
)
add(
    "pack_sizes",
    lambda s, d: packing.sizes(packed(s, d, "vectors_swapped")).select("stream_id", _long("snap_id"), "bytes_full", "bytes_payload", "bytes_meta", "bytes_total"),
    oracles.manifest_cte(WORK["vectors_swapped"].duck(), "tree") + " SELECT stream_id, snap_id, bytes_full, bytes_payload, bytes_meta, bytes_total FROM man",
)


def pieces(deltas: DataFrame) -> DataFrame:
    """How many rows have to be moved, and how many bytes, by section."""
    return deltas.groupBy("section").agg(F.count("*").alias("n_rows"), F.sum(F.octet_length("packed")).cast("long").alias("n_bytes"))


_PIECES = oracles.tree(WORK["orders"].duck()) + """, s AS (SELECT 'head' AS section, 32 AS n FROM (SELECT DISTINCT stream_id, snap_id FROM lab) q UNION ALL SELECT lower(kind), CASE WHEN kind = 'FIRST' THEN 4 ELSE 12 END FROM reg
    UNION ALL SELECT 'payload', n_bytes FROM lab WHERE label = 'FIRST')"""
add("pack_scattered", lambda s, d: pieces(packed(s, d, "orders", mode="scattered")), _PIECES + " SELECT section, count(*) AS n_rows, CAST(sum(n) AS BIGINT) AS n_bytes FROM s GROUP BY section")
add(
    "pack_consolidated",
    lambda s, d: packed(s, d, "orders").groupBy("stream_id", _long("snap_id")).agg(F.sum(F.octet_length("packed")).cast("long").alias("n_bytes"), F.countDistinct("section").alias("n_sections")),
    oracles.manifest_cte(WORK["orders"].duck(), "tree") + " SELECT stream_id, snap_id, bytes_total AS n_bytes, 1 + (SELECT count(DISTINCT kind) FROM reg r WHERE r.stream_id = man.stream_id AND r.snap_id = man.snap_id) + CASE WHEN n_first > 0 THEN 1 ELSE 0 END AS n_sections FROM man",
)
for _codec in packing.CODECS:
    add(
        f"codec_restore_{_codec}",
        lambda s, d, c=_codec: packing.restore(packed(s, d, "events", f"codec:{c}"), codec=c).select("stream_id", _long("snap_id"), "pos", F.md5("piece").alias("digest")),
        _image_sql("events"),
    )
add(
    "pack_compressed_restore",
    lambda s, d: packing.restore(packed(s, d, "vectors_rotated", codec="zstd"), codec="zstd").select("stream_id", _long("snap_id"), "pos", F.md5("piece").alias("digest")),
    _image_sql("vectors_rotated"),
)


def whole_compressed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every snapshot compressed on its own, part by part."""
    chunks = materialise(chunks_of(spark, sf_dir, "orders"), "codec-chunks")
    return packing.codec_sizes(packing.pack(chunks, chunks, "full")).select("stream_id", _long("snap_id"), "codec", "bytes_full", "stored")


add("codec_sizes", whole_compressed)
add("pack_compressed_sizes", lambda s, d: packing.codec_sizes(packed(s, d, "documents")).groupBy("codec").agg(F.sum("bytes_full").alias("plain_payload"), F.sum("stored").alias("stored")))


def by_file_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """codec, n_rows, n_files, stored: whole snapshots left to the file format's own compression."""
    from snapdelta.scratch import shared_root

    chunks = materialise(chunks_of(spark, sf_dir, "orders").select("stream_id", "snap_id", "pos", packing.chunk_bytes(F.col("content"), F.col("n_bytes")).alias("piece")), "format")
    out = None
    for codec in ("uncompressed", "snappy", "gzip", "zstd", "lz4"):
        where = f"{shared_root(spark)}/snapdelta/format-{codec}-{time.time_ns()}"
        chunks.write.option("compression", codec).parquet(where)
        files = spark.read.format("binaryFile").load(where).agg(F.count("*").alias("n_files"), F.sum("length").alias("stored"))
        own = spark.read.parquet(where).agg(F.count("*").alias("n_rows")).join(files).select(F.lit(codec).alias("codec"), "n_rows", "n_files", "stored")  # one row each
        out = own if out is None else out.unionByName(own)
    return out


add("codec_by_file_format", by_file_format)
add(
    "throughput_orders",
    lambda s, d: packing.throughput(lambda c: classify.classify(chunking.leaves(c)), materialise(chunks_of(s, d, "orders"), "throughput-chunks"), ("full", "bitmap", "flat", "tree", "codec:zstd", "codec:lz4")),
)

# Ablations: what each design choice changes ---------------------------------------------------------------------------


def timed(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def digest_rates(spark: SparkSession, sf_dir: str, algos: tuple[str, ...] = ("xx128", "murmur128", "md5", "sha256")) -> DataFrame:
    """algo, seconds, mb_per_second of digesting all chunks of the corpus."""
    chunks = materialise(chunking.chunk(table(spark, sf_dir, "documents"), "text", 64, ["doc_id"]), "digest-chunks")
    total = chunks.agg(F.sum("n_bytes")).first()[0] or 0
    rows = []
    for algo in algos:
        made = chunks.select(fc.digest(F.col("content"), algo))
        timed(made)  # compiles, starts workers
        seconds = timed(made)
        rows.append((algo, seconds, total / seconds / 1e6))
    return spark.createDataFrame(rows, "algo string, seconds double, mb_per_second double")


add("digest_throughput", digest_rates)
for _algo in ("xx128", "murmur128", "sha256"):
    add(
        f"delta_tree_{_algo}",
        lambda s, d, a=_algo: lineage.manifest(classify.classify(chunking.leaves(chunks_of(s, d, "vectors_swapped"), a)), "tree"),
        oracles.manifest(WORK["vectors_swapped"].duck(), "tree"),  # no digest of these collides, so all give one result
    )


def separate_steps(spark: SparkSession, sf_dir: str, work: str = "orders") -> DataFrame:
    """The same delta with every step written and read again: digests, fixed marks, labels, regions."""
    leaves = materialise(chunking.leaves(chunks_of(spark, sf_dir, work)), "step-leaves")
    marked = materialise(classify.mark_fixed(leaves), "step-marks")
    rows = materialise(classify.label_marked(marked), "step-labels")
    return lineage.manifest(rows, "tree", found=materialise(regions.regions(rows), "step-regions"))


add("unfused_delta_tree", separate_steps, oracles.manifest(WORK["orders"].duck(), "tree"))


def ablate(spark: SparkSession, sf_dir: str, work: str = "vectors_rotated") -> DataFrame:
    """choice, option, n_entries, bytes_total of the tree method over one workload, one choice changed at a time."""
    chunks = materialise(chunks_of(spark, sf_dir, work), "ablate-chunks")
    rows = materialise(classify.classify(chunking.leaves(chunks)), "ablate-labels")
    nodes = materialise(regions.build_nodes(rows), "ablate-nodes")

    def total(labels: DataFrame, found: DataFrame | None, choice: str, option: str) -> DataFrame:
        m = lineage.manifest(labels, "tree", found=found)
        return m.agg(F.sum("n_entries").cast("long").alias("n_entries"), F.sum("bytes_total").cast("long").alias("bytes_total")).select(F.lit(choice).alias("choice"), F.lit(option).alias("option"), "n_entries", "bytes_total")

    whole = materialise(classify.classify(chunking.leaves(chunks), first_snapshot="full"), "ablate-whole")
    blocks = classify.changed_blocks(chunks)
    checked = classify.classify(classify.verified(chunks, F.md5("content")))
    parts = [
        total(rows, regions.regions(rows), "stages", "two"),
        total(rows, regions.regions_by_digest(nodes, stages="one"), "stages", "one"),
        total(rows, regions.regions_by_digest(nodes), "register", "first"),
        total(rows, regions.regions_by_digest(nodes, register="first+shifted"), "register", "first+shifted"),
        total(whole, regions.regions_by_digest(regions.build_nodes(whole)), "first snapshot", "full"),
        total(classify.classify(chunking.leaves(chunks), scope="global"), None, "scope", "global"),
        total(classify.label_marked(classify.mark_fixed_topdown(chunks, blocks)), None, "prune", "top-down"),
        total(checked, None, "verify", "bytes"),
        total(classify.classify(chunking.leaves(chunks, "xx128")), None, "digest", "xx128"),
        total(classify.classify(chunking.leaves(chunks, "murmur128")), None, "digest", "murmur128"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _ablate_sql(image: str) -> str:
    def part(choice: str, option: str, **options: str) -> str:
        body = oracles.manifest_cte(image, "tree").replace(oracles.tree(image), oracles.tree(image, **options))
        return f"SELECT * FROM ({body} SELECT '{choice}' AS choice, '{option}' AS option, CAST(sum(n_entries) AS BIGINT) AS n_entries, CAST(sum(bytes_total) AS BIGINT) AS bytes_total FROM man)"

    same = [("stages", "two"), ("register", "first"), ("scope", "global"), ("prune", "top-down"), ("verify", "bytes"), ("digest", "xx128"), ("digest", "murmur128")]
    parts = [part(*c) for c in same]  # one stream: the global record is the stream's
    parts += [part("stages", "one", stages="one"), part("register", "first+shifted", register="first+shifted"), part("first snapshot", "full", first_snapshot="full")]
    return " UNION ALL ".join(parts)


add("ablate", ablate, _ablate_sql(WORK["vectors_rotated"].duck()))


def stage_metrics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """method, n_stages, n_exchanges: stages and shuffles of each method's plan, from the executed plan and the status of its jobs."""
    rows = []
    for method in lineage.METHODS:
        group = f"metrics-{method}-{time.time_ns()}"
        spark.sparkContext.setJobGroup(group, method)
        df = lineage.manifest(labelled(spark, sf_dir, "orders"), method)
        df.write.format("noop").mode("overwrite").save()
        status = spark.sparkContext.statusTracker()
        stages = {s for j in status.getJobIdsForGroup(group) for s in status.getJobInfo(j).stageIds}
        tasks = sum(i.numTasks for s in stages if (i := status.getStageInfo(s)))
        rows.append((method, len(stages), tasks, df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    return spark.createDataFrame(rows, "method string, n_stages long, n_tasks long, n_exchanges long")


add("stage_metrics", stage_metrics)
add("region_lengths", lambda s, d: lineage.region_lengths(regions.regions(labelled(s, d, "documents"))),
    oracles.tree(WORK["documents"].duck()) + " SELECT kind, count(*) AS n_regions, round(avg(1::BIGINT << lvl), 6) AS mean, CAST(quantile_cont(1::BIGINT << lvl, 0.5) AS DOUBLE) AS median, CAST(quantile_cont(1::BIGINT << lvl, 0.9) AS DOUBLE) AS p90, max(1::BIGINT << lvl) AS longest FROM reg GROUP BY kind")
