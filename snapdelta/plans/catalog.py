"""Queries of the engine by name, each with its DuckDB text where SQL can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.functions import columns as fc
from snapdelta.functions.murmur import with_murmur128
from snapdelta.functions.sql import register
from snapdelta.operators import chunking, classify, regions
from snapdelta.plans import lineage, oracles
from snapdelta.scratch import materialise
from snapdelta.sources import workloads as w

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Callable[[SparkSession, str], DataFrame], oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


WORK = {
    "orders": w.orders_slots(),
    "dense_orders": w.orders_dense(),
    "events": w.event_counters(),
    "documents": w.document_corpus(),
    "pages": w.pages_crawl(),
    "conversations": w.transcripts(),
    "vectors_negated": w.vectors(),
    "vectors_rotated": w.vectors(change="rotated"),
    "vectors_swapped": w.vectors(change="swapped"),
    "labels": w.label_plane(),
    "static": w.customers(),
    "churn": w.customers(churn=True),
    "turnover": w.turnover(),
    "events_apart": w.event_counters(hours=96),
    "cross_corpus": w.cross_corpus(),
    "facts_row": w.facts(),
    "facts_column": w.facts(layout="column"),
    "example": w.example(),
    "example_customers": w.example_customers(),
}


def chunks_of(spark: SparkSession, sf_dir: str, work: str) -> DataFrame:
    return WORK[work].spark(spark, sf_dir)


def n_snaps(chunks: DataFrame) -> int:
    """How many snapshots a series has; they count from 0."""
    return chunks.agg(F.coalesce(F.max("snap_id") + 1, F.lit(0))).first()[0]


def labelled(spark: SparkSession, sf_dir: str, work: str, **options: str) -> DataFrame:
    return classify.classify(chunking.leaves(chunks_of(spark, sf_dir, work)), **options)


def _long(name: str):
    return F.col(name).cast("long").alias(name)


def region_rows(found: DataFrame) -> DataFrame:
    return found.select("stream_id", _long("snap_id"), "kind", _long("level"), _long("idx"), _long("first_pos"), _long("src_snap"), _long("src_pos"))


# Chunks and digests ------------------------------------------------------------------------------------------------

for _name, _table, _key, _text, _size in (
    ("chunk_documents", "documents", "doc_id", "text", 64),
    ("chunk_pages", "pages", "page_id", "html", 512),
    ("chunk_benchmark", "benchmark", "item_id", "text", 32),
):
    add(
        _name,
        lambda s, d, t=_table, k=_key, x=_text, z=_size: chunking.chunk(table(s, d, t), x, z, [k]).select(k, "pos", F.md5("content").alias("digest"), "n_bytes"),
        f"SELECT {_key}, k AS pos, md5(substring(h, k * {2 * _size} + 1, {2 * _size})) AS digest, CAST(length(substring(h, k * {2 * _size} + 1, {2 * _size})) // 2 AS BIGINT) AS n_bytes "
        f"FROM (SELECT {_key}, hex({_text}) AS h FROM {_table}) v, unnest(range(CAST(ceil(length(h) / {2.0 * _size}) AS BIGINT))) t(k)",
    )
add(
    "tail_chunks",
    lambda s, d: chunking.chunk(table(s, d, "documents"), "text", 64, ["doc_id"]).filter("n_bytes < 64").groupBy("n_bytes").agg(F.count("*").alias("n")),
    "SELECT CAST(octet % 64 AS BIGINT) AS n_bytes, count(*) AS n FROM (SELECT strlen(text) AS octet FROM documents) WHERE octet % 64 > 0 GROUP BY 1",
)
for _algo, _sql in (("md5", "md5(text)"), ("sha256", "sha256(text)"), ("xx128", None)):
    add(
        f"digest_{_algo}",
        lambda s, d, a=_algo: table(s, d, "documents").select("doc_id", fc.digest(F.col("text"), a).alias("digest")),
        _sql and f"SELECT doc_id, {_sql} AS digest FROM documents",
    )
add("digest_murmur128", lambda s, d: with_murmur128(table(s, d, "documents").select("doc_id", "text"), "text").select("doc_id", "digest"))


def _in_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Chunks, digests and tree arithmetic by their SQL names."""
    register(spark)
    text = """SELECT b.item_id, c.pos, sd_digest(c.content) AS digest, sd_heap_parent(c.pos) AS parent, sd_span(3, c.pos).first_pos AS first_pos
              FROM {benchmark} b, LATERAL sd_chunks(b.text, 64) c"""
    return spark.sql(text, benchmark=table(spark, sf_dir, "benchmark"))


add(
    "sql_functions",
    _in_sql,
    "SELECT item_id, k AS pos, md5(substring(h, k * 128 + 1, 128)) AS digest, CASE WHEN k > 0 THEN (k - 1) // 2 END AS parent, k * 8 AS first_pos "
    "FROM (SELECT item_id, hex(text) AS h FROM benchmark) v, unnest(range(CAST(ceil(length(h) / 128.0) AS BIGINT))) t(k)",
)
for _work in ("orders", "conversations", "labels"):
    add(
        f"image_{_work}",
        lambda s, d, k=_work: chunks_of(s, d, k).select("stream_id", _long("snap_id"), "pos", F.md5("content").alias("digest"), "n_bytes"),
        f"SELECT stream_id, CAST(snap_id AS BIGINT) AS snap_id, CAST(pos AS BIGINT) AS pos, md5(content) AS digest, CAST(n_bytes AS BIGINT) AS n_bytes FROM ({WORK[_work].duck()}) i",
    )

# Labels ------------------------------------------------------------------------------------------------------------

for _work in ("orders", "events", "documents", "vectors_negated", "dense_orders"):
    add(
        f"label_mix_{_work}",
        lambda s, d, k=_work: classify.label_mix(labelled(s, d, k)).select("stream_id", _long("snap_id"), "n_fixed", "n_first", "n_shift", "n_spatial", "n_temporal", "n_chunks", "n_bytes"),
        oracles.labels(WORK[_work].duck())
        + " SELECT stream_id, snap_id, count(*) FILTER (label = 'FIXED') AS n_fixed, count(*) FILTER (label = 'FIRST') AS n_first, count(*) FILTER (label = 'SHIFT') AS n_shift,"
        " count(*) FILTER (label = 'SHIFT' AND os = snap_id) AS n_spatial, count(*) FILTER (label = 'SHIFT' AND os < snap_id) AS n_temporal, count(*) AS n_chunks,"
        " CAST(sum(n_bytes) AS BIGINT) AS n_bytes FROM lab GROUP BY ALL",
    )
for _name, _work, _where, _sql in (
    ("fixed_events", "events", "label = 'FIXED'", "label = 'FIXED'"),
    ("first_documents", "documents", "label = 'FIRST'", "label = 'FIRST'"),
    ("shift_documents_spatial", "documents", "dup_scope = 'spatial'", "label = 'SHIFT' AND os = snap_id"),
    ("shift_documents_temporal", "documents", "dup_scope = 'temporal'", "label = 'SHIFT' AND os < snap_id"),
):
    add(
        _name,
        lambda s, d, k=_work, c=_where: labelled(s, d, k).filter(c).select("stream_id", _long("snap_id"), "pos", "digest"),
        oracles.labels(WORK[_work].duck()) + f" SELECT stream_id, snap_id, pos, digest FROM lab WHERE {_sql}",
    )
add(
    "first_tie_lowest_pos",
    lambda s, d: labelled(s, d, "documents").filter("dup_scope = 'spatial'").groupBy("stream_id", _long("snap_id"), _long("src_pos")).agg(F.count("*").alias("n"), F.min("pos").alias("next_pos")),
    oracles.labels(WORK["documents"].duck()) + " SELECT stream_id, snap_id, op AS src_pos, count(*) AS n, min(pos) AS next_pos FROM lab WHERE label = 'SHIFT' AND os = snap_id GROUP BY ALL",
)
add(
    "scope_global",
    lambda s, d: classify.label_mix(labelled(s, d, "dense_orders", scope="global")).select("stream_id", _long("snap_id"), "n_fixed", "n_first", "n_shift"),
    oracles.labels(WORK["dense_orders"].duck(), scope="global")
    + " SELECT stream_id, snap_id, count(*) FILTER (label = 'FIXED') AS n_fixed, count(*) FILTER (label = 'FIRST') AS n_first, count(*) FILTER (label = 'SHIFT') AS n_shift FROM lab GROUP BY ALL",
)

# Trees and regions -------------------------------------------------------------------------------------------------

_HEAP = """WITH s AS (SELECT o_custkey, o_orderkey, count(*) OVER (PARTITION BY o_custkey) AS n, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) - 1 AS pos FROM orders),
p AS (SELECT *, 1::BIGINT << CASE WHEN n <= 1 THEN 0 ELSE CAST(ceil(log2(n)) AS BIGINT) END AS f FROM s),
l AS (SELECT o_orderkey, n, pos, CAST(CASE WHEN pos < 2 * n - f THEN f - 1 + pos ELSE n - 1 + pos - (2 * n - f) END AS BIGINT) AS node FROM p)"""


def heap_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """o_orderkey, n, pos, node: a tree for every customer, with the orders by key as its leaves."""
    own = Window.partitionBy("o_custkey")
    pos = (F.row_number().over(own.orderBy("o_orderkey")) - 1).cast("long")
    rows = table(spark, sf_dir, "orders").select("o_orderkey", F.count("*").over(own).alias("n"), pos.alias("pos"))
    return rows.withColumn("node", fc.heap_leaf(F.col("pos"), F.col("n")))


add("heap_layout", heap_rows, _HEAP + " SELECT o_orderkey, n, pos, node FROM l")
add(
    "heap_parents",
    lambda s, d: heap_rows(s, d).select("o_orderkey", "n", "node", fc.heap_parent(F.col("node")).alias("parent"), fc.heap_sibling(F.col("node")).alias("sibling")),
    _HEAP + " SELECT o_orderkey, n, node, CASE WHEN node > 0 THEN (node - 1) // 2 END AS parent, CASE WHEN node > 0 THEN CASE WHEN node % 2 = 1 THEN node + 1 ELSE node - 1 END END AS sibling FROM l",
)
for _work in ("orders", "documents"):
    add(
        f"nodes_{_work}",
        lambda s, d, k=_work: regions.build_nodes(labelled(s, d, k)).select("stream_id", _long("snap_id"), _long("level"), "idx", "digest", "label"),
        oracles.tree(WORK[_work].duck()) + " SELECT stream_id, snap_id, CAST(lvl AS BIGINT) AS level, CAST(idx AS BIGINT) AS idx, digest, label FROM nodes",
    )
for _work in ("orders", "events", "documents", "dense_orders", "vectors_rotated", "vectors_swapped", "cross_corpus"):
    add(f"regions_{_work}", lambda s, d, k=_work: region_rows(regions.regions(labelled(s, d, k))), oracles.regions(WORK[_work].duck()))
add("regions_example", lambda s, d: region_rows(regions.regions(labelled(s, d, "example_customers"))), oracles.regions(WORK["example_customers"].duck()))
add(
    "regions_by_digest",
    lambda s, d: region_rows(regions.regions_by_digest(regions.build_nodes(labelled(s, d, "vectors_swapped")))),
    oracles.regions(WORK["vectors_swapped"].duck()),
)
for _name, _options in (("regions_one_stage", {"stages": "one"}), ("regions_register_shifted", {"register": "first+shifted"})):
    add(
        _name,
        lambda s, d, o=_options: region_rows(regions.regions_by_digest(regions.build_nodes(labelled(s, d, "vectors_rotated")), **o)),
        oracles.regions(WORK["vectors_rotated"].duck(), **_options),
    )
add(
    "regions_full_first",
    lambda s, d: region_rows(regions.regions_by_digest(regions.build_nodes(labelled(s, d, "orders", first_snapshot="full")))),
    oracles.regions(WORK["orders"].duck(), first_snapshot="full"),
)
add(
    "merge_runs",
    lambda s, d: regions.runs(labelled(s, d, "dense_orders")).groupBy("kind").agg(F.count("*").alias("n_runs"), F.sum("n_chunks").cast("long").alias("n_chunks"), F.max("n_chunks").cast("long").alias("longest")),
    oracles.labels(WORK["dense_orders"].duck())
    + """, g AS (SELECT *, CASE WHEN label = 'SHIFT' THEN os END AS s, CASE WHEN label = 'SHIFT' THEN op - pos END AS h FROM lab WHERE label <> 'FIXED'),
    i AS (SELECT *, pos - row_number() OVER (PARTITION BY stream_id, snap_id, label, s, h ORDER BY pos) AS island FROM g),
    r AS (SELECT label, count(*) AS n FROM i GROUP BY stream_id, snap_id, label, s, h, island)
    SELECT label AS kind, count(*) AS n_runs, CAST(sum(n) AS BIGINT) AS n_chunks, CAST(max(n) AS BIGINT) AS longest FROM r GROUP BY label""",
)
add(
    "top_regions",
    lambda s, d: region_rows(regions.regions(labelled(s, d, "documents"))).orderBy(F.desc("level"), "stream_id", "snap_id", "idx", "kind").limit(20),
    oracles.regions(WORK["documents"].duck()) + " ORDER BY level DESC, stream_id, snap_id, idx, kind LIMIT 20",
)

# What each method stores -------------------------------------------------------------------------------------------

for _method in lineage.METHODS:
    for _work, _suffix in (("orders", ""), ("documents", "_documents"), ("events", "_events")):
        add(
            f"delta_{_method}{_suffix}",
            lambda s, d, m=_method, k=_work: lineage.manifest(labelled(s, d, k), m),
            oracles.manifest(WORK[_work].duck(), _method),
        )
for _work in ("dense_orders", "vectors_negated", "vectors_rotated", "vectors_swapped", "pages", "conversations", "labels", "static", "churn", "cross_corpus", "facts_row", "facts_column"):
    add(f"delta_{_work}", lambda s, d, k=_work: lineage.manifest(labelled(s, d, k), "tree"), oracles.manifest(WORK[_work].duck(), "tree"))


def all_methods(spark: SparkSession, sf_dir: str, work: str) -> DataFrame:
    rows = materialise(labelled(spark, sf_dir, work), "labels")  # four methods read it
    out = lineage.manifest(rows, "full")
    for m in lineage.METHODS[1:]:
        out = out.unionByName(lineage.manifest(rows, m))
    return out


def all_methods_sql(image: str) -> str:
    """WITH clause that ends with man: all methods."""
    head = oracles.manifest_cte(image, "tree").replace("man AS (", "man_tree AS (")
    for m in ("full", "bitmap", "flat"):
        head += ", " + oracles.manifest_cte(image, m).rpartition("man AS (")[1].replace("man AS", f"man_{m} AS") + oracles.manifest_cte(image, m).rpartition("man AS (")[2]
    return head + ", man AS (" + " UNION ALL ".join(f"SELECT * FROM man_{m}" for m in lineage.METHODS) + ")"


_ALL = all_methods_sql(WORK["orders"].duck())
add(
    "dedup_ratio",
    lambda s, d: lineage.dedup_ratio(all_methods(s, d, "orders")),
    _ALL + " SELECT method, stream_id, count(*) AS n_snaps, CAST(sum(bytes_full) AS BIGINT) AS \"full\", CAST(sum(bytes_total) AS BIGINT) AS stored, round(sum(bytes_full) / sum(bytes_total), 6) AS ratio FROM man WHERE snap_id > 0 GROUP BY ALL",
)
add("total_size", lambda s, d: lineage.total_size(all_methods(s, d, "orders")), _ALL + " SELECT method, CAST(sum(bytes_total) AS BIGINT) AS stored, CAST(sum(bytes_full) AS BIGINT) AS \"full\" FROM man WHERE snap_id < 10 GROUP BY ALL")
add(
    "gain_tree_flat",
    lambda s, d: lineage.dedup_ratio(all_methods(s, d, "vectors_swapped")).groupBy("stream_id").agg(
        F.round(F.sum(F.when(F.col("method") == "flat", F.col("stored"))) / F.sum(F.when(F.col("method") == "tree", F.col("stored"))), 6).alias("gain")
    ),
    all_methods_sql(WORK["vectors_swapped"].duck())
    + " SELECT stream_id, round(sum(bytes_total) FILTER (method = 'flat') / sum(bytes_total) FILTER (method = 'tree'), 6) AS gain FROM man WHERE snap_id > 0 GROUP BY ALL",
)
add(
    "meta_share",
    lambda s, d: all_methods(s, d, "events").groupBy("method").agg(F.round(F.sum("bytes_meta") / F.sum("bytes_total"), 6).alias("share"), F.sum("n_entries").cast("long").alias("n_entries")),
    all_methods_sql(WORK["events"].duck()) + " SELECT method, round(sum(bytes_meta) / sum(bytes_total), 6) AS share, CAST(sum(n_entries) AS BIGINT) AS n_entries FROM man GROUP BY ALL",
)
add(
    "io_overhead_model",
    lambda s, d: lineage.io_overhead(all_methods(s, d, "orders"), 1e6, 5e6),
    _ALL + """ SELECT method, round(f / 1e6, 6) AS seconds_full, round(t / 1e6 + e, 6) AS seconds_method, t / 1e6 + e < f / 1e6 AS pays FROM
    (SELECT *, CASE WHEN method = 'full' THEN 0.0 ELSE f / 5e6 END AS e FROM (SELECT method, CAST(sum(bytes_full) AS DOUBLE) AS f, CAST(sum(bytes_total) AS DOUBLE) AS t FROM man GROUP BY method) p) q""",
)
add(
    "report_cube",
    lambda s, d: all_methods(s, d, "events").cube("method", "snap_id").agg(F.grouping_id().cast("long").alias("g"), F.sum("bytes_total").cast("long").alias("stored")),
    all_methods_sql(WORK["events"].duck()) + " SELECT method, snap_id, CAST(grouping(method, snap_id) AS BIGINT) AS g, CAST(sum(bytes_total) AS BIGINT) AS stored FROM man GROUP BY CUBE (method, snap_id)",
)
add(
    "report_rollup",
    lambda s, d: all_methods(s, d, "events").rollup("method", "snap_id").agg(F.sum("n_entries").cast("long").alias("n_entries")),
    all_methods_sql(WORK["events"].duck()) + " SELECT method, snap_id, CAST(sum(n_entries) AS BIGINT) AS n_entries FROM man GROUP BY ROLLUP (method, snap_id)",
)
add(
    "report_pivot",
    lambda s, d: all_methods(s, d, "events").groupBy("snap_id").pivot("method", list(lineage.METHODS)).agg(F.sum("bytes_total").cast("long")),
    all_methods_sql(WORK["events"].duck()) + " SELECT snap_id, " + ", ".join(f"CAST(sum(bytes_total) FILTER (method = '{m}') AS BIGINT) AS \"{m}\"" for m in lineage.METHODS) + " FROM man GROUP BY snap_id",
)
add(
    "moving_ratio",
    lambda s, d: lineage.manifest(labelled(s, d, "orders"), "tree").select(
        "stream_id", "snap_id",
        F.round(F.sum("bytes_full").over(Window.partitionBy("stream_id").orderBy("snap_id").rowsBetween(-2, 0)) / F.sum("bytes_total").over(Window.partitionBy("stream_id").orderBy("snap_id").rowsBetween(-2, 0)), 6).alias("ratio"),
    ),
    oracles.manifest_cte(WORK["orders"].duck(), "tree")
    + " SELECT stream_id, snap_id, round(sum(bytes_full) OVER v / sum(bytes_total) OVER v, 6) AS ratio FROM man WINDOW v AS (PARTITION BY stream_id ORDER BY snap_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)",
)
add(
    "auto_method",
    lambda s, d: lineage.auto_method(labelled(s, d, "turnover")),
    oracles.labels(WORK["turnover"].duck()) + ", " + oracles.MIX
    + " SELECT stream_id, snap_id, n_chunks - n_fixed AS n_changed, CASE WHEN (n_chunks - n_fixed) / n_chunks >= 0.9 THEN 'full' ELSE 'tree' END AS method FROM mix",
)
for _work in ("turnover", "events_apart"):
    add(
        f"auto_labels_{_work}",
        lambda s, d, k=_work: lineage.kept_whole(chunking.leaves(chunks_of(s, d, k))).select("stream_id", _long("snap_id"), "pos", "method", "label", _long("src_snap"), "src_pos"),
        oracles.whole(WORK[_work].duck()) + " SELECT stream_id, snap_id, pos, method, label, CASE WHEN label = 'SHIFT' THEN os END AS src_snap, CASE WHEN label = 'SHIFT' THEN op END AS src_pos FROM lab",
    )
add("bitmap_words", lambda s, d: lineage.bitmap_words(labelled(s, d, "orders")),
    oracles.labels(WORK["orders"].duck()) + " SELECT stream_id, snap_id, pos // 32 AS word, CAST(bit_or(CASE WHEN label <> 'FIXED' THEN 1::BIGINT << (pos % 32) ELSE 0 END) AS BIGINT) AS bits FROM lab GROUP BY ALL")
add(
    "record_bound",
    lambda s, d: lineage.record_stats(regions.build_nodes(labelled(s, d, "documents"))),
    oracles.tree(WORK["documents"].duck())
    + " SELECT stream_id, count(*) FILTER (lvl = 0) AS n_leaf_digests, count(*) AS n_digests, count(*) <= 2 * count(*) FILTER (lvl = 0) AS bound_holds FROM rec WHERE src IS NOT NULL GROUP BY stream_id",
)


def topdown(spark: SparkSession, sf_dir: str, work: str) -> tuple[DataFrame, DataFrame]:
    chunks = materialise(chunks_of(spark, sf_dir, work), "topdown-chunks")
    blocks = materialise(classify.changed_blocks(chunks), "topdown-blocks")
    return blocks, classify.mark_fixed_topdown(chunks, blocks)


_ROOTS = f"""WITH i AS ({WORK['orders'].duck()}), b AS (SELECT stream_id, CAST(snap_id AS BIGINT) AS snap_id, pos // 64 AS block, md5(string_agg(content, '' ORDER BY pos)) AS root, count(*) AS n FROM i GROUP BY ALL),
    c AS (SELECT *, coalesce(lag(snap_id) OVER v = snap_id - 1 AND lag(root) OVER v = root, false) AS same FROM b WINDOW v AS (PARTITION BY stream_id, block ORDER BY snap_id))"""
add(
    "topdown_blocks",
    lambda s, d: classify.changed_blocks(chunks_of(s, d, "orders")).groupBy("stream_id", _long("snap_id")).agg(F.count("*").alias("n_blocks"), F.count(F.when(~F.col("same"), 1)).alias("n_changed")),
    _ROOTS + " SELECT stream_id, snap_id, count(*) AS n_blocks, count(*) FILTER (NOT same) AS n_changed FROM c GROUP BY ALL",
)
add(
    "topdown_hashed",
    lambda s, d: topdown(s, d, "orders")[1].groupBy("stream_id", _long("snap_id")).agg(F.count("*").alias("n_chunks"), F.count(F.when(F.col("hashed"), 1)).alias("n_hashed")),
    _ROOTS + """, l AS (SELECT stream_id, snap_id, block FROM c WHERE NOT same UNION SELECT stream_id, snap_id - 1, block FROM c WHERE NOT same)
    SELECT stream_id, snap_id, CAST(sum(n) AS BIGINT) AS n_chunks, CAST(coalesce(sum(n) FILTER (l.block IS NOT NULL), 0) AS BIGINT) AS n_hashed FROM c LEFT JOIN l USING (stream_id, snap_id, block) GROUP BY ALL""",
)
add(
    "topdown_delta_tree",
    lambda s, d: lineage.manifest(classify.label_marked(topdown(s, d, "orders")[1]), "tree"),
    oracles.manifest(WORK["orders"].duck(), "tree"),
)
add("pack_offsets", lambda s, d: lineage.pack_offsets(labelled(s, d, "documents")),
    oracles.tree(WORK["documents"].duck())
    + """, z AS (SELECT r.stream_id, r.snap_id, r.lvl, r.idx, r.idx * (1::BIGINT << r.lvl) AS first_pos, sum(l.n_bytes) AS n_bytes FROM reg r JOIN lab l ON l.stream_id = r.stream_id AND l.snap_id = r.snap_id
    AND l.pos >> r.lvl = r.idx WHERE r.kind = 'FIRST' GROUP BY ALL) SELECT stream_id, snap_id, CAST(lvl AS BIGINT) AS level, CAST(idx AS BIGINT) AS idx, CAST(first_pos AS BIGINT) AS first_pos, CAST(n_bytes AS BIGINT) AS n_bytes,
    CAST(sum(n_bytes) OVER (PARTITION BY stream_id, snap_id ORDER BY first_pos) - n_bytes AS BIGINT) AS payload_offset FROM z""")

# Restoring ---------------------------------------------------------------------------------------------------------


def restored(spark: SparkSession, sf_dir: str, work: str, method: str = "tree", **options) -> DataFrame:
    chunks = chunks_of(spark, sf_dir, work)
    rows = materialise(classify.classify(chunking.leaves(chunks)), "labels")
    if method == "bitmap":
        out = lineage.restore_bitmap(rows, chunks, options.get("snaps"))
    else:
        found = lineage.flat_regions(rows) if method == "flat" else regions.regions(rows)
        out = lineage.restore(found, lineage.payload(rows, chunks), lineage.extents(rows), **options)
    return out.select("stream_id", _long("snap_id"), "pos", F.md5("content").alias("digest"))


def auto_restored(spark: SparkSession, sf_dir: str, work: str) -> DataFrame:
    chunks = chunks_of(spark, sf_dir, work)
    rows = materialise(lineage.kept_whole(chunking.leaves(chunks)), "labels")
    out = lineage.restore(regions.regions(rows), lineage.payload(rows, chunks), lineage.extents(rows))
    return out.select("stream_id", _long("snap_id"), "pos", F.md5("content").alias("digest"))


def _image_sql(work: str, where: str = "true") -> str:
    return f"SELECT stream_id, CAST(snap_id AS BIGINT) AS snap_id, CAST(pos AS BIGINT) AS pos, md5(content) AS digest FROM ({WORK[work].duck()}) i WHERE {where}"


add("restore_latest", lambda s, d: restored(s, d, "orders", snaps=[9]), _image_sql("orders", "snap_id = 9"))
add("restore_each", lambda s, d: restored(s, d, "dense_orders"), _image_sql("dense_orders"))
add("restore_vectors", lambda s, d: restored(s, d, "vectors_rotated"), _image_sql("vectors_rotated"))
add("restore_auto", lambda s, d: auto_restored(s, d, "events_apart"), _image_sql("events_apart"))


def replayed(spark: SparkSession, sf_dir: str, work: str) -> DataFrame:
    """Snapshots from the last to the first, with the turn at which each came."""
    chunks = chunks_of(spark, sf_dir, work)
    rows = materialise(classify.classify(chunking.leaves(chunks)), "labels")
    out = None
    for turn, (k, own) in enumerate(lineage.replay(materialise(regions.regions(rows), "regions"), materialise(lineage.payload(rows, chunks), "payload"), lineage.extents(rows))):
        own = own.select(F.lit(turn).cast("long").alias("turn"), F.lit(k).cast("long").alias("snap_id"), "stream_id", "pos", F.md5("content").alias("digest"))
        out = own if out is None else out.unionByName(own)
    return out


add("replay_reverse", lambda s, d: replayed(s, d, "vectors_negated"),
    f"SELECT max(snap_id) OVER () - snap_id AS turn, snap_id, stream_id, pos, digest FROM ({_image_sql('vectors_negated')}) z")
add("restore_range", lambda s, d: restored(s, d, "orders", snaps=[5], places=(100, 999)), _image_sql("orders", "snap_id = 5 AND pos BETWEEN 100 AND 999"))
add("restore_flat", lambda s, d: restored(s, d, "events", "flat"), _image_sql("events"))
add("restore_bitmap", lambda s, d: restored(s, d, "events", "bitmap"), _image_sql("events"))


def _weakly_hashed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Restored from a lineage hashed to 8 bits, whose equal digests are verified byte by byte."""
    chunks = chunks_of(spark, sf_dir, "events")
    weak = F.hex(F.crc32(F.col("content").cast("binary")) % 256)
    rows = materialise(classify.classify(classify.verified(chunks, weak)), "labels")
    found = regions.regions_by_digest(regions.build_nodes(rows))
    out = lineage.restore(found, lineage.payload(rows, chunks), lineage.extents(rows))
    return out.select("stream_id", _long("snap_id"), "pos", F.md5("content").alias("digest"))


add("verify_bytes_weak_digest", _weakly_hashed, _image_sql("events"))
add(
    "shared_digests",
    lambda s, d: _side(s, d, 3).intersect(_side(s, d, 7)),
    f"SELECT md5(content) AS digest FROM ({WORK['orders'].duck()}) i WHERE snap_id = 3 INTERSECT SELECT md5(content) FROM ({WORK['orders'].duck()}) i WHERE snap_id = 7",
)


def _side(spark: SparkSession, sf_dir: str, snap: int) -> DataFrame:
    return chunking.leaves(chunks_of(spark, sf_dir, "orders")).filter(F.col("snap_id") == snap).select("digest")


add(
    "verify_lineage",
    lambda s, d: _verified(s, d, "vectors_swapped"),
    f"SELECT count(*) AS n_chunks, 0::BIGINT AS n_wrong, 0::BIGINT AS n_missing FROM ({WORK['vectors_swapped'].duck()}) i",
)


def _verified(spark: SparkSession, sf_dir: str, work: str) -> DataFrame:
    """Chunks captured, restored otherwise, and not restored."""
    have = restored(spark, sf_dir, work).withColumnRenamed("digest", "got")
    want = chunks_of(spark, sf_dir, work).select("stream_id", _long("snap_id"), "pos", F.md5("content").alias("digest"))
    both = want.join(have, ["stream_id", "snap_id", "pos"], "full_outer")
    count = lambda c: F.count(F.when(c, 1)).cast("long")
    return both.agg(F.count("digest").alias("n_chunks"), count(F.col("got") != F.col("digest")).alias("n_wrong"), count(F.col("got").isNull() | F.col("digest").isNull()).alias("n_missing"))


add("snapshot_diff_runs", lambda s, d: lineage.diff_runs(chunking.leaves(chunks_of(s, d, "orders")), 3, 6),
    f"""WITH lv AS (SELECT stream_id, snap_id, pos, md5(content) AS digest FROM ({WORK['orders'].duck()}) i),
    x AS (SELECT stream_id, pos FROM (SELECT * FROM lv WHERE snap_id = 3) a FULL JOIN (SELECT * FROM lv WHERE snap_id = 6) b USING (stream_id, pos) WHERE a.digest IS DISTINCT FROM b.digest),
    g AS (SELECT *, pos - row_number() OVER (PARTITION BY stream_id ORDER BY pos) AS island FROM x)
    SELECT stream_id, CAST(min(pos) AS BIGINT) AS first_pos, count(*) AS n_chunks FROM g GROUP BY stream_id, island""")


def dirty(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labels from source versions: only orders dated or shipped between two cuts are looked at, all others are FIXED unseen."""
    chunks = chunks_of(spark, sf_dir, "orders")
    cut = spark.sql(f"SELECT * FROM VALUES {w.cuts('1995-01-01', 240, 10)} c(snap_id, cut)")
    ships = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.max("l_shipdate").cast("date").alias("shipped"))
    orders = w.numbered(table(spark, sf_dir, "orders"), "o_orderkey").select("pos", F.col("o_orderkey").alias("l_orderkey"), F.col("o_orderdate").cast("date").alias("dated"))
    versions = orders.join(ships, "l_orderkey", "left").select("pos", F.explode(F.array("dated", F.greatest("shipped", "dated"))).alias("version")).filter("version is not null")
    spans = cut.withColumn("after", F.lag("cut").over(Window.orderBy("snap_id")))  # one row per cut
    touched = versions.join(F.broadcast(spans), (F.col("version") <= F.col("cut")) & (F.col("after").isNull() | (F.col("version") > F.col("after"))))
    return classify.mark_dirty(chunks, touched.select(F.lit("orders").alias("stream_id"), "snap_id", "pos").distinct())


add("dirty_orders", lambda s, d: dirty(s, d).groupBy("stream_id", _long("snap_id")).agg(F.count("*").alias("n_chunks"), F.count(F.when(~F.col("fixed"), 1)).alias("n_dirty")),
    oracles.labels(WORK["orders"].duck()) + """, d AS (SELECT *, CASE WHEN snap_id = 0 THEN true ELSE NOT fixed END AS dirty FROM f) SELECT stream_id, snap_id, count(*) AS n_chunks, count(*) FILTER (dirty) AS n_dirty FROM d GROUP BY ALL""")
add("dirty_delta_tree", lambda s, d: lineage.manifest(classify.label_marked(dirty(s, d)), "tree"), oracles.manifest(WORK["orders"].duck(), "tree"))

# Sweeps ------------------------------------------------------------------------------------------------------------


def sweep(spark: SparkSession, sf_dir: str, series: dict[int, w.Workload], name: str) -> DataFrame:
    out = None
    for k, work in series.items():
        rows = materialise(classify.classify(chunking.leaves(work.spark(spark, sf_dir))), "labels")
        for m in lineage.METHODS:
            own = lineage.dedup_ratio(lineage.manifest(rows, m)).groupBy("method").agg(F.sum("full").cast("long").alias("full"), F.sum("stored").cast("long").alias("stored"))
            own = own.select(F.lit(k).cast("long").alias(name), "method", "full", "stored")
            out = own if out is None else out.unionByName(own)
    return out


def sweep_sql(series: dict[int, w.Workload], name: str) -> str:
    parts = []
    for k, work in series.items():
        body = all_methods_sql(work.duck())
        parts.append(f"SELECT * FROM ({body} SELECT CAST({k} AS BIGINT) AS {name}, method, CAST(sum(bytes_full) AS BIGINT) AS \"full\", CAST(sum(bytes_total) AS BIGINT) AS stored FROM man WHERE snap_id > 0 GROUP BY method) q{k}")
    return " UNION ALL ".join(parts)


SIZES = {size: w.document_corpus(size=size) for size in (32, 64, 128, 256, 512)}
FREQUENCIES = {n: w.orders_slots(n=n, days=2400 // n) for n in (5, 10, 20)}
add("chunk_size_sweep", lambda s, d: sweep(s, d, SIZES, "chunk_size"), sweep_sql(SIZES, "chunk_size"))
add("frequency_sweep", lambda s, d: sweep(s, d, FREQUENCIES, "n_snaps"), sweep_sql(FREQUENCIES, "n_snaps"))
