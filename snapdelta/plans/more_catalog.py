"""Queries over the operators around the methods: images, files, tables by bucket, aggregates, table functions, streams."""

from __future__ import annotations

import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.functions import columns as fc
from snapdelta.operators import chunking, classify, regions, tree
from snapdelta.plans import lineage, oracles
from snapdelta.plans.catalog import WORK, _long, all_methods, all_methods_sql, chunks_of, labelled, table
from snapdelta.scratch import materialise, shared_root
from snapdelta.ship import arrow_map
from snapdelta.sources import images
from snapdelta.streaming import capture

QUERIES, ORACLES = {}, {}


def add(name, query, oracle=None):
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def folder(spark: SparkSession, what: str) -> str:
    return f"{shared_root(spark)}/snapdelta/{what}-{uuid.uuid4().hex}"


# Guards, digests, images ----------------------------------------------------------------------------------------------


def guard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """size, verdict and n_lines: which chunk sizes are accepted for 16-byte digests, for buffers as long as the lines of orders say."""
    sizes = table(spark, sf_dir, "lineitem").groupBy((F.floor("l_quantity") * (F.col("l_linenumber") - 1)).cast("long").alias("size")).agg(F.count("*").alias("n_lines"))

    def run(batches):
        import warnings

        for batch in batches:
            verdicts = []
            for size in batch.column("size").to_pylist():
                with warnings.catch_warnings(record=True) as said:
                    warnings.simplefilter("always")
                    try:
                        fc.check_chunk_size(size)
                        verdicts.append("warned" if said else "accepted")
                    except ValueError:
                        verdicts.append("refused")
            yield pa.RecordBatch.from_arrays([batch.column("size"), pa.array(verdicts, pa.string()), batch.column("n_lines")], ["size", "verdict", "n_lines"])

    return sizes.filter("size is not null").transform(arrow_map, run, "size long, verdict string, n_lines long")


add("chunk_guard", guard, """SELECT size, CASE WHEN size < 32 THEN 'refused' WHEN size = 32 THEN 'warned' ELSE 'accepted' END AS verdict, count(*) AS n_lines
    FROM (SELECT CAST(floor(l_quantity) * (l_linenumber - 1) AS BIGINT) AS size FROM lineitem) t WHERE size IS NOT NULL GROUP BY ALL""")

_KINDS = {"o_orderkey": "bigint", "o_orderstatus": "string", "o_totalprice": "decimal(12,2)", "o_orderdate": "timestamp_ntz", "day": "date", "late": "boolean", "small": "smallint", "o_orderpriority": "string"}


def typed_images(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order columns of many types and with nulls, written as bytes and read back."""
    rows = table(spark, sf_dir, "orders").selectExpr(
        "o_orderkey", "o_orderstatus", "CAST(o_totalprice AS DECIMAL(12,2)) AS o_totalprice", "o_orderdate", "CAST(o_orderdate AS DATE) AS day",
        "o_orderdate > TIMESTAMP_NTZ '1996-01-01' AS late", "CAST(CASE WHEN o_custkey % 7 <> 0 THEN o_custkey % 100 - 50 END AS SMALLINT) AS small",
        "CASE WHEN o_orderkey % 5 <> 0 THEN o_orderpriority END AS o_orderpriority",
    )
    raw = rows.select(*[images.encode(F.col(c), k, 20).alias(c) for c, k in _KINDS.items()])
    return raw.select(*[images.decode(F.col(c), k).alias(c) for c, k in _KINDS.items()]).withColumn("o_totalprice", F.col("o_totalprice").cast("double"))


add(
    "image_types",
    typed_images,
    """SELECT o_orderkey, o_orderstatus, CAST(CAST(o_totalprice AS DECIMAL(12,2)) AS DOUBLE) AS o_totalprice, o_orderdate, CAST(o_orderdate AS DATE) AS day, o_orderdate > TIMESTAMP '1996-01-01' AS late,
    CAST(CASE WHEN o_custkey % 7 <> 0 THEN o_custkey % 100 - 50 END AS SMALLINT) AS small, CASE WHEN o_orderkey % 5 <> 0 THEN o_orderpriority END AS o_orderpriority FROM orders""",
)


def file_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole files as buffers: one file per region, read back in binary."""
    where = folder(spark, "files")
    names = table(spark, sf_dir, "nation").groupBy("n_regionkey").agg(F.expr("listagg(n_name, ',') WITHIN GROUP (ORDER BY n_nationkey)").alias("value"))
    names.repartition("n_regionkey").write.partitionBy("n_regionkey").text(where)
    chunks = images.from_files(spark, f"{where}/n_regionkey=*/*.txt", 32)
    return chunks.groupBy("n_bytes").agg(F.count("*").alias("n_chunks"), F.bit_xor(F.crc32(F.unhex("content"))).alias("check"))


add("files_as_buffers", file_chunks)


def formats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same rows through every file format."""
    rows = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_size", "p_retailprice")
    out = None
    for fmt in ("parquet", "orc", "csv", "json"):
        where = folder(spark, f"format-{fmt}")
        rows.write.format(fmt).save(where)
        back = images.load_any(spark, where, fmt, rows.schema)
        own = back.agg(F.lit(fmt).alias("format"), F.count("*").alias("n_rows"), F.sum("p_size").cast("long").alias("size"), F.round(F.sum("p_retailprice"), 2).alias("price"), F.sum(F.length("p_name")).cast("long").alias("chars"))
        out = own if out is None else out.unionByName(own)
    return out


add("formats_read", formats, "SELECT f.format, count(*) AS n_rows, CAST(sum(p_size) AS BIGINT) AS size, round(sum(p_retailprice), 2) AS price, CAST(sum(length(p_name)) AS BIGINT) AS chars FROM part, (VALUES ('parquet'), ('orc'), ('csv'), ('json')) f(format) GROUP BY f.format")


def by_bucket(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests looked up in a record that is stored by bucket of the digest: neither side is shuffled."""
    chunks = chunks_of(spark, sf_dir, "vectors_rotated")
    leaves = materialise(chunking.leaves(chunks), "bucket-leaves")
    names = []
    for what, df in (("record", classify.origins(leaves).select("stream_id", "digest", F.col("origin.snap_id").alias("first_snap"))), ("leaves", leaves)):
        name = f"snapdelta_{what}_{uuid.uuid4().hex}"
        df.repartition(8, "digest").write.bucketBy(8, "digest").sortBy("digest").option("path", folder(spark, f"bucket-{what}")).saveAsTable(name)
        names.append(name)
    record, held = (spark.table(n) for n in names)
    found = held.join(record.hint("merge"), ["digest", "stream_id"])
    return found.groupBy(_long("snap_id"), _long("first_snap")).agg(F.count("*").alias("n_chunks"))


add("record_by_bucket", by_bucket,
    f"WITH l AS (SELECT stream_id, CAST(snap_id AS BIGINT) AS snap_id, md5(content) AS digest FROM ({WORK['vectors_rotated'].duck()}) i), r AS (SELECT stream_id, digest, min(snap_id) AS first_snap FROM l GROUP BY ALL) SELECT snap_id, first_snap, count(*) AS n_chunks FROM l JOIN r USING (stream_id, digest) GROUP BY ALL")

# Aggregates, windows, reports -------------------------------------------------------------------------------------------


def record_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct digests of every stream, with sketches that are merged over streams and agree within five percent."""
    leaves = materialise(chunking.leaves(chunks_of(spark, sf_dir, "documents")), "record-leaves")
    per = leaves.groupBy("stream_id").agg(F.countDistinct("digest").alias("n_digests"), F.approx_count_distinct("digest", 0.01).alias("about"), F.hll_sketch_agg("digest", 14).alias("sketch"))
    whole = per.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("estimate")).join(leaves.agg(F.countDistinct("digest").alias("n_all")))  # one row each
    close = (F.abs(F.col("about") - F.col("n_digests")) <= 0.05 * F.col("n_digests")) & (F.abs(F.col("estimate") - F.col("n_all")) <= 0.05 * F.col("n_all"))
    return per.join(F.broadcast(whole)).select("stream_id", "n_digests", "n_all", close.alias("sketches_agree"))


add("record_size", record_size, oracles.labels(WORK["documents"].duck()) + " SELECT stream_id, count(DISTINCT digest) AS n_digests, (SELECT count(DISTINCT digest) FROM lv) AS n_all, true AS sketches_agree FROM lv GROUP BY stream_id")
add(
    "report_unpivot",
    lambda s, d: classify.label_mix(labelled(s, d, "events")).select("stream_id", _long("snap_id"), "n_fixed", "n_first", "n_shift").unpivot(["stream_id", "snap_id"], ["n_fixed", "n_first", "n_shift"], "label", "n"),
    oracles.labels(WORK["events"].duck()) + ", " + oracles.MIX + " SELECT stream_id, snap_id, label, n FROM (SELECT stream_id, snap_id, n_fixed, n_first, n_shift FROM mix) m UNPIVOT (n FOR label IN (n_fixed, n_first, n_shift))",
)
add(
    "report_grouping_sets",
    lambda s, d: all_methods(s, d, "events").groupingSets([["method"], ["snap_id"], []], "method", "snap_id").agg(F.sum("bytes_total").cast("long").alias("stored")),
    all_methods_sql(WORK["events"].duck()) + " SELECT method, snap_id, CAST(sum(bytes_total) AS BIGINT) AS stored FROM man GROUP BY GROUPING SETS ((method), (snap_id), ())",
)


def size_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where each snapshot's delta stands among those of its method."""
    w = Window.partitionBy("method").orderBy("bytes_total", "snap_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return all_methods(spark, sf_dir, "events").select(
        "method", "snap_id", F.ntile(4).over(w).cast("long").alias("quarter"), F.rank().over(Window.partitionBy("method").orderBy("bytes_total")).cast("long").alias("rank"),
        F.dense_rank().over(Window.partitionBy("method").orderBy("bytes_total")).cast("long").alias("dense"), F.round(F.percent_rank().over(w), 6).alias("share"),
        F.round(F.cume_dist().over(w), 6).alias("upto"), F.nth_value("bytes_total", 2).over(whole).alias("second"), F.first("bytes_total").over(whole).alias("least"), F.last("bytes_total").over(whole).alias("most"),
    )


add(
    "size_ranks",
    size_ranks,
    all_methods_sql(WORK["events"].duck())
    + """ SELECT method, snap_id, ntile(4) OVER w AS quarter, rank() OVER (PARTITION BY method ORDER BY bytes_total) AS rank, dense_rank() OVER (PARTITION BY method ORDER BY bytes_total) AS dense,
    round(percent_rank() OVER w, 6) AS share, round(cume_dist() OVER w, 6) AS upto, nth_value(bytes_total, 2) OVER a AS second, first_value(bytes_total) OVER a AS least, last_value(bytes_total) OVER a AS most FROM man
    WINDOW w AS (PARTITION BY method ORDER BY bytes_total, snap_id), a AS (PARTITION BY method ORDER BY bytes_total, snap_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""",
)
add(
    "gains",
    lambda s, d: _gains(all_methods(s, d, "documents")),
    all_methods_sql(WORK["documents"].duck()) + ", t AS (SELECT method, CAST(sum(bytes_total) AS DOUBLE) AS b FROM man WHERE snap_id > 0 GROUP BY method) SELECT x.method AS better, y.method AS other, round(y.b / x.b, 6) AS gain FROM t x JOIN t y ON x.b < y.b",
)


def _gains(m: DataFrame) -> DataFrame:
    """better, other, gain: for each pair of methods how much less the better one stores."""
    total = m.filter("snap_id > 0").groupBy("method").agg(F.sum("bytes_total").cast("double").alias("b"))
    other = total.select(F.col("method").alias("other"), F.col("b").alias("c"))
    return total.join(other, F.col("b") < F.col("c")).select(F.col("method").alias("better"), "other", F.round(F.col("c") / F.col("b"), 6).alias("gain"))  # four rows each


def exactness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows captured and not restored, and restored and not captured, as bags."""
    chunks = materialise(chunks_of(spark, sf_dir, "vectors_negated"), "exact-chunks").select("stream_id", "snap_id", "pos", "content", "n_bytes")
    rows = materialise(classify.classify(chunking.leaves(chunks)), "exact-labels")
    back = lineage.restore(regions.regions(rows), lineage.payload(rows, chunks), lineage.extents(rows)).select("stream_id", "snap_id", "pos", "content")
    want = chunks.drop("n_bytes")
    return want.exceptAll(back).agg(F.count("*").alias("n_lost")).join(back.exceptAll(want).agg(F.count("*").alias("n_strange")))  # one row each


add("exact_bags", exactness, "SELECT 0::BIGINT AS n_lost, 0::BIGINT AS n_strange")
add(
    "compare_two_runs",
    lambda s, d: _two_runs(s, d),
    "SELECT CAST(s AS BIGINT) AS snap_id, 0::BIGINT AS first_pos, 1::BIGINT AS n_chunks FROM (VALUES (0), (1), (2)) t(s)",
)


def _two_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs of places in which the snapshots of two runs differ; the second run has another seed in one row."""
    from snapdelta.sources import workloads as w

    a, b = (chunking.leaves(w.customers(seed=seed).spark(spark, sf_dir)) for seed in ("", "other"))
    out = None
    for k in range(3):
        both = a.filter(F.col("snap_id") == k).withColumn("snap_id", F.lit(0)).unionByName(b.filter(F.col("snap_id") == k).withColumn("snap_id", F.lit(1)))
        own = lineage.diff_runs(both, 0, 1).select(F.lit(k).cast("long").alias("snap_id"), "first_pos", "n_chunks")
        out = own if out is None else out.unionByName(own)
    return out


_PROPS = "SELECT event_type, {} AS k, count(*) AS n FROM events GROUP BY ALL"
add(
    "event_properties",
    lambda s, d: table(s, d, "events").select("event_type", F.get_json_object("props", "$.k").cast("long").alias("k"), F.variant_get(F.parse_json("props"), "$.k", "long").alias("v"), F.from_json("props", "k long")["k"].alias("f"))
    .filter("k <=> v AND k <=> f").groupBy("event_type", "k").agg(F.count("*").alias("n")),
    _PROPS.format("CAST(props->>'$.k' AS BIGINT)"),
)

# Table functions, grouped maps -------------------------------------------------------------------------------------------

_ROOT = """WITH RECURSIVE l AS (SELECT item_id, k AS pos, md5(substring(h, k * 128 + 1, 128)) AS d FROM (SELECT item_id, hex(text) AS h FROM benchmark) v, unnest(range(CAST(ceil(length(h) / 128.0) AS BIGINT))) t(k)),
    t AS (SELECT item_id, 0 AS lvl, pos AS idx, d, (SELECT count(*) FROM l m WHERE m.item_id = l.item_id) AS width FROM l UNION ALL
    SELECT item_id, lvl + 1, idx // 2, CASE WHEN count(*) = 2 THEN md5(concat('N', min_by(d, idx), max_by(d, idx))) ELSE any_value(d) END, (width + 1) // 2 FROM t WHERE width > 1 GROUP BY item_id, lvl, idx // 2, width)"""


def _items(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree.register(spark)
    return chunking.chunk(table(spark, sf_dir, "benchmark"), "text", 64, ["item_id"]).select("item_id", "pos", F.md5("content").alias("digest"))


def roots_by_aggregate(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _items(spark, sf_dir).withColumn("part", F.concat_ws(":", F.col("pos").cast("string"), "digest"))
    return spark.sql("SELECT item_id, merkle_root(part) AS root FROM {rows} GROUP BY item_id", rows=rows)


def trees_by_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    lists = _items(spark, sf_dir).groupBy("item_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "digest"))), lambda x: x["digest"]).alias("digests"))  # one item's chunks
    return spark.sql("SELECT item_id, CAST(t.level AS BIGINT) AS level, t.idx, t.digest FROM {lists}, LATERAL tree_of(digests) t", lists=lists)


add("merkle_roots", roots_by_aggregate, _ROOT + " SELECT item_id, d AS root FROM t WHERE width = 1")
add("trees_of_items", trees_by_function, _ROOT + " SELECT item_id, CAST(lvl AS BIGINT) AS level, idx, d AS digest FROM t")


def blocks_by_map(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks of two snapshots that differ by their roots."""
    leaves = chunking.leaves(chunks_of(spark, sf_dir, "orders")).filter("snap_id IN (3, 6)")
    roots = materialise(tree.block_roots(leaves), "block-roots")
    side = lambda k: roots.filter(F.col("snap_id") == k).select("block", "root")
    return tree.changed_roots(side(6), side(3)).groupBy("changed").agg(F.count("*").alias("n_blocks"))


add("blocks_by_map", blocks_by_map,
    f"""WITH b AS (SELECT snap_id, pos // 1024 AS block, md5(string_agg(content, '' ORDER BY pos)) AS r FROM ({WORK['orders'].duck()}) i WHERE snap_id IN (3, 6) GROUP BY ALL)
    SELECT x.r <> y.r AS changed, count(*) AS n_blocks FROM b x JOIN b y ON x.block = y.block AND x.snap_id = 3 AND y.snap_id = 6 GROUP BY 1""")

# Streams -----------------------------------------------------------------------------------------------------------------

add("stream_enriched", capture.enriched_counts, "SELECT c_mktsegment, event_type, count(*) AS n_events FROM events JOIN customer ON c_custkey = user_id GROUP BY ALL")
add(
    "stream_edges",
    capture.interval_edges,
    "SELECT s.event_id AS sent, r.event_id AS received FROM events s JOIN events r ON r.user_id = s.user_id AND s.event_type = 'click' AND r.event_type = 'purchase' AND r.ts >= s.ts AND r.ts <= s.ts + INTERVAL 12 HOUR",
)
add("stream_complete", capture.complete_counts, "SELECT event_type, count(*) AS n_events FROM events GROUP BY event_type")
add(
    "stream_record_evicted",
    lambda s, d: capture.evicting_record(s, chunks_of(s, d, "events")).groupBy("stream_id", "digest").agg(F.count("*").alias("n_entered")),
    f"SELECT stream_id, md5(content) AS digest, 1::BIGINT AS n_entered FROM ({WORK['events'].duck()}) i GROUP BY 1, 2",
)
