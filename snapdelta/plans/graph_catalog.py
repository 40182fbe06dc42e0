"""Queries over derived graphs, time windows, streams and codecs."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F

from snapdelta.operators import chunking, classify, graphs, regions, relabel
from snapdelta.plans import lineage, packing
from snapdelta.plans.catalog import WORK, all_methods_sql, chunks_of, n_snaps, table
from snapdelta.scratch import materialise, release
from snapdelta.streaming import capture

QUERIES, ORACLES = {}, {}


def add(name, query, oracle=None):
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


_UND = "SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM ({}) q WHERE a <> b"
EDGES = {
    "race": _UND.format(
        """SELECT event_id AS a, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events UNION ALL
        SELECT event_id, CASE WHEN event_type IN ('click', 'view') OR (event_type = 'purchase' AND event_id % 2 = 0) THEN p END FROM
        (SELECT *, lag(event_id) OVER (PARTITION BY event_type, date_trunc('day', ts) ORDER BY ts, event_id) AS p FROM events) e"""
    ),
    "road": _UND.format(
        """SELECT c_custkey AS a, coalesce(lead(c_custkey) OVER w, first(c_custkey) OVER (PARTITION BY c_nationkey ORDER BY c_custkey)) AS b FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_custkey) UNION ALL
        SELECT c_custkey, coalesce(lead(c_custkey) OVER w, first(c_custkey) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)) FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)"""
    ),
    "part": _UND.format(
        """SELECT p_partkey AS a, lead(p_partkey) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS b FROM part UNION ALL
        SELECT p_partkey, lead(p_partkey) OVER (PARTITION BY p_type ORDER BY p_size, p_partkey) FROM part UNION ALL
        SELECT p_partkey, lead(p_partkey) OVER (PARTITION BY p_size ORDER BY p_partkey) FROM part"""
    ),
    "supplier_part": _UND.format("SELECT l_partkey * 2 AS a, l_suppkey * 2 + 1 AS b FROM lineitem"),
    "mesh": _UND.format(
        """SELECT event_id AS a, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events UNION ALL
        SELECT x.event_id, arg_max(y.event_id, {{'t': y.ts, 'i': y.event_id}}) FROM events x JOIN events y ON y.user_id = x.user_id + 1
        AND (y.ts < x.ts OR (y.ts = x.ts AND y.event_id < x.event_id)) WHERE x.event_id % 2 = 0 GROUP BY x.event_id""".replace("{{", "{").replace("}}", "}")
    ),
    "copurchase": _UND.format("SELECT x.l_partkey AS a, y.l_partkey AS b FROM lineitem x JOIN lineitem y USING (l_orderkey)"),
    "nation_trade": _UND.format(
        """SELECT CAST(c_nationkey AS BIGINT) AS a, CAST(s_nationkey AS BIGINT) AS b FROM lineitem JOIN orders ON o_orderkey = l_orderkey
        JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey"""
    ),
    "knn": _UND.format(
        """SELECT a, b FROM (SELECT x.vec_id AS a, y.vec_id AS b, row_number() OVER (PARTITION BY x.vec_id ORDER BY
        round(list_sum(list_transform(range(1, 65), lambda i: (CAST(x.embedding[i] AS DOUBLE) - y.embedding[i]) ** 2)), 6), y.vec_id) AS r
        FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) d WHERE r <= 10"""
    ),
}
BUILD = {
    "race": lambda s, d: graphs.event_race(table(s, d, "events")),
    "road": lambda s, d: graphs.customer_road(table(s, d, "customer")),
    "part": lambda s, d: graphs.part_mesh(table(s, d, "part")),
    "supplier_part": lambda s, d: graphs.supplier_part(table(s, d, "lineitem")),
    "mesh": lambda s, d: graphs.event_mesh(table(s, d, "events")),
    "copurchase": lambda s, d: graphs.copurchase(table(s, d, "lineitem")),
    "nation_trade": lambda s, d: graphs.nation_trade(*(table(s, d, t) for t in ("lineitem", "orders", "customer", "supplier"))),
    "knn": lambda s, d: graphs.vector_knn(table(s, d, "embeddings")),
}
for _name, _sql in EDGES.items():
    add(f"edges_{_name}", BUILD[_name], _sql)
    add(
        f"graph_profile_{_name}",
        lambda s, d, k=_name: graphs.profile(BUILD[k](s, d)),
        f"WITH e AS ({_sql}), v AS (SELECT src FROM e UNION SELECT dst FROM e) SELECT (SELECT count(*) FROM v) AS n_vertices, (SELECT count(*) FROM e) AS n_edges, (SELECT count(*) FROM v) * 292 AS vector_bytes",
    )

_NEIGHBOURS = "WITH e AS ({}), n AS (SELECT src AS v, dst AS u FROM e UNION ALL SELECT dst, src FROM e), d AS (SELECT v, count(*) AS deg FROM n GROUP BY v), t AS (SELECT a.v, count(*) // 2 AS tri FROM n a JOIN n b ON a.v = b.v AND a.u <> b.u JOIN n c ON c.v = a.u AND c.u = b.u GROUP BY a.v)"
_K3 = (
    " SELECT * FROM (SELECT v AS vertex, CAST(0 AS INT) AS orbit, deg AS n FROM d UNION ALL SELECT n.v, 1, CAST(sum(dd.deg - 1) - 2 * coalesce(any_value(t.tri), 0) AS BIGINT) FROM n JOIN d dd ON dd.v = n.u LEFT JOIN t ON t.v = n.v GROUP BY n.v"
    " UNION ALL SELECT d.v, 2, d.deg * (d.deg - 1) // 2 - coalesce(tri, 0) FROM d LEFT JOIN t ON t.v = d.v UNION ALL SELECT v, 3, tri FROM t) q WHERE n > 0"
)
for _name in ("race", "road", "part"):
    add(f"gdv_k3_{_name}", lambda s, d, k=_name: graphs.gdv(BUILD[k](s, d), 3), _NEIGHBOURS.format(EDGES[_name]) + _K3)
add("gdv_k2", lambda s, d: graphs.gdv(BUILD["supplier_part"](s, d), 2), _NEIGHBOURS.format(EDGES["supplier_part"]) + " SELECT v AS vertex, CAST(0 AS INT) AS orbit, deg AS n FROM d")
_ORBITS = ", ".join(f"({k}, {m}, {top}, {own}, {orbit})" for (k, m, top, own), orbit in graphs.ORBITS.items())
_K4 = f""", s2 AS (SELECT [src, dst] AS vs FROM e), s3 AS (SELECT DISTINCT list_sort(list_append(vs, n.u)) AS vs FROM s2, unnest(vs) t(w) JOIN n ON n.v = w WHERE NOT list_contains(vs, n.u)),
    s4 AS (SELECT DISTINCT list_sort(list_append(vs, n.u)) AS vs FROM s3, unnest(vs) t(w) JOIN n ON n.v = w WHERE NOT list_contains(vs, n.u)),
    g AS (SELECT vs, w, count(*) AS own FROM (SELECT * FROM s2 UNION ALL SELECT * FROM s3 UNION ALL SELECT * FROM s4) s, unnest(vs) t(w) JOIN n ON n.v = w AND list_contains(vs, n.u) GROUP BY ALL),
    h AS (SELECT *, sum(own) OVER (PARTITION BY vs) // 2 AS m, max(own) OVER (PARTITION BY vs) AS top FROM g)
    SELECT w AS vertex, CAST(orbit AS INT) AS orbit, count(*) AS n FROM h JOIN (VALUES {_ORBITS}) o(k, m, top, own, orbit) ON o.k = len(vs) AND o.m = h.m AND o.top = h.top AND o.own = h.own GROUP BY ALL"""
for _name in ("road", "race"):
    add(f"gdv_k4_{_name}", lambda s, d, k=_name: graphs.gdv(BUILD[k](s, d), 4), _NEIGHBOURS.format(EDGES[_name]) + _K4)
add(
    "orbit_sparsity",
    lambda s, d: graphs.gdv(BUILD["race"](s, d), 3).groupBy("orbit").agg(F.count("*").alias("n_vertices"), F.sum("n").cast("long").alias("total")),
    f"SELECT orbit, count(*) AS n_vertices, CAST(sum(n) AS BIGINT) AS total FROM ({_NEIGHBOURS.format(EDGES['race']) + _K3}) g GROUP BY orbit",
)
add(
    "gdv_duplicates",
    lambda s, d: graphs.vectors_of(graphs.gdv(BUILD["race"](s, d), 3)).groupBy(F.array_join(F.col("vec").cast("array<string>"), ",").alias("vector")).agg(F.count("*").alias("n_vertices")),
    f"""SELECT vector, count(*) AS n_vertices FROM (SELECT concat_ws(',', {", ".join(f"coalesce(sum(n) FILTER (orbit = {o}), 0)::BIGINT" for o in range(4))}) AS vector
    FROM ({_NEIGHBOURS.format(EDGES["race"]) + _K3}) g GROUP BY vertex) v GROUP BY vector""",
)


def _dense_sql(name: str) -> str:
    cells = ", ".join(f"coalesce(sum(n) FILTER (orbit = {o}), 0)::BIGINT AS c{o}" for o in range(4))
    return f"(SELECT vertex, {cells} FROM ({_NEIGHBOURS.format(EDGES[name]) + _K3}) g GROUP BY vertex)"


add(
    "gdv_match",
    lambda s, d: graphs.match(*(graphs.vectors_of(graphs.gdv(BUILD[k](s, d), 3)) for k in ("road", "part"))),
    f"""SELECT vertex, twin, distance FROM (SELECT a.vertex, b.vertex AS twin, CAST(abs(a.c0 - b.c0) + abs(a.c1 - b.c1) + abs(a.c2 - b.c2) + abs(a.c3 - b.c3) AS BIGINT) AS distance,
    row_number() OVER (PARTITION BY a.vertex ORDER BY abs(a.c0 - b.c0) + abs(a.c1 - b.c1) + abs(a.c2 - b.c2) + abs(a.c3 - b.c3), b.vertex) AS r FROM {_dense_sql("road")} a CROSS JOIN {_dense_sql("part")} b) m WHERE r = 1""",
)
add(
    "relabel_bfs",
    lambda s, d: graphs.breadth_first(BUILD["road"](s, d)),
    # the rings of a nation join all its customers, so its least customer is the root
    f"""WITH RECURSIVE e AS ({EDGES["road"]}), n AS (SELECT src AS v, dst AS u FROM e UNION ALL SELECT dst, src FROM e),
    r AS (SELECT c_custkey AS v, c_custkey AS root, 0 AS d FROM (SELECT min(c_custkey) AS c_custkey FROM customer GROUP BY c_nationkey) q
    UNION SELECT n.u, r.root, r.d + 1 FROM r JOIN n ON n.v = r.v WHERE r.d < 40), l AS (SELECT v, root, min(d) AS d FROM r WHERE v IN (SELECT v FROM n) GROUP BY ALL)
    SELECT v AS vertex, root, CAST(d AS BIGINT) AS level, row_number() OVER (PARTITION BY root ORDER BY d, v) - 1 AS label FROM l""",
)
add("relabel_degree", lambda s, d: graphs.degree_rank(BUILD["part"](s, d)), _NEIGHBOURS.format(EDGES["part"]) + " SELECT v AS vertex, deg AS degree, row_number() OVER (ORDER BY deg DESC, v) - 1 AS label FROM d")


_ENUMERATED: dict[tuple, tuple] = {}


#: moments for which the credits of the experiments are kept apart: series of 5, 10 and 20 snapshots
PARTS = 20


def enumerated(spark, sf_dir, graph, k=5, how="rank", by="part"):
    """(credits over labels, number of vertices) of a graph: enumerated once in a session, as several experiments look at the same vectors.

    Credits are told by ``part`` of the series, by ``root``, or by a number of streams that share the roots.
    """
    key = (spark.sparkContext.applicationId, sf_dir, graph, k, how, by)
    if key not in _ENUMERATED:
        edges = materialise(relabel.relabelled(BUILD[graph](spark, sf_dir), how), "edges")
        n = relabel.vertices(edges).count()
        class_of = graphs.parts_of(PARTS, n) if by == "part" else None if by == "root" else lambda roots: roots % by
        _ENUMERATED[key] = (materialise(graphs.credits(edges, k, class_of), "credits"), n)
    return _ENUMERATED[key]


def gdv_chunks(spark, sf_dir, graph, n, size, k=5, how="rank", streams=1):
    by = "part" if streams == 1 and PARTS % n == 0 else "root"
    found, n_vertices = enumerated(spark, sf_dir, graph, k, how, by)
    return graphs.buffers(graphs.cells_of(found, n, n_vertices, streams), n, n_vertices, size, streams)


def _stored(spark, sf_dir, graph, series, name, k, how):
    """name, method, full, stored, n_entries after the first snapshot of each series, from the changed chunks; the others are counted, not made.

    ``series`` gives snapshots and chunk size by the value of ``name``.  All of them are labelled in one pass, each as a stream.
    """
    named = {str(key): own for key, own in series.items()}
    if how == "greedy":  # no other experiment looks at these vectors: they go to their chunks packed, and nothing is kept
        edges = materialise(relabel.relabelled(BUILD[graph](spark, sf_dir), how), "edges")
        n_vertices = relabel.vertices(edges).count()
        found, rows = graphs.packed_credits(edges, named, n_vertices, k), None
        changed, counts = graphs.packed_counts(found, named, n_vertices)
        release(found)
    else:
        found, n_vertices = enumerated(spark, sf_dir, graph, k, how)
        moving = materialise(graphs.changed_leaves(found, named, n_vertices), "moving")
        rows = materialise(classify.label_changed(moving), "labels")
        release(moving)
        changed, counts = classify.label_mix(rows), regions.counted(rows)
    n_bytes = 4 * 73 * n_vertices
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long")).alias(c)
    every = spark.createDataFrame([(str(key), s, -(-n_bytes // size)) for key, (n, size) in series.items() for s in range(n)], "stream_id string, snap_id int, n_chunks long")
    mix = every.join(changed.withColumnRenamed("n_chunks", "n_moving").drop("n_bytes", "n_fixed"), ["stream_id", "snap_id"], "left").select(
        "stream_id", "snap_id", *(zero(c) for c in ("n_first", "n_shift", "n_spatial", "n_temporal", "first_bytes", "changed_bytes")),
        "n_chunks", F.lit(n_bytes).cast("long").alias("n_bytes"), (F.col("n_chunks") - F.coalesce("n_moving", F.lit(0))).cast("long").alias("n_fixed"),
    )
    mix = materialise(mix, "mix")  # a row for each snapshot, read by each method
    out = None
    for m in lineage.METHODS:
        own = lineage.manifest(rows, m, mix=mix, counts=counts).filter("snap_id > 0").groupBy(F.col("stream_id").cast("long").alias(name), "method").agg(
            F.sum("bytes_full").cast("long").alias("full"), F.sum("bytes_total").cast("long").alias("stored"), F.sum("n_entries").cast("long").alias("n_entries")
        )
        out = own if out is None else out.unionByName(own)
    return out


SIZES = (32, 64, 128, 256, 512)


def gdv_sweep(spark, sf_dir, graph, n=10, sizes=SIZES, k=5, how="rank"):
    """chunk_size, method, full, stored, n_entries: what every method stores of the vectors after the first snapshot, by chunk size."""
    return _stored(spark, sf_dir, graph, {size: (n, size) for size in sizes}, "chunk_size", k, how)


def gdv_frequency(spark, sf_dir, graph, counts=(5, 10, 20), size=64, k=5, how="rank"):
    """n_snaps, method, full, stored, n_entries of series of 5, 10 and 20 snapshots, without the first one."""
    return _stored(spark, sf_dir, graph, {n: (n, size) for n in counts}, "n_snaps", k, how)


def gdv_codecs(spark, sf_dir, graph, counts=(5, 10, 20), k=5, how="rank"):
    """n_snaps, codec, full, stored: the same series with every snapshot compressed on its own."""
    found, n_vertices = enumerated(spark, sf_dir, graph, k, how)
    cell = F.col("vertex") * 73 + F.col("orbit")
    told = None
    for n in counts:
        own = found.select(F.lit(n).alias("n_snaps"), F.floor(F.col("root") * n / n_vertices).cast("int").alias("snap_id"), cell.alias("cell"), "n")
        told = own if told is None else told.unionByName(own)
    return packing.counter_codec_sizes(told, 73 * n_vertices, counts)


def gdv_throughput(spark, sf_dir, graph, n=10, size=64, how="rank", methods=("full", "bitmap", "flat", "tree", "codec:zstd")):
    """method, bytes, seconds and MB per second of making and copying the deltas of a graph's vectors."""
    found, n_vertices = enumerated(spark, sf_dir, graph, 5, how, "part" if PARTS % n == 0 else "root")
    chunks = materialise(graphs.counter_chunks(found, n, n_vertices, size), "gdv-chunks")
    return packing.throughput(lambda c: classify.classify(chunking.leaves(c)), chunks, methods, graphs.counter_piece)


PROCESSES = (1, 2, 4, 8, 16, 32, 64)


def scaling_sizes(spark, sf_dir, graph="knn", processes=PROCESSES, n=10, size=256, k=4):
    """processes, method, full, stored: all bytes of the first ten snapshots of P processes that share the roots of one graph."""
    out = None
    for p in processes:
        rows = materialise(classify.classify(chunking.leaves(gdv_chunks(spark, sf_dir, graph, n, size, k, streams=p))), "labels")
        for m in ("full", "tree"):
            own = lineage.total_size(lineage.manifest(rows, m)).select(F.lit(p).cast("long").alias("processes"), "method", "full", "stored")
            out = own if out is None else out.unionByName(own)
    return out


def _ranked(graph):
    """The edges of a graph over the ranks of its vertices."""
    return f"""SELECT x.r AS src, y.r AS dst FROM (WITH ed AS MATERIALIZED ({EDGES[graph]}), rk AS (SELECT v, row_number() OVER (ORDER BY v) - 1 AS r FROM (SELECT src AS v FROM ed UNION SELECT dst FROM ed) q)
    SELECT ed.src, ed.dst, a.r AS ra, b.r AS rb FROM ed JOIN rk a ON a.v = ed.src JOIN rk b ON b.v = ed.dst) z, LATERAL (SELECT z.ra AS r) x, LATERAL (SELECT z.rb AS r) y"""


def _credits_sql(edges, k):
    """WITH clause that ends with cr: root, vertex, orbit, n.  Orbits of five vertices are looked up by the bits of the set's edges."""
    body = _NEIGHBOURS.format(edges).replace("e AS (", "e AS MATERIALIZED (", 1) + _K4.partition("SELECT w AS vertex")[0].replace("s4 AS (", "s4 AS MATERIALIZED (", 1)
    body = body.rstrip().rstrip(",")
    four = f"SELECT vs[1] AS root, w AS vertex, orbit, count(*) AS n FROM h JOIN (VALUES {_ORBITS}) o(k, m, top, own, orbit) ON o.k = len(vs) AND o.m = h.m AND o.top = h.top AND o.own = h.own GROUP BY ALL"
    if k == 4:
        return body + f", cr AS MATERIALIZED ({four})"
    pairs = ", ".join(f"({1 << i}, {a + 1}, {b + 1})" for i, (a, b) in enumerate(combinations(range(5), 2)))
    table = ", ".join(str(t) for t in graphs.orbit_table(5))
    return body + f""", s5 AS MATERIALIZED (SELECT DISTINCT list_sort(list_append(vs, n.u)) AS vs FROM s4, unnest(vs) t(w) JOIN n ON n.v = w WHERE NOT list_contains(vs, n.u)),
    pr AS (SELECT s.vs, p.bit, s.vs[p.i] AS src, s.vs[p.j] AS dst FROM s5 s, (VALUES {pairs}) p(bit, i, j)),
    m5 AS (SELECT vs, CAST(sum(bit) AS BIGINT) AS mask FROM pr JOIN e ON e.src = pr.src AND e.dst = pr.dst GROUP BY vs),
    cr AS MATERIALIZED ({four} UNION ALL SELECT vs[1], vs[place + 1], orbit, count(*) FROM m5 JOIN (VALUES {table}) o(mask, place, orbit) USING (mask) GROUP BY ALL)"""


def _cells_sql(name, n, streams=1):
    """A CTE of the counts that are not zero, for a series of n snapshots."""
    return f"""{name} AS MATERIALIZED (SELECT cr.root % {streams} AS stream, s.k AS snap_id, cr.vertex * 73 + cr.orbit AS cell, CAST(sum(n) AS BIGINT) AS n FROM cr, vn, (SELECT unnest(range({n})) AS k) s
    WHERE s.k >= floor((cr.root // {streams}) * {n} / ceil((vn.v - cr.root % {streams}) / {float(streams)})) GROUP BY ALL)"""


def _image_of(cells, n, size, streams=1):
    c = size // 4
    return f"""SELECT concat('gdv', g.stream) AS stream_id, g.snap_id, g.pos, coalesce(x.content, '') AS content, least({size}, 292 * g.v - g.pos * {size}) AS n_bytes FROM
    (SELECT vn.v, p.pos, s.snap_id, t.stream FROM vn, unnest(range(CAST(ceil(292.0 * vn.v / {size}) AS BIGINT))) p(pos), unnest(range({n})) s(snap_id), unnest(range({streams})) t(stream)) g LEFT JOIN
    (SELECT stream, snap_id, cell // {c} AS pos, string_agg(cell % {c} || ':' || n, ',' ORDER BY cell) AS content FROM {cells} GROUP BY ALL) x USING (stream, snap_id, pos)"""


def _vectors_sql(graph, k, series, streams=(1,)):
    """WITH clause that ends with the cells of every series: c<n> or, for many streams, c<n>_<streams>."""
    parts = ", ".join(_cells_sql(f"c{n}_{p}", n, p) for n in series for p in streams)
    return _credits_sql(_ranked(graph), k) + ", vn AS (SELECT count(DISTINCT vertex) AS v FROM cr), " + parts


def _stored_sql(head, name, images, where="snap_id > 0"):
    parts = [
        f"SELECT * FROM ({all_methods_sql(image)} SELECT CAST({key} AS BIGINT) AS {name}, method, CAST(sum(bytes_full) AS BIGINT) AS \"full\", CAST(sum(bytes_total) AS BIGINT) AS stored, "
        f"CAST(sum(n_entries) AS BIGINT) AS n_entries FROM man WHERE {where} GROUP BY method)"
        for key, image in images.items()
    ]
    return head + " " + " UNION ALL ".join(parts)


GRAPHS = ("race", "mesh", "road", "part")
for _name in GRAPHS:
    add(f"gdv_k5_{_name}", lambda s, d, g=_name: graphs.gdv(materialise(relabel.relabelled(BUILD[g](s, d)), "edges"), 5),
        _credits_sql(_ranked(_name), 5) + " SELECT vertex, CAST(orbit AS INT) AS orbit, CAST(sum(n) AS BIGINT) AS n FROM cr GROUP BY ALL")
    add(f"gdv_sweep_{_name}", lambda s, d, g=_name: gdv_sweep(s, d, g), _stored_sql(_vectors_sql(_name, 5, (10,)), "chunk_size", {z: _image_of("c10_1", 10, z) for z in SIZES}))
    add(f"gdv_frequency_{_name}", lambda s, d, g=_name: gdv_frequency(s, d, g), _stored_sql(_vectors_sql(_name, 5, (5, 10, 20)), "n_snaps", {n: _image_of(f"c{n}_1", n, 64) for n in (5, 10, 20)}))
    add(f"gdv_codecs_{_name}", lambda s, d, g=_name: gdv_codecs(s, d, g))
    add(f"gdv_sweep_greedy_{_name}", lambda s, d, g=_name: gdv_sweep(s, d, g, sizes=(32, 64, 128), how="greedy"))
add("gdv_throughput_race", lambda s, d: gdv_throughput(s, d, "race"))
add("gdv_reduced", lambda s, d: graphs.reduced(enumerated(s, d, "road", by=8)[0], 8), _credits_sql(_ranked("road"), 5) + " SELECT vertex, CAST(orbit AS INT) AS orbit, CAST(sum(n) AS BIGINT) AS n FROM cr GROUP BY ALL")
add(
    "scaling_sizes",
    scaling_sizes,
    "SELECT processes, method, \"full\", stored FROM (" + _stored_sql(_vectors_sql("knn", 4, (10,), PROCESSES), "processes", {p: _image_of(f"c10_{p}", 10, 256, p) for p in PROCESSES}, "snap_id < 10") + ") z WHERE method IN ('full', 'tree')",
)
for _how in ("rank", "degree", "greedy"):
    add(
        f"relabel_gap_{_how}",
        lambda s, d, h=_how: relabel.edge_gap(relabel.relabelled(BUILD["part"](s, d), h)),
        None if _how == "greedy" else _NEIGHBOURS.format(EDGES["part"]) + ", l AS (SELECT v, row_number() OVER (ORDER BY " + ("v" if _how == "rank" else "deg DESC, v") + ") AS l FROM d) SELECT count(*) AS n_edges, round(avg(abs(x.l - y.l)), 6) AS mean_gap FROM e JOIN l x ON x.v = e.src JOIN l y ON y.v = e.dst",
    )
add("relabel_greedy", lambda s, d: relabel.greedy(BUILD["road"](s, d)))
add(
    "orbit_zeros",
    lambda s, d: enumerated(s, d, "race")[0].groupBy("vertex", "orbit").agg(F.sum("n").alias("n")).agg(F.countDistinct("orbit").alias("n_orbits"), F.round(1 - F.count("*") / (73 * F.countDistinct("vertex")), 6).alias("zero_share")),
    _credits_sql(_ranked("race"), 5) + ", v AS (SELECT vertex, orbit FROM cr GROUP BY ALL) SELECT count(DISTINCT orbit) AS n_orbits, round(1 - count(*) / (73 * count(DISTINCT vertex)), 6) AS zero_share FROM v",
)

# Time windows in batch form and a stream that must agree ------------------------------------------------------------
_COUNT = "count(*) AS n_events, CAST(sum(round(value * 100)) AS BIGINT) AS cents"
add("tumbling_counters", lambda s, d: capture.tumbling(table(s, d, "events")), f"SELECT date_trunc('day', ts) AS start, event_type, {_COUNT} FROM events GROUP BY 1, 2")
add(
    "sliding_counters",
    lambda s, d: capture.sliding(table(s, d, "events")),
    f"SELECT date_trunc('day', ts) - to_days(k::INT) AS start, event_type, {_COUNT} FROM events, (VALUES (0), (1)) t(k) GROUP BY 1, 2",
)
add(
    "session_counters",
    lambda s, d: capture.sessions(table(s, d, "events")),
    """WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    h AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM g)
    SELECT user_id, min(ts) AS start, count(*) AS n_events FROM h GROUP BY user_id, s""",
)
add("stream_counters", capture.streamed_counters, f"SELECT date_trunc('day', ts) AS start, event_type, {_COUNT} FROM events GROUP BY 1, 2")


def stream_record(spark, sf_dir):
    chunks = chunks_of(spark, sf_dir, "events")
    return capture.streamed_record(chunks, n_snaps(chunks))


add(
    "stream_record_first",
    stream_record,
    f"""SELECT stream_id, md5(content) AS digest, CAST(min(snap_id) AS BIGINT) AS snap_id, CAST(arg_min(pos, {{'s': snap_id, 'p': pos}}) AS BIGINT) AS pos
    FROM ({WORK["events"].duck()}) i GROUP BY 1, 2""",
)
add("stream_deliveries", capture.deduplicated_counts, "SELECT event_type, count(*) AS n_events FROM events GROUP BY 1")
