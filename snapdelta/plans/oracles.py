"""The same results in DuckDB SQL, by the hashed tree instead of runs: an independent check of the engine."""

from __future__ import annotations

BIG = 10_000_000_000


def labels(image: str, first_snapshot: str = "dedup", scope: str = "stream") -> str:
    """WITH clause: img, lv (leaves), lab (labels and origins)."""
    key = "f.stream_id = o.stream_id AND f.digest = o.digest" if scope == "stream" else "f.digest = o.digest"
    part = "stream_id, digest" if scope == "stream" else "digest"
    whole = "f.snap_id = 0 OR " if first_snapshot == "full" else ""
    return f"""WITH RECURSIVE img AS ({image}),
    lv AS (SELECT stream_id, CAST(snap_id AS BIGINT) AS snap_id, CAST(pos AS BIGINT) AS pos, CAST(n_bytes AS BIGINT) AS n_bytes, md5(content) AS digest FROM img),
    f AS (SELECT *, coalesce(lag(snap_id) OVER w = snap_id - 1 AND lag(digest) OVER w = digest, false) AS fixed FROM lv
          WINDOW w AS (PARTITION BY stream_id, pos ORDER BY snap_id)),
    o AS (SELECT {part}, min({{'s': snap_id, 'm': stream_id, 'p': pos}}) AS og FROM f WHERE NOT fixed GROUP BY ALL),
    lab AS (SELECT f.stream_id, f.snap_id, f.pos, f.n_bytes, f.digest, CASE WHEN f.fixed THEN 'FIXED' WHEN {whole}(o.og.s = f.snap_id AND o.og.p = f.pos AND o.og.m = f.stream_id) THEN 'FIRST' ELSE 'SHIFT' END AS label,
            o.og.s AS os, o.og.p AS op FROM f LEFT JOIN o ON {key})"""


def whole(image: str, share: float = 0.9) -> str:
    """WITH clause as ``labels``, with snapshots kept whole of which the share changed."""
    head = labels(image)
    marks, rest = head.split("    o AS (", 1)
    marks += f"""    m AS (SELECT stream_id, snap_id, CASE WHEN count(*) FILTER (NOT fixed) / count(*) >= {share} THEN 'full' ELSE 'tree' END AS method FROM f GROUP BY ALL),
    g AS (SELECT f.*, m.method FROM f JOIN m USING (stream_id, snap_id)),
    o AS ("""
    rest = rest.replace("FROM f WHERE NOT fixed", "FROM g WHERE method = 'full' OR NOT fixed").replace("FROM f LEFT JOIN", "FROM g AS f LEFT JOIN")
    return marks + rest.replace("CASE WHEN f.fixed", "CASE WHEN f.method = 'full' THEN 'FIRST' WHEN f.fixed").replace("SELECT f.stream_id", "SELECT f.method, f.stream_id")


def tree(image: str, stages: str = "two", register: str = "first", first_snapshot: str = "dedup") -> str:
    """WITH clause that ends with reg: the regions."""
    one = "AND (n.lvl = 0 OR r.src // %d < n.snap_id)" % BIG if stages == "one" else ""
    source = f"min(CASE WHEN label = 'FIRST' THEN snap_id * {BIG} + idx END) AS src, min(snap_id * {BIG} + idx) AS any_src"
    pick = f"CASE WHEN r.src // {BIG} <= n.snap_id THEN r.src WHEN r.any_src // {BIG} < n.snap_id THEN r.any_src END" if register != "first" else "r.src"
    return labels(image, first_snapshot) + f""",
    nodes AS (SELECT stream_id, snap_id, 0 AS lvl, pos AS idx, digest, label FROM lab WHERE label <> 'FIXED'
        UNION ALL SELECT stream_id, snap_id, lvl + 1, idx // 2, md5(concat('N', min_by(digest, idx), max_by(digest, idx))), min(label) FROM nodes
        GROUP BY stream_id, snap_id, lvl, idx // 2 HAVING count(*) = 2 AND min(label) = max(label)),
    rec AS (SELECT stream_id, lvl, digest, {source} FROM nodes GROUP BY ALL),
    mv AS (SELECT n.stream_id, n.snap_id, n.lvl, n.idx, {pick} AS src FROM nodes n JOIN rec r USING (stream_id, lvl, digest)
        WHERE n.label = 'SHIFT' AND {pick} IS NOT NULL AND ({pick}) // {BIG} <= n.snap_id {one}),
    fi AS (SELECT * FROM nodes WHERE label = 'FIRST'),
    reg AS (SELECT 'FIRST' AS kind, stream_id, snap_id, lvl, idx, CAST(NULL AS BIGINT) AS src FROM fi a WHERE NOT EXISTS (SELECT 1 FROM fi b
        WHERE b.stream_id = a.stream_id AND b.snap_id = a.snap_id AND b.lvl = a.lvl + 1 AND b.idx = a.idx // 2)
        UNION ALL SELECT 'SHIFT', stream_id, snap_id, lvl, idx, src FROM mv a WHERE NOT EXISTS (SELECT 1 FROM mv b
        WHERE b.stream_id = a.stream_id AND b.snap_id = a.snap_id AND b.lvl = a.lvl + 1 AND b.idx = a.idx // 2))"""


def regions(image: str, **options: str) -> str:
    return tree(image, **options) + f""" SELECT stream_id, CAST(snap_id AS BIGINT) AS snap_id, kind, CAST(lvl AS BIGINT) AS level, CAST(idx AS BIGINT) AS idx,
    CAST(idx * (1::BIGINT << lvl) AS BIGINT) AS first_pos, CAST(src // {BIG} AS BIGINT) AS src_snap, CAST((src % {BIG}) * (1::BIGINT << lvl) AS BIGINT) AS src_pos FROM reg"""


MIX = """mix AS (SELECT stream_id, snap_id, count(*) AS n_chunks, count(*) FILTER (label = 'FIXED') AS n_fixed, count(*) FILTER (label = 'FIRST') AS n_first,
    count(*) FILTER (label = 'SHIFT') AS n_shift, sum(n_bytes) AS n_bytes, coalesce(sum(n_bytes) FILTER (label = 'FIRST'), 0) AS first_bytes,
    coalesce(sum(n_bytes) FILTER (label <> 'FIXED'), 0) AS changed_bytes FROM lab GROUP BY ALL)"""


def manifest_cte(image: str, method: str) -> str:
    """WITH clause that ends with man: the manifest of one method."""
    head = (tree(image) if method == "tree" else labels(image)) + ", " + MIX
    source, n, meta, payload = {
        "full": ("mix", "n_chunks", "0", "n_bytes"),
        "bitmap": ("mix", "n_chunks - n_fixed", "CASE WHEN mix.snap_id = 0 THEN 0 ELSE (n_chunks + 7) // 8 END", "CASE WHEN mix.snap_id = 0 THEN n_bytes ELSE changed_bytes END"),
        "flat": ("mix", "n_first + n_shift", "4 * n_first + 12 * n_shift", "first_bytes"),
        "tree": (
            "mix LEFT JOIN (SELECT stream_id, snap_id, count(*) AS n_e, sum(CASE WHEN kind = 'FIRST' THEN 4 ELSE 12 END) AS b_m FROM reg GROUP BY ALL) e USING (stream_id, snap_id)",
            "coalesce(n_e, 0)", "coalesce(b_m, 0)", "first_bytes",
        ),
    }[method]
    return head + f""", man AS (SELECT '{method}' AS method, stream_id, CAST(mix.snap_id AS BIGINT) AS snap_id, n_chunks, n_fixed, n_first, n_shift, CAST({n} AS BIGINT) AS n_entries,
    CAST(n_bytes AS BIGINT) AS bytes_full, CAST({payload} AS BIGINT) AS bytes_payload, CAST({meta} AS BIGINT) AS bytes_meta, CAST({payload} + {meta} + 32 AS BIGINT) AS bytes_total FROM {source})"""


def manifest(image: str, method: str) -> str:
    return manifest_cte(image, method) + " SELECT * FROM man"
