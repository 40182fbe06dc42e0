"""Snapshot series over the given tables, as plain SQL that Spark and DuckDB both run.

Each workload yields (stream_id, snap_id, pos, content, n_bytes): the chunks of every snapshot.  Tables with a place for every row are
passed in numbered (Spark numbers them in two steps, see ``operators.order``); ``{EXPLODE n}`` stands for one row per number below n.
"""

from __future__ import annotations

import datetime
import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.operators.order import numbered, running
from snapdelta.scratch import materialise


def cuts(start: str, days: int, n: int) -> str:
    """A VALUES list (snap_id, cut) of dates."""
    day = datetime.date.fromisoformat(start)
    return ", ".join(f"({k}, DATE '{day + datetime.timedelta(days=days * k)}')" for k in range(n))


def moments(start: str, hours: int, n: int) -> str:
    """A VALUES list (snap_id, cut) of times, the first cut one step after the start; ``{{TIME}}`` is the type without a zone."""
    begin = datetime.datetime.fromisoformat(start)
    return ", ".join(f"({k}, {{TIME}} '{begin + datetime.timedelta(hours=hours * (k + 1))}')" for k in range(n))


def numbers(n: int) -> str:
    return ", ".join(f"({k})" for k in range(n))


#: places where the two engines spell things differently: Spark, DuckDB
DIALECT = {
    "ONE": ("0", "1"),
    "THOUSAND": ("CAST(1000 AS FLOAT)", "1000"),  # a float times an integer is a float in DuckDB, and a double in ANSI Spark
    "TIME": ("TIMESTAMP_NTZ", "TIMESTAMP"),
    "JOINED": ("CAST(listagg(t.text, '\n') WITHIN GROUP (ORDER BY t.turn) AS BINARY)", "hex(string_agg(t.text, chr(10) ORDER BY t.turn))"),
    "BYTES": ("listagg(b, '') WITHIN GROUP (ORDER BY place)", "string_agg(b, '' ORDER BY place)"),
}



def spell(text: str, spark: bool) -> str:
    """Buffers ``h`` and their chunks: bytes in Spark, where a slice costs its own length at any offset; hex text in DuckDB.

    ``{RAW e}`` is the buffer of a string, ``{COUNT z}`` the number of its chunks of z bytes, ``{CUT z}`` the hex text of chunk k.
    """
    unit = 1 if spark else 2
    piece = lambda m: f"substring(h, CAST(k * {unit * int(m[1])} + 1 AS INT), {unit * int(m[1])})"
    text = re.sub(r"\{RAW ([^}]*)\}", r"CAST(\1 AS BINARY)" if spark else r"hex(\1)", text)
    text = re.sub(r"\{CUT (\d+)\}", lambda m: f"hex({piece(m)})" if spark else piece(m), text)
    return re.sub(r"\{COUNT (\d+)\}", lambda m: f"ceil(length(h) / {float(unit * int(m[1]))})", text)


@dataclass(frozen=True)
class Laid:
    """Rows of a table laid end to end: ``base`` is the sum of ``amount`` over the rows before, within the groups ``by`` of ``columns``."""

    amount: str
    columns: str = ""
    by: tuple[str, ...] = ()


@dataclass(frozen=True)
class Workload:
    """SQL over ``tables``; a table named with a key is numbered by it (column ``pos``, from 0).

    ``projections`` take distinct rows of some columns first (``counted`` ones with their number, ``n``); ``laid`` adds ``base``.
    """

    sql: str
    tables: dict[str, tuple[str, str | None]]
    projections: dict[str, str] = field(default_factory=dict)
    counted: dict[str, str] = field(default_factory=dict)
    laid: dict[str, Laid] = field(default_factory=dict)

    def spark(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        frames = {name: self._frame(spark.read.parquet(f"{sf_dir}/{table}.parquet"), name, key) for name, (table, key) in self.tables.items()}
        text = re.sub(
            r"\{EXPLODE ([^}]*)\}", r"LATERAL VIEW explode(CASE WHEN \1 > 0 THEN sequence(0L, CAST(\1 AS BIGINT) - 1) END) ex AS k", spell(self.sql, True)
        )
        for name, (own, _) in DIALECT.items():
            text = text.replace("{" + name + "}", own)
        return spark.sql(text, **frames).select("stream_id", F.col("snap_id").cast("int").alias("snap_id"), F.col("pos").cast("long").alias("pos"), "content", F.col("n_bytes").cast("long").alias("n_bytes"))

    def _frame(self, df: DataFrame, name: str, key: str | None) -> DataFrame:
        """The table with its numbers.  Places are worked out on keys and lengths alone and joined to the rows by key."""
        if name in self.projections:
            df = df.selectExpr(*self.projections[name].split("; ")).distinct()
        if name in self.counted:
            df = df.groupBy(self.counted[name]).agg(F.count("*").alias("n"))
        if not key:
            return df
        at = self.laid.get(name)
        narrow = df.select(key, *([F.expr(at.amount).cast("long").alias("__amount")] if at else []))
        narrow = numbered(narrow, key)
        if at:
            narrow = narrow.selectExpr("*", *filter(None, at.columns.split("; ")))
            narrow = running(materialise(narrow, "numbered"), "pos", F.col("__amount"), "base", at.by).drop("__amount")
        return df.join(materialise(narrow, "places"), key)

    def duck(self) -> str:
        text = re.sub(r"\{EXPLODE ([^}]*)\}", r", unnest(range(CAST(\1 AS BIGINT))) ex(k)", spell(self.sql, False))
        for name, (_, own) in DIALECT.items():
            text = text.replace("{" + name + "}", own)
        for name, (table, key) in self.tables.items():
            base = table
            if name in self.projections:
                base = f"(SELECT DISTINCT {self.projections[name].replace('; ', ', ')} FROM {table})"
            if name in self.counted:
                base = f"(SELECT {self.counted[name]}, count(*) AS n FROM {table} GROUP BY 1)"
            where = f"(SELECT *, row_number() OVER (ORDER BY {key}) - 1 AS pos FROM {base})" if key else base
            if name in self.laid:
                at = self.laid[name]
                more = "".join(f", {c}" for c in at.columns.split("; ") if c)
                amount = at.amount.replace("octet_length(", "strlen(")
                group = f"PARTITION BY {', '.join(at.by)} " if at.by else ""
                where = f"(SELECT *, CAST(sum({amount}) OVER ({group}ORDER BY pos ROWS UNBOUNDED PRECEDING) - {amount} AS BIGINT) AS base FROM (SELECT *{more} FROM {where}))"
            text = text.replace("{" + name + "}", where)
        return text


def orders_slots(n: int = 10, days: int = 240, start: str = "1995-01-01") -> Workload:
    """Order book: one 64-byte slot per order, zero before its date; the status changes when the last line ships."""
    return Workload(
        f"""SELECT 'orders' AS stream_id, c.snap_id, o.pos, CASE WHEN CAST(o.o_orderdate AS DATE) <= c.cut THEN
            concat(lpad(CAST(o.o_orderkey AS STRING), 12, '0'), lpad(CAST(o.o_custkey AS STRING), 10, '0'),
            CASE WHEN l.last_ship <= c.cut THEN 'F' ELSE 'O' END, lpad(CAST(CAST(round(o.o_totalprice * 100) AS BIGINT) AS STRING), 12, '0'),
            CAST(CAST(o.o_orderdate AS DATE) AS STRING), rpad(o.o_orderpriority, 15, ' '), '    ') ELSE repeat('0', 64) END AS content, 64 AS n_bytes
            FROM {{orders}} o LEFT JOIN (SELECT l_orderkey, CAST(max(l_shipdate) AS DATE) AS last_ship FROM {{lineitem}} GROUP BY l_orderkey) l
            ON l.l_orderkey = o.o_orderkey CROSS JOIN (VALUES {cuts(start, days, n)}) c(snap_id, cut)""",
        {"orders": ("orders", "o_orderkey"), "lineitem": ("lineitem", None)},
    )


def orders_dense(n: int = 10, days: int = 240, start: str = "1995-01-01") -> Workload:
    """Only visible orders, in key order: an insertion moves every later slot.  One stream per block of 1,000 keys keeps ranks local."""
    return Workload(
        f"""SELECT concat('block', CAST(b AS STRING)) AS stream_id, snap_id, row_number() OVER (PARTITION BY b, snap_id ORDER BY o_orderkey) - 1 AS pos,
            concat(lpad(CAST(o_orderkey AS STRING), 12, '0'), lpad(CAST(o_custkey AS STRING), 10, '0'), rpad(o_orderstatus, 42, ' ')) AS content, 64 AS n_bytes
            FROM (SELECT o.*, CAST(floor(o.o_orderkey / 1000) AS BIGINT) AS b, c.snap_id FROM {{orders}} o
            CROSS JOIN (VALUES {cuts(start, days, n)}) c(snap_id, cut) WHERE CAST(o.o_orderdate AS DATE) <= c.cut) v""",
        {"orders": ("orders", None)},
    )


def event_counters(n: int = 8, hours: int = 1, start: str = "2024-01-01") -> Workload:
    """Counters: five per user, 8 characters each, up to each cut.  With hourly cuts few users change, with cuts some days apart all do."""
    kinds = ("view", "signup", "error", "click", "purchase")
    counter = ", ".join(f"lpad(CAST(sum(CASE WHEN e.event_type = '{k}' AND e.ts < c.cut THEN 1 ELSE 0 END) AS STRING), 8, '0')" for k in kinds)
    return Workload(
        f"""SELECT 'counters' AS stream_id, c.snap_id, u.pos, concat({counter}) AS content, 40 AS n_bytes FROM {{events}} e
            JOIN {{users}} u ON u.user_id = e.user_id CROSS JOIN (VALUES {moments(start, hours, n)}) c(snap_id, cut) GROUP BY u.pos, c.snap_id""",
        {"events": ("events", None), "users": ("events", "user_id")},
        {"users": "user_id"},
    )


def document_corpus(n: int = 5, size: int = 64, parts: int = 8) -> Workload:
    """Growing corpus in ``parts`` streams: documents by id end to end, each from a chunk of its own on, its bytes in hex and zero-padded."""
    return Workload(
        f"""SELECT concat('part', CAST(part AS STRING)) AS stream_id, snap_id, base + k AS pos,
            rpad({{CUT {size}}}, {2 * size}, '0') AS content, {size} AS n_bytes FROM
            (SELECT d.part, d.base, {{RAW d.text}} AS h, c.snap_id FROM {{documents}} d CROSS JOIN (SELECT count(*) AS n FROM {{everything}}) t
            CROSS JOIN (VALUES {numbers(n)}) c(snap_id) WHERE d.pos * {n} < t.n * (c.snap_id + 1)) v {{EXPLODE {{COUNT {size}}}}}""",
        {"documents": ("documents", "doc_id"), "everything": ("documents", None)},
        laid={"documents": Laid(f"CAST(ceil(octet_length(coalesce(text, '')) / {float(size)}) AS BIGINT)", f"pos % {parts} AS part", ("part",))},
    )


def pages_crawl(n: int = 4, size: int = 64) -> Workload:
    """Crawl: one stream per 32 pages, laid end to end; in every re-crawl each tenth page is edited, which moves those behind it."""
    return Workload(
        f"""SELECT concat('site', CAST(site AS STRING)) AS stream_id, snap_id, base + k AS pos, rpad({{CUT {size}}}, {2 * size}, '0') AS content, {size} AS n_bytes FROM
            (SELECT site, snap_id, h, CAST(sum({{COUNT {size}}}) OVER w - {{COUNT {size}}} AS BIGINT) AS base FROM
            (SELECT CAST(floor(p.pos / 32) AS BIGINT) AS site, p.pos AS place, c.snap_id,
            {{RAW CASE WHEN c.snap_id > 0 AND p.pos % 10 = c.snap_id THEN replace(p.html, '<p>', '<p>edited ') ELSE p.html END}} AS h
            FROM {{pages}} p CROSS JOIN (VALUES {numbers(n)}) c(snap_id)) b WINDOW w AS (PARTITION BY site, snap_id ORDER BY place ROWS UNBOUNDED PRECEDING)) v {{EXPLODE {{COUNT {size}}}}}""",
        {"pages": ("pages", "page_id")},
    )


def transcripts(size: int = 64) -> Workload:
    """Transcripts: one stream per conversation, one snapshot per turn it has, however many; buffers only grow."""
    return Workload(
        f"""SELECT concat('conv', CAST(conv_id AS STRING)) AS stream_id, snap_id, k AS pos, {{CUT {size}}} AS content,
            CAST(length({{CUT {size}}}) / 2 AS BIGINT) AS n_bytes FROM
            (SELECT t.conv_id, s.snap_id, {{JOINED}} AS h FROM {{conversations}} t JOIN {{turns}} s
            ON s.conv_id = t.conv_id AND t.turn <= s.snap_id GROUP BY t.conv_id, s.snap_id) x {{EXPLODE {{COUNT {size}}}}}""",
        {"conversations": ("conversations", None), "turns": ("conversations", None)},
        {"turns": "conv_id; turn AS snap_id"},
    )


def vectors(n: int = 5, change: str = "negated") -> Workload:
    """Matrix drift: 64 numbers in four chunks of 16, as text of 97 bytes; rows negated in turn, rotated by 64 places, or permuted in blocks of 32 rows."""
    row = {
        "negated": "v.pos",
        "rotated": "(v.pos + 64 * c.snap_id) % t.n",
        "swapped": "CASE WHEN v.pos < t.n - t.n % 64 AND c.snap_id % 2 = 1 THEN (CASE WHEN v.pos % 64 < 32 THEN v.pos + 32 ELSE v.pos - 32 END) ELSE v.pos END",
    }[change]
    sign = f"CASE WHEN c.snap_id > 0 AND v.vec_id % {n} = c.snap_id THEN '-' ELSE '+' END" if change == "negated" else "'+'"
    number = ", ".join(f"lpad(CAST(CAST(floor(v.embedding[{{AT}}{i}] * {{THOUSAND}}) AS BIGINT) AS STRING), 6, '_')" for i in range(16))
    part = " ".join(f"WHEN {q} THEN concat({number.replace('{AT}', f'{{ONE}} + {16 * q} + ')})" for q in range(4))
    return Workload(
        f"""SELECT 'vectors' AS stream_id, c.snap_id, ({row}) * 4 + q.q AS pos, concat({sign}, CASE q.q {part} END) AS content, 97 AS n_bytes
            FROM {{embeddings}} v CROSS JOIN (SELECT count(*) AS n FROM {{everyone}}) t CROSS JOIN (VALUES {numbers(n)}) c(snap_id)
            CROSS JOIN (VALUES (0), (1), (2), (3)) q(q)""",
        {"embeddings": ("embeddings", "vec_id"), "everyone": ("embeddings", None)},
    )


def label_plane(n: int = 5) -> Workload:
    """One byte per document, 32 to a chunk; a hundredth of them flips at each step."""
    flip = "CASE WHEN c.snap_id > 0 AND (d.doc_id * 7919) % 100 < c.snap_id AND v < 9 THEN 3 - v ELSE v END"
    return Workload(
        f"""SELECT 'labels' AS stream_id, snap_id, CAST(floor(place / 32) AS BIGINT) AS pos, {{BYTES}} AS content, count(*) AS n_bytes
            FROM (SELECT d.pos AS place, c.snap_id, CAST({flip} AS STRING) AS b FROM (SELECT x.pos, x.doc_id, CASE WHEN l.quality IS NULL THEN 9 ELSE l.quality * 2 + l.toxic END AS v
            FROM {{documents}} x LEFT JOIN {{labels}} l ON l.doc_id = x.doc_id) d CROSS JOIN (VALUES {numbers(n)}) c(snap_id)) w GROUP BY snap_id, CAST(floor(place / 32) AS BIGINT)""",
        {"documents": ("documents", "doc_id"), "labels": ("labels", None)},
        {"documents": "doc_id"},
    )


def facts(n: int = 7, layout: str = "row") -> Workload:
    """Fact rows by ship date, zero before it: one 64-byte chunk per row, or a stream per column with four rows to a chunk.

    Rows have no key: orders are laid end to end by their number of rows, within an order rows are placed by all their columns.
    """
    kinds = {"quantity": "l_quantity", "price": "l_extendedprice", "discount": "l_discount", "tax": "l_tax"}
    number = "lpad(CAST(CAST(round({} * 100) AS BIGINT) AS STRING), 16, '0')"
    shown = "CAST(r.l_shipdate AS DATE) <= c.cut"
    ranked = f"""(SELECT l.*, b.base, row_number() OVER (PARTITION BY l.l_orderkey ORDER BY l_shipdate, {", ".join(kinds.values())}, l_partkey, l_suppkey, l_linenumber) - 1 AS rn
            FROM {{lineitem}} l JOIN {{bases}} b ON b.l_orderkey = l.l_orderkey) r CROSS JOIN (VALUES {cuts("1993-01-01", 365, n)}) c(snap_id, cut)"""
    if layout == "row":
        content = ", ".join(number.format(f"r.{c}") for c in kinds.values())
        sql = f"""SELECT 'facts' AS stream_id, c.snap_id, r.base + r.rn AS pos, CASE WHEN {shown} THEN concat({content}) ELSE repeat('0', 64) END AS content, 64 AS n_bytes FROM {ranked}"""
    else:
        value = " ".join(f"WHEN '{k}' THEN r.{c}" for k, c in kinds.items())
        names = ", ".join(f"('{k}')" for k in kinds)
        sql = f"""SELECT name AS stream_id, snap_id, base + CAST(floor(place / 4) AS BIGINT) AS pos, rpad({{BYTES}}, 64, '0') AS content, 64 AS n_bytes FROM
            (SELECT k.name, c.snap_id, r.base, r.rn AS place, CASE WHEN {shown} THEN {number.format(f"(CASE k.name {value} END)")} ELSE repeat('0', 16) END AS b
            FROM {ranked} CROSS JOIN (VALUES {names}) k(name)) v GROUP BY name, snap_id, base, CAST(floor(place / 4) AS BIGINT)"""
    rows = "n" if layout == "row" else "CAST(ceil(n / 4.0) AS BIGINT)"
    return Workload(sql, {"lineitem": ("lineitem", None), "bases": ("lineitem", "l_orderkey")}, counted={"bases": "l_orderkey"}, laid={"bases": Laid(rows)})


def customers(n: int = 3, churn: bool = False, seed: str = "") -> Workload:
    """A dimension that never changes, or changes everywhere; ``seed`` goes into the first customer, for the run of another seed."""
    mark = "CAST(c.snap_id AS STRING)" if churn else "'0'"
    first = f"CASE WHEN t.pos = 0 THEN rpad('{seed}', 51, '#') ELSE rpad(t.c_mktsegment, 51, {mark}) END" if seed else f"rpad(t.c_mktsegment, 51, {mark})"
    return Workload(
        f"""SELECT 'customers' AS stream_id, c.snap_id, t.pos, concat(lpad(CAST(t.c_custkey AS STRING), 12, '0'), {first}, {mark}) AS content, 64 AS n_bytes
            FROM {{customer}} t CROSS JOIN (VALUES {numbers(n)}) c(snap_id)""",
        {"customer": ("customer", "c_custkey")},
    )


def turnover(n: int = 4) -> Workload:
    """A dimension in which each tenth row changes from snapshot to snapshot, and every row before snapshot 2."""
    return Workload(
        f"""SELECT 'customers' AS stream_id, c.snap_id, t.pos, concat(lpad(CAST(t.c_custkey AS STRING), 12, '0'), rpad(t.c_mktsegment, 51, CASE WHEN c.snap_id >= 2 THEN '2' ELSE '0' END),
            CASE WHEN t.pos % 10 = 0 THEN CAST(c.snap_id AS STRING) ELSE '0' END) AS content, 64 AS n_bytes FROM {{customer}} t CROSS JOIN (VALUES {numbers(n)}) c(snap_id)""",
        {"customer": ("customer", "c_custkey")},
    )


def cross_corpus(size: int = 64) -> Workload:
    """Benchmark items as snapshot 0 and documents as snapshot 1, laid end to end: passages found again are moved chunks only where they are aligned."""
    laid = Laid(f"CAST(ceil(octet_length(coalesce(text, '')) / {float(size)}) AS BIGINT)")
    return Workload(
        f"""SELECT 'cross' AS stream_id, snap_id, base + k AS pos, rpad({{CUT {size}}}, {2 * size}, '0') AS content, {size} AS n_bytes FROM
            (SELECT 0 AS snap_id, b.base, {{RAW b.text}} AS h FROM {{benchmark}} b UNION ALL
            SELECT 1 AS snap_id, d.base, {{RAW d.text}} AS h FROM {{documents}} d) v {{EXPLODE {{COUNT {size}}}}}""",
        {"benchmark": ("benchmark", "item_id"), "documents": ("documents", "doc_id")},
        laid={"benchmark": laid, "documents": laid},
    )


def example() -> Workload:
    """Eight chunks, two snapshots."""
    rows = ", ".join(f"('example', {s}, {p}, '{x}')" for s, text in enumerate(("abcdefgh", "IJKLeaIJ")) for p, x in enumerate(text))
    return Workload(f"SELECT stream_id, snap_id, pos, repeat(x, 64) AS content, 64 AS n_bytes FROM (VALUES {rows}) t(stream_id, snap_id, pos, x)", {})


def example_customers() -> Workload:
    """The example over customers, eight to a stream: four new chunks, one that stays, one moved from before and two moved within the snapshot."""
    kept = [(0, p, p, "+") for p in range(8)]
    rows = ", ".join(f"({s}, {p}, {place}, '{mark}')" for s, p, place, mark in [*kept, *((1, p, p, "-") for p in range(4)), (1, 4, 4, "+"), (1, 5, 0, "+"), (1, 6, 0, "-"), (1, 7, 1, "-")])
    return Workload(
        f"""SELECT concat('example', CAST(r.b AS STRING)) AS stream_id, m.snap_id, m.p AS pos, concat(m.mark, lpad(CAST(r.c_custkey AS STRING), 63, '0')) AS content, 64 AS n_bytes
            FROM (SELECT t.c_custkey, CAST(floor(t.pos / 8) AS BIGINT) AS b, t.pos % 8 AS place FROM {{customer}} t) r JOIN (VALUES {rows}) m(snap_id, p, place, mark) ON m.place = r.place""",
        {"customer": ("customer", "c_custkey")},
    )
