"""DuckDB text of the queries that SQL can express."""

from __future__ import annotations

from snapdelta.llm.chat import Template
from snapdelta.llm.rules import GAMMA, METRICS, MIN_CELL, SPREADS

_SAID = "</s>[INST] ok [/INST]"


def chat_sql() -> str:
    t = Template()
    counts = " + ".join(f"(length(x) - length(replace(x, '{c}', ''))) // {len(c)}" for c in (*t.controls, "\\"))
    safe = lambda column: f"(SELECT length(x) + {counts} FROM (SELECT {column} AS x) s)"
    marks = len(t.start) + len(t.says) + len(t.end)
    return f"""WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
    UNION ALL VALUES (-7, 0, 'user', '{_SAID}'), (-7, 1, 'assistant', '{_SAID}')),
    m AS (SELECT *, {marks} + {safe('role')} + {safe('text')} AS made, CASE role WHEN 'system' THEN 's' WHEN 'user' THEN 'u' WHEN 'assistant' THEN 'a' ELSE 'x' END AS r FROM c)
    SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
    CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
    sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
    CAST(sum(made) AS BIGINT) AS formatted_chars, regexp_full_match(string_agg(r, '' ORDER BY turn, role, text), 's?(ua)*u?') AS valid FROM m GROUP BY conv_id"""


_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

CONTAMINATION = f"""WITH d AS (SELECT doc_id, regexp_extract_all({_LOWER}, '[0-9a-z\\x{{80}}-\\x{{10FFFF}}]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all({_LOWER}, '[0-9a-z\\x{{80}}-\\x{{10FFFF}}]+') AS w FROM benchmark),
iw AS (SELECT DISTINCT item_id, least(len(w), 13) AS n, array_to_string(w[i + 1 : i + least(len(w), 13)], ' ') AS win FROM b, unnest(range(len(w) - least(len(w), 13) + 1)) t(i) WHERE len(w) > 0),
dw AS (SELECT doc_id, i, s.n, array_to_string(w[i + 1 : i + s.n], ' ') AS win FROM d, (SELECT DISTINCT n FROM iw) s, unnest(range(greatest(len(w) - s.n + 1, 0))) t(i)),
hit AS (SELECT doc_id, i, dw.n, item_id FROM dw JOIN iw USING (n, win)),
spot AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM (SELECT DISTINCT doc_id, i, n FROM hit) h) q GROUP BY doc_id),
named AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS items FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item_id FROM hit) h GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated FROM d LEFT JOIN spot USING (doc_id) LEFT JOIN named USING (doc_id)"""

NEAR = f"""WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all({_LOWER}, '[^ \\t\\n\\x0b\\f\\r]+') AS w FROM documents),
sh AS (SELECT DISTINCT doc_id, array_to_string(w[i + 1 : i + least(len(w), 4)], ' ') AS s, len(w) < 4 AS short FROM d, unnest(range(len(w) - least(len(w), 4) + 1)) t(i) WHERE len(w) > 0),
sz AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
pairs AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.short = b.short AND a.doc_id <> b.doc_id GROUP BY ALL),
link AS (SELECT x, y FROM pairs JOIN sz p ON p.doc_id = x JOIN sz q ON q.doc_id = y WHERE 100 * c >= 80 * (p.n + q.n - c)),
reach AS (SELECT x, y FROM link UNION SELECT r.x, l.y FROM reach r JOIN link l ON r.y = l.x),
least_of AS (SELECT x AS doc_id, min(y) AS m FROM reach GROUP BY x)
SELECT doc_id, coalesce(n, 0) AS n_shingles, least(doc_id, coalesce(m, doc_id)) AS component_id, doc_id <= coalesce(m, doc_id) AS kept FROM d LEFT JOIN sz USING (doc_id) LEFT JOIN least_of USING (doc_id)"""



def rules_sql() -> str:
    """Base counts, sketches, limits and verdicts."""
    word = "[^ \\t\\n\\x0b\\f\\r]+"
    scaled = "CAST(floor({m} * 1000) AS BIGINT)"
    bucket = f"CASE WHEN {scaled} < 1 THEN 0 ELSE 1 + CAST(floor(ln({scaled}) / ln({GAMMA}) + 1e-9) AS BIGINT) END"
    stacked = " UNION ALL ".join(f"SELECT lang, source, '{m}' AS metric, {bucket.format(m=m)} AS b FROM r" for m in METRICS)
    spread = "CASE metric " + " ".join(f"WHEN '{m}' THEN {v}" for m, v in METRICS.items()) + " END"
    def cell(name: str, keys: str) -> str:
        by = f"{keys}, metric" if keys else "metric"
        low, high = (f"min(CASE WHEN upto >= total * {q} THEN b END)" for q in (0.25, 0.75))
        value = f"CASE WHEN {{}} = 0 THEN 0.0 ELSE pow({GAMMA}, {{}}) / 1000 END"
        q1, q3 = value.format("lo", "lo"), value.format("up", "up")
        return f"""{name} AS (SELECT {by}, total, {q3} + {SPREADS} * greatest({q3} - ({q1}), {spread}) AS hi FROM (SELECT {by}, any_value(total) AS total, {low} AS lo, {high} AS up FROM
        (SELECT {by}, b, sum(n) OVER (PARTITION BY {by} ORDER BY b) AS upto, sum(n) OVER (PARTITION BY {by}) AS total FROM (SELECT {by}, b, sum(n) AS n FROM sk GROUP BY ALL) z) y GROUP BY {by}) x)"""

    within = " AND ".join(f"{m} <= lim.max_{m}" for m in METRICS)
    tops = ", ".join(f"max(CASE WHEN metric = '{m}' THEN hi END) AS max_{m}" for m in METRICS)
    return f"""WITH d AS (SELECT doc_id, lang, source, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '{word}') AS w FROM documents),
    t3 AS (SELECT doc_id, i, array_to_string(w[i + 1 : i + 3], ' ') AS g FROM d, unnest(range(greatest(len(w) - 2, 0))) t(i)),
    rep AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + 3)) AS p FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM t3) q WHERE c > 1) x GROUP BY doc_id),
    base AS (SELECT d.doc_id, lang, source, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars, CAST(length(text) - length(translate(text, '#*$%&|<>', '')) AS BIGINT) AS n_symbols,
        list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '{word}')) AS lines, coalesce(rep.n, 0) AS n_repeat_words FROM d LEFT JOIN rep ON rep.doc_id = d.doc_id),
    f AS (SELECT *, CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, len(lines) AS n_lines FROM base),
    r AS (SELECT *, n_symbols / greatest(word_chars, 1) AS symbol_ratio, n_dup_lines / greatest(n_lines, 1) AS dup_line_ratio, n_repeat_words / greatest(n_words, 1) AS repeat_ratio,
        word_chars / greatest(n_words, 1) AS mean_word_chars, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM f),
    sk AS (SELECT lang, source, metric, b, count(*) AS n FROM ({stacked}) s GROUP BY ALL),
    {cell("own", "lang, source")}, {cell("per_lang", "lang")}, {cell("every", "")},
    lim AS (SELECT lang, source, {tops} FROM (SELECT o.lang, o.source, o.metric, CASE WHEN o.total >= {MIN_CELL} THEN o.hi WHEN l.total >= {MIN_CELL} THEN l.hi ELSE e.hi END AS hi FROM own o
        JOIN per_lang l ON l.lang IS NOT DISTINCT FROM o.lang AND l.metric = o.metric JOIN every e ON e.metric = o.metric) h GROUP BY ALL)
    SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND {within} AS kept FROM r
    JOIN lim ON lim.lang IS NOT DISTINCT FROM r.lang AND lim.source IS NOT DISTINCT FROM r.source"""


ORACLES = {"op3_quality_rules": rules_sql(), "op1_chat_format": chat_sql(), "op2_decontaminate": CONTAMINATION, "op5_near_duplicates": NEAR}
