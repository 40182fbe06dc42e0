"""The engine's column and table functions under SQL names, as SQL bodies that Catalyst inlines."""

from __future__ import annotations

from pyspark.sql import SparkSession

FUNCTIONS = {
    "sd_digest(content STRING) RETURNS STRING": "md5(content)",
    "sd_inner_digest(lhs STRING, rhs STRING) RETURNS STRING": "md5(concat('N', lhs, rhs))",
    "sd_heap_parent(node BIGINT) RETURNS BIGINT": "CASE WHEN node > 0 THEN CAST(floor((node - 1) / 2) AS BIGINT) END",
    "sd_heap_sibling(node BIGINT) RETURNS BIGINT": "CASE WHEN node > 0 THEN node + CASE WHEN node % 2 = 1 THEN 1 ELSE -1 END END",
    "sd_span(level INT, idx BIGINT) RETURNS STRUCT<first_pos: BIGINT, n_chunks: BIGINT>": "named_struct('first_pos', shiftleft(idx, level), 'n_chunks', shiftleft(1L, level))",
    "sd_entry_bytes(kind STRING) RETURNS BIGINT": "CASE WHEN kind = 'FIRST' THEN 4L ELSE 12L END",
    "sd_chunks(buffer STRING, size INT) RETURNS TABLE(pos BIGINT, content STRING)": (
        "SELECT p, substring(hex(buffer), CAST(p * 2 * size + 1 AS INT), 2 * size) FROM "
        "explode(CASE WHEN octet_length(buffer) > 0 THEN sequence(0L, CAST(ceil(octet_length(buffer) / size) AS BIGINT) - 1) END) AS t(p)"
    ),
}


def register(spark: SparkSession) -> None:
    """Make the functions known to the session under their names."""
    for head, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
