import os

import duckdb
import pytest

from snapdelta.plans import registry
from tests.test_engine import SMALL, rows_of


@pytest.mark.parametrize("name", ["chunk_guard", "heap_layout", "heap_parents", "regions_example"])
def test_reads_a_given_table(spark, name):
    """The rows depend on the table, and agree with SQL."""
    con = duckdb.connect()
    for t in os.listdir(SMALL):
        con.execute(f"CREATE VIEW {t.partition('.')[0]} AS SELECT * FROM '{SMALL}/{t}'")
    want = con.execute(registry.ORACLES[name])
    names, rows = [d[0] for d in want.description], want.fetchall()
    df = registry.QUERIES[name](spark, SMALL)
    assert len(rows) > 70
    assert rows_of(df.columns, df.collect()) == rows_of(names, rows)
