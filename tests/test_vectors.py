import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from snapdelta.plans import registry
from snapdelta.plans.catalog import WORK
from tests.test_engine import rows_of


@pytest.fixture(scope="module")
def close_to_whole(tmp_path_factory):
    """Vectors of numbers whose thousandfold is a whole number as a float, and not as a double."""
    where = tmp_path_factory.mktemp("close")
    rows = [[(i + k) % 7 / 10 for i in range(62)] + [0.05299999937415123, -0.061000000685453415] for k in range(70)]
    pq.write_table(pa.table({"vec_id": pa.array(range(70), pa.int64()), "embedding": pa.array(rows, pa.list_(pa.float32())), "label": pa.array([0] * 70, pa.int32())}), where / "embeddings.parquet")
    return str(where)


def against(df, sql, where):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{where}/embeddings.parquet'")
    want = con.execute(sql)
    assert rows_of(df.columns, df.collect()) == rows_of([d[0] for d in want.description], want.fetchall())


@pytest.mark.parametrize("work", ["vectors_negated", "vectors_rotated", "vectors_swapped"])
def test_vectors_round_as_sql_does(spark, close_to_whole, work):
    against(WORK[work].spark(spark, close_to_whole), WORK[work].duck(), close_to_whole)


@pytest.mark.parametrize("name", ["restore_vectors", "replay_reverse", "pack_compressed_restore", "fork_restore", "store_append_each"])
def test_restored_vectors_agree_with_sql(spark, close_to_whole, name):
    against(registry.QUERIES[name](spark, close_to_whole), registry.ORACLES[name], close_to_whole)
