import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
#: A quick choice over all parts; the driver compares every query.
CHOICE = ["pt_orders_plane", "range_count_grid", "median_nodes", "morton_cover", "packed_cover", "alias_table", "dyadic_split", "uniform_scan_median", "progressive_avg", "shard_masses", "level_law"]


@pytest.fixture(scope="module")
def sql():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings".split():
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHOICE)
def test_query_equals_sql(spark, sql, name):
    df = entry.queries()[name](spark, SF)
    columns = sorted(df.columns)
    got = sorted(tuple(str(r[c]) for c in columns) for r in df.collect())
    cursor = sql.execute(entry.oracle_sql()[name])
    names = [d[0] for d in cursor.description]
    want = sorted(tuple(str(r[names.index(c)]) for c in columns) for r in cursor.fetchall())
    assert sorted(names) == columns and got == want


def test_entry_has_rows(spark):
    assert entry.entry(spark).count() > 0


def test_sql_only_for_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())
