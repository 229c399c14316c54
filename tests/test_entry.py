import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CORE = ["weight_orders_by_flag", "union_orders_flags", "partial_difference_orders", "expr_or_and_orders", "mean_indep_quantity", "kmv_intersection", "hll_count", "sql_surface_pairs", "roundtrip_sketch_store", "stream_tumbling_users", "collector_tagged", "relay_lost_size"]


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(rows):
    return sorted([tuple(round(v, 4) if isinstance(v, float) else v for v in r) for r in rows], key=str)


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", CORE)
def test_twin(spark, db, name):
    df = entry.queries()[name](spark, SF)
    columns = sorted(df.columns)
    want = db.sql(entry.oracle_sql()[name])
    assert sorted(want.columns) == columns
    order = [want.columns.index(c) for c in columns]
    assert plain([tuple(r[c] for c in columns) for r in df.collect()]) == plain([tuple(r[i] for i in order) for r in want.fetchall()])
