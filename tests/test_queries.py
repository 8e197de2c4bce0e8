"""Every registered query of the library against its SQL on the smallest tables."""

import math

import duckdb
import pytest

from chunkgrid.plans import grid_queries, relational, stored

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUERIES = {**grid_queries.QUERIES, **relational.QUERIES, **stored.QUERIES}
SQL = {**grid_queries.SQL, **relational.SQL, **stored.SQL}
#: Hundreds of small jobs: tests of their own, on the toy grid.
SLOW = {"grid_selective_waves", "extraction_waves", "stream_extraction", "grid_insert_replay", "w_r_sensitivity", "grid_r_sweep", "w_stage_ablation"}


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6)
    return tuple(map(plain, v)) if isinstance(v, list) else v


def rows(names, values):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted((tuple(plain(v[i]) for i in order) for v in values), key=str)


@pytest.mark.parametrize("name", sorted(set(SQL) - SLOW))
def test_query_equals_sql(spark, duck, sf, name):
    df = QUERIES[name](spark, sf)
    want = duck.sql(SQL[name])
    assert sorted(df.columns) == sorted(want.columns)
    assert rows(df.columns, df.collect()) == rows(want.columns, want.fetchall())


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_query_without_sql_has_rows(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_all_tables_are_sharded(duck):
    want = {(t, n) for t in ("part", "supp", "order", "cust") for n in ("0", "1", "all")}
    assert {r[:2] for r in duck.sql(f"SELECT table_id, node FROM ({SQL['w_sharded']})").fetchall()} == want
    assert set(grid_queries.SHARDED) == {t for t, _ in want}
