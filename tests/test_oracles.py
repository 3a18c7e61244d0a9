"""A few registered queries against their SQL on the smallest tables; all of them run by tools/compare.py."""

import duckdb
import pytest

import __spark_entry__ as entry_module

NAMES = ["carrier_li_trip", "units", "tiles_leaves", "range_conjunctive_tiled", "range_simultaneous_hier", "broadcast_join_tiled", "knn_hier", "tcount_tiled", "cumulative_length", "trajectory_query_tiled", "clip_geometry"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "embeddings"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('/root/testdata/sf0.001/{t}.parquet')")
    return con


def plain(rows):
    return sorted(repr(tuple(round(v, 6) + 0.0 if isinstance(v, float) else v for v in r)) for r in rows)


@pytest.mark.parametrize("name", NAMES)
def test_same_rows(spark, sf, duck, name):
    df = entry_module.queries()[name](spark, sf)
    result = duck.execute(entry_module.oracle_sql()[name])
    columns = [c[0] for c in result.description]
    assert sorted(columns) == sorted(df.columns)
    assert plain(df.select(*sorted(columns)).collect()) == plain(tuple(r[columns.index(c)] for c in sorted(columns)) for r in result.fetchall())


def test_every_oracle_has_a_query():
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())


def test_entry(spark):
    assert entry_module.entry(spark).columns == ["trip_id"]
