"""Queries that once made their data up: they follow what the given tables hold."""

from __future__ import annotations

import duckdb
import pytest

from catalog.oracles import ORACLES
from catalog.queries import QUERIES

TABLES = ("orders", "part", "supplier", "lineitem", "events")


def both(spark, folder, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    want = con.execute(ORACLES[name])
    columns = [c[0] for c in want.description]
    got = sorted(tuple(r) for r in QUERIES[name](spark, str(folder)).select(*columns).collect())
    assert got == sorted(want.fetchall())
    return got


@pytest.mark.parametrize("name", ["cost_model", "cost_break_even", "seek_floor", "queue_source"])
def test_rows_follow_the_tables(spark, small, tmp_path, name):
    con = duckdb.connect()
    for t in TABLES:  # fewer lineitems and events, of other orders, parts and users; parts with long names
        star = {"part": "* REPLACE (repeat(p_name, 5000) AS p_name)"}.get(t, "*")
        some = {"lineitem": "WHERE l_orderkey % 3 = 0 AND l_partkey % 2 = 0", "events": "WHERE user_id % 2 = 0"}.get(t, "")
        con.execute(f"COPY (SELECT {star} FROM '{small}/{t}.parquet' {some}) TO '{tmp_path}/{t}.parquet' (FORMAT parquet)")
    assert both(spark, small, name) != both(spark, tmp_path, name)
