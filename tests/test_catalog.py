"""Queries against their SQL on the smallest tables; the driver does the same on larger ones."""

from __future__ import annotations

import duckdb
import pytest

from catalog.oracles import ORACLES
from catalog.queries import QUERIES
from copart.model import TABLES

SOME = ["link_registry", "forward_links", "visited_check", "lexicon", "hit_lists", "hit_lists_incremental", "score_fill", "lookup_phrase", "pagerank_exact_10", "delta_encoded_lists", "drain_plan", "read_latency_histogram", "cost_model", "region_scan", "join_copartitioned", "join_asof", "join_theta", "win_session"]


def values(columns, rows):
    order = sorted(range(len(columns)), key=lambda k: columns[k])
    return sorted((tuple(r[k] for k in order) for r in rows), key=repr)


def test_catalogue_is_whole():
    assert set(ORACLES) <= set(QUERIES) and len(QUERIES) > 140


@pytest.mark.parametrize("name", SOME)
def test_query(spark, small, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    want = con.execute(ORACLES[name])
    columns = [c[0] for c in want.description]
    df = QUERIES[name](spark, small)
    assert sorted(df.columns) == sorted(columns)
    assert values(df.columns, df.collect()) == values(columns, want.fetchall())
