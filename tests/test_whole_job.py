"""Queries over whole tables and to their end, beside those that their SQL bounds."""

from __future__ import annotations

import duckdb
import pytest

from catalog.base import EDGES, tokens_sql
from catalog.oracles import ORACLES
from catalog.queries import QUERIES
from copart.model import TABLES


def test_increments_flow_to_their_end(spark, tmp_path):
    path = [(k, k + j, 1, j) for k in range(1, 8) for j in (0, 1)]
    rows = spark.createDataFrame([(o, p, s, n) for o, p, s, n in path], "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int")
    rows.write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.createDataFrame([(k, "a" if k == 1 else "b") for k in range(1, 9)], "p_partkey long, p_brand string").write.parquet(f"{tmp_path}/part.parquet")
    want, inc = {}, 10**9
    for k in range(1, 9):
        want[k], inc = inc, inc * 85 // 100
    got = {n: {r.part: r.total_inc for r in QUERIES[n](spark, str(tmp_path)).collect()} for n in ("propagate_increments", "propagate_increments_4")}
    assert got["propagate_increments"] == want
    assert got["propagate_increments_4"] == {k: v for k, v in want.items() if k <= 5}  # what its SQL asks for


@pytest.mark.parametrize(("name", "whole"), [
    ("mode_equivalence", "SELECT min(n_rows) = (SELECT count(DISTINCT (word, doc_id)) FROM tok) FROM got"), ("join_lateral", "SELECT count(DISTINCT o_orderkey) = (SELECT count(DISTINCT l_orderkey) FROM lineitem) FROM got"),
    ("vector_lookup_ops", "SELECT count(*) = (SELECT count(*) FROM embeddings) FROM got"), ("reverse_lookup", "SELECT count(*) = (SELECT count(DISTINCT word) FROM tok) FROM got"),
])
def test_whole_tables(spark, small, name, whole):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    con.execute(f"CREATE VIEW tok AS {tokens_sql()}")
    want = con.execute(ORACLES[name]).fetchdf()
    got = QUERIES[name](spark, small).select(*want.columns).toPandas()
    rows = lambda x: sorted(tuple(r) for r in x.values.tolist())
    assert rows(got) == rows(want) and con.execute(whole).fetchone()[0]


def test_increments_equal_plain_loops(spark, small):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{small}/lineitem.parquet'")
    con.execute(f"CREATE VIEW part AS SELECT * FROM '{small}/part.parquet'")
    to: dict[int, list[int]] = {}
    for a, b in con.execute(f"WITH {EDGES} SELECT src, dst FROM edges").fetchall():
        to.setdefault(a, []).append(b)
    now = {n: 10**9 for (n,) in con.execute("SELECT p_partkey FROM part WHERE p_brand = (SELECT min(p_brand) FROM part)").fetchall()}
    want = dict(now)
    while now:
        sent: dict[int, int] = {}
        for n, inc in now.items():
            for m in to.get(n, []) if inc >= 1000 else []:
                sent[m] = sent.get(m, 0) + inc * 85 // 100 // len(to[n])
        now = {n: x for n, x in sent.items() if x > 0}
        for n, x in now.items():
            want[n] = want.get(n, 0) + x
    assert {r.part: r.total_inc for r in QUERIES["propagate_increments"](spark, small).collect()} == want
