"""Registration of a query together with the SQL that says what it must return, and SQL that many of them share."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def register(fn: Callable) -> Callable:
        QUERIES[name or fn.__name__] = fn
        if sql is not None:
            ORACLES[name or fn.__name__] = sql
        return fn

    return register


REGIONS = 64
HASH = "('0x' || md5({0})[1:8])::BIGINT"


def hash_sql(expr: str) -> str:
    return HASH.format(expr)


def region_sql(expr: str, regions: int = REGIONS) -> str:
    return f"(({hash_sql(expr)} * {regions}) >> 32)::INTEGER"


def tokens_sql(table: str = "documents", id_col: str = "doc_id", text_col: str = "text") -> str:
    return rf"""SELECT doc_id, pos, word, doc_id * 1048576 + pos AS seq FROM (
  SELECT doc_id, unnest(a) AS word, generate_subscripts(a, 1) - 1 AS pos
  FROM (SELECT {id_col} AS doc_id, regexp_split_to_array(lower({text_col}), '[^\p{{L}}\p{{N}}]+') AS a FROM {table})
) WHERE word <> ''"""


LINKS = r"""SELECT page_id, link_no, url AS src_url, page_id * 1048576 + link_no AS seq,
  CASE WHEN href LIKE '/%' THEN regexp_extract(url, '^([A-Za-z][A-Za-z0-9+.-]*://[^/?#]*)', 1) || href ELSE href END AS target
FROM (SELECT page_id, url, unnest(a) AS href, generate_subscripts(a, 1) - 1 AS link_no
  FROM (SELECT page_id, url, regexp_extract_all(html, '(?i)<a\s[^>]*?href="([^"]*)"', 1) AS a FROM pages))"""
TOK = f"tok AS ({tokens_sql()})"
LNK = f"lnk AS ({LINKS})"
EDGES = """edges AS (SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b
  ON a.l_orderkey = b.l_orderkey AND a.l_linenumber < b.l_linenumber AND a.l_partkey <> b.l_partkey)"""
NAMES = f"""{LNK}, uses AS (SELECT url AS key, page_id * 1048576 + 524288 AS seq FROM pages WHERE url IS NOT NULL
  UNION ALL SELECT target, seq FROM lnk),
firsts AS (SELECT key, min(seq) AS first_seq, {region_sql('key')} AS region FROM uses GROUP BY key),
names AS (SELECT key, region, first_seq, (region::BIGINT << 40) + row_number() OVER (PARTITION BY region ORDER BY first_seq, key) AS oid FROM firsts)"""
WORDS = f"""{TOK}, wfirst AS (SELECT word, min(seq) AS first_seq, count(*) AS n_tokens, {region_sql('word')} AS region FROM tok GROUP BY word),
words AS (SELECT word, region, first_seq, n_tokens, (region::BIGINT << 40) + row_number() OVER (PARTITION BY region ORDER BY first_seq, word) AS oid FROM wfirst)"""
