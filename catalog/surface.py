"""Queries of the operators around the methods: scans, joins, aggregates, windows, sets, functions, SQL, UDFs."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from catalog.base import EDGES, LNK, TOK, query, region_sql
from catalog.methods import docs, pages, toks
from copart import joins, plans, sources, sql, storage, streaming
from copart.functions import hashing, text
from copart.functions import oid as oids
from copart.model import TABLES, TableGroup
from copart.operators import links
from copart.sources import table
from copart.state import shared_dir, ship_package



def N():  # noqa: N802  rows
    return F.count(F.lit(1))


def temp(s):
    return f"{shared_dir(s)}/copart-roundtrip-{uuid.uuid4().hex}"


def day(c):
    return F.date_format(c, "yyyy-MM-dd")


def stamp(c):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


# Scans and sinks


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderdate >= DATE '1997-01-01' AND o_totalprice > 1000")
def scan_pruned(s, d):
    return table(s, d, "orders", ["o_orderkey", "o_totalprice"], "o_orderdate >= TIMESTAMP_NTZ '1997-01-01' AND o_totalprice > 1000")


def roundtrip(s, df, fmt, **options):
    path = temp(s)
    sources.write(df, path, fmt, **options)
    return sources.load(s, path, fmt, df.schema, "FAILFAST", **{k: v for k, v in options.items() if k == "header"})


@query("SELECT * FROM nation")
def csv_roundtrip(s, d):
    return roundtrip(s, table(s, d, "nation"), "csv", header=True)


@query("SELECT * FROM part")
def json_roundtrip(s, d):
    return roundtrip(s, table(s, d, "part"), "json")


@query("SELECT * FROM part")
def orc_roundtrip(s, d):
    return roundtrip(s, table(s, d, "part"), "orc")


@query("SELECT * FROM customer WHERE c_mktsegment = 'BUILDING'")
def partitioned_roundtrip(s, d):
    path = temp(s)
    sources.write(table(s, d, "customer"), path, partition_by=["c_mktsegment"])
    return s.read.schema(TABLES["customer"]).parquet(path).filter("c_mktsegment = 'BUILDING'")


@query(f"WITH {TOK} SELECT word, count(*) AS n_tokens FROM tok WHERE {region_sql('word')} = 7 GROUP BY word")
def region_scan(s, d):
    group = TableGroup("scan", 64)
    rows = toks(s, d).groupBy("word").agg(N().alias("n_tokens")).withColumn("region", hashing.region_of(hashing.key_hash("word"), 64))
    names = storage.write_group(group, {"words": rows}, "copart", {"words": ["word"]})
    return storage.read_region(s, group, names["words"], 7).select("word", "n_tokens")


@query(f"SELECT {region_sql('user_id::VARCHAR', 8)} AS region, event_id AS seq, event_type AS op, user_id AS payload FROM events")
def queue_source(s, d):
    """Events in queue files, by the region of their user; a Python data source hands them out."""
    from copart.sources.queue_source import QueueSource

    region = hashing.region_of(hashing.key_hash(F.col("user_id").cast("string")), 8).cast("int").alias("region")
    rows = table(s, d, "events").select(region, F.col("event_id").alias("seq"), F.col("event_type").alias("op"), F.col("user_id").alias("payload"))
    path = temp(s)
    sources.write(rows, path)
    ship_package(s)
    s.dataSource.register(QueueSource)
    return s.read.format("copart_queue").load(path)


# Projection and filters


@query("SELECT l_orderkey AS okey, l_linenumber, round(l_extendedprice * (1 - l_discount), 6) AS revenue, round(l_extendedprice * (1 - l_discount) * (1 + l_tax), 6) AS charge FROM lineitem")
def project_exprs(s, d):
    net = F.col("l_extendedprice") * (1 - F.col("l_discount"))
    rows = table(s, d, "lineitem").withColumnRenamed("l_orderkey", "okey").withColumns({"revenue": F.round(net, 6), "charge": F.round(net * (1 + F.col("l_tax")), 6)})
    return rows.select("okey", "l_linenumber", "revenue", "charge")


@query("""SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_discount > 0.02
AND l_shipdate < DATE '1998-01-01' AND l_linestatus LIKE 'F%' AND l_partkey IS NOT NULL""")
def filter_predicates(s, d):
    rows = table(s, d, "lineitem").filter(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & (F.col("l_discount") > 0.02))
    rows = rows.filter((F.col("l_shipdate") < F.lit("1998-01-01").cast("timestamp_ntz")) & F.col("l_linestatus").like("F%") & F.col("l_partkey").isNotNull())
    return rows.select("l_orderkey", "l_linenumber", "l_quantity")


@query("SELECT d.doc_id, d.lang FROM documents d LEFT JOIN labels l USING (doc_id) WHERE l.quality IS NOT DISTINCT FROM NULL AND regexp_matches(d.lang, '^(e|d)')")
def filter_nullsafe(s, d):
    rows = table(s, d, "documents", ["doc_id", "lang"]).join(table(s, d, "labels"), "doc_id", "left")
    return rows.filter(F.col("quality").eqNullSafe(F.lit(None)) & F.col("lang").rlike("^(e|d)")).select("doc_id", "lang")


@query("""SELECT CASE WHEN l_quantity < 10 THEN 'low' WHEN l_quantity < 30 THEN 'mid' ELSE 'high' END AS band, count(*) AS n, count(nullif(l_discount, 0)) AS n_discounted,
max(greatest(l_discount, l_tax)) AS top, min(least(l_discount, l_tax)) AS low FROM lineitem GROUP BY 1""")
def case_buckets(s, d):
    band = F.when(F.col("l_quantity") < 10, "low").when(F.col("l_quantity") < 30, "mid").otherwise("high")
    return table(s, d, "lineitem").groupBy(band.alias("band")).agg(N().alias("n"), F.count(F.expr("nullif(l_discount, 0)")).alias("n_discounted"), F.max(F.greatest("l_discount", "l_tax")).alias("top"), F.min(F.least("l_discount", "l_tax")).alias("low"))


# Joins


@query("SELECT r_name, count(*) AS n, round(sum(c_acctbal), 2) AS total FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def join_broadcast(s, d):
    # 25 nations and 5 regions whatever the scale.
    rows = table(s, d, "customer", ["c_nationkey", "c_acctbal"]).join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    rows = rows.join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.groupBy("r_name").agg(N().alias("n"), F.round(F.sum("c_acctbal"), 2).alias("total"))


ORDER_LINES = "SELECT o_orderpriority, count(*) AS n, sum(l_quantity)::DOUBLE AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority"


def order_lines(s, d, hint):
    lines = table(s, d, "lineitem", ["l_orderkey", "l_quantity"])
    rows = table(s, d, "orders", ["o_orderkey", "o_orderpriority"]).hint(hint).join(lines, F.col("o_orderkey") == F.col("l_orderkey"))
    return rows.groupBy("o_orderpriority").agg(N().alias("n"), F.sum("l_quantity").alias("qty"))


@query(ORDER_LINES)
def join_shuffle_hash(s, d):
    return order_lines(s, d, "shuffle_hash")


@query(ORDER_LINES)
def join_sort_merge(s, d):
    return order_lines(s, d, "merge")


@query(ORDER_LINES)
def join_copartitioned(s, d):
    group = TableGroup("sales", 16)
    region = lambda c: hashing.region_of(hashing.key_hash(F.col(c).cast("string")), group.regions)
    a = table(s, d, "orders", ["o_orderkey", "o_orderpriority"]).withColumn("region", region("o_orderkey"))
    b = table(s, d, "lineitem", ["l_orderkey", "l_quantity"]).withColumn("region", region("l_orderkey")).withColumnRenamed("l_orderkey", "o_orderkey")
    names = storage.write_group(group, {"orders": a, "lines": b}, "copart", {"orders": ["o_orderkey"], "lines": ["o_orderkey"]})
    rows = s.table(names["orders"]).hint("merge").join(s.table(names["lines"]).drop("region"), ["slot", "o_orderkey"])
    return rows.groupBy("o_orderpriority").agg(N().alias("n"), F.sum("l_quantity").alias("qty"))


LABELS = "(SELECT * FROM labels WHERE quality = 1)"


@query(f"SELECT d.doc_id, d.lang, l.quality FROM documents d LEFT JOIN {LABELS} l USING (doc_id)")
def join_left(s, d):
    return table(s, d, "documents", ["doc_id", "lang"]).join(table(s, d, "labels", where="quality = 1"), "doc_id", "left").select("doc_id", "lang", "quality")


@query("SELECT o_orderkey, c_custkey, c_name FROM (SELECT * FROM orders WHERE o_totalprice > 150000) RIGHT JOIN customer ON o_custkey = c_custkey")
def join_right(s, d):
    big = table(s, d, "orders", ["o_orderkey", "o_custkey"], "o_totalprice > 150000")
    return big.join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"), "right").select("o_orderkey", "c_custkey", "c_name")


@query("SELECT coalesce(a.u, b.u) AS user_id, a.n AS clicks, b.n AS purchases FROM (SELECT user_id AS u, count(*) AS n FROM events WHERE event_type = 'click' GROUP BY 1) a FULL JOIN (SELECT user_id AS u, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1) b ON a.u = b.u")
def join_full(s, d):
    per = lambda kind, name: table(s, d, "events", ["user_id"], f"event_type = '{kind}'").groupBy("user_id").agg(N().alias(name))
    return per("click", "clicks").join(per("purchase", "purchases"), "user_id", "full")


@query("SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def join_semi(s, d):
    return table(s, d, "documents", ["doc_id", "lang"]).join(table(s, d, "labels", where="toxic = 1"), "doc_id", "left_semi")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND year(o_orderdate) = 1996 AND month(o_orderdate) = 3)")
def join_anti(s, d):
    some = table(s, d, "orders").filter((F.year("o_orderdate") == 1996) & (F.month("o_orderdate") == 3))
    return table(s, d, "customer", ["c_custkey"]).join(some, F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query("SELECT r_name, n_name FROM region CROSS JOIN nation")
def join_cross(s, d):
    return table(s, d, "region", ["r_name"]).crossJoin(table(s, d, "nation", ["n_name"]))  # 5 by 25


@query("SELECT s_suppkey, count(p_partkey) AS n_cheaper FROM supplier LEFT JOIN part ON p_retailprice < s_acctbal GROUP BY s_suppkey")
def join_theta(s, d):
    # An inequality count without a product: balances and prices in one order, prices counted up to each balance.
    prices = table(s, d, "part").groupBy(F.col("p_retailprice").alias("v")).agg(N().alias("n")).withColumn("k", F.lit(None).cast("long"))
    asks = table(s, d, "supplier").select(F.col("s_acctbal").alias("v"), F.lit(0).cast("long").alias("n"), F.col("s_suppkey").alias("k"))
    bins = prices.unionByName(asks).withColumn("bin", F.floor(F.col("v") / 100))
    # Running sums inside bins of the value, and over the bins before, so no task sorts everything.
    begin = bins.groupBy("bin").agg(F.sum("n").alias("m")).withColumn("begin", F.coalesce(F.sum("m").over(W.orderBy("bin").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)))
    inside = F.coalesce(F.sum("n").over(W.partitionBy("bin").orderBy("v").rangeBetween(W.unboundedPreceding, W.currentRow)), F.lit(0))
    same = F.coalesce(F.sum("n").over(W.partitionBy("bin", "v")), F.lit(0))
    rows = bins.withColumn("upto", inside - same).join(begin.select("bin", "begin"), "bin").filter("k is not null")
    return rows.select(F.col("k").alias("s_suppkey"), (F.col("begin") + F.col("upto")).alias("n_cheaper"))


BANDS = [(0, 1, 10), (1, 11, 20), (2, 21, 30), (3, 31, 40), (4, 41, 50)]


@query("SELECT band, count(*) AS n, sum(l_quantity)::DOUBLE AS qty FROM lineitem JOIN (VALUES (0, 1, 10), (1, 11, 20), (2, 21, 30), (3, 31, 40), (4, 41, 50)) b(band, lo, hi) ON l_quantity BETWEEN lo AND hi GROUP BY band")
def join_range(s, d):
    bands = s.createDataFrame(BANDS, "band int, lo int, hi int")
    return joins.binned_range(table(s, d, "lineitem", ["l_quantity"]), bands, "l_quantity", "lo", "hi", 10).groupBy("band").agg(N().alias("n"), F.sum("l_quantity").alias("qty"))


@query("""SELECT p.event_id, p.user_id, (SELECT arg_max(v.value, v.event_id) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND (v.ts < p.ts OR v.ts = p.ts AND v.event_id < p.event_id)) AS last_value
FROM events p WHERE p.event_type = 'purchase'""")
def join_asof(s, d):
    of = lambda kind: table(s, d, "events", ["event_id", "user_id", "ts", "value"], f"event_type = '{kind}'")
    left = of("purchase").drop("value")
    return joins.as_of(left, of("view"), "user_id", "ts", "value", "event_id").select("event_id", "user_id", "last_value")


@query("""SELECT c.event_id AS click_id, p.event_id AS purchase_id, c.user_id FROM events c JOIN events p ON c.user_id = p.user_id
WHERE c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR""")
def join_interval(s, d):
    of = lambda kind, name: table(s, d, "events", ["event_id", "user_id", "ts"], f"event_type = '{kind}'").toDF(f"{name}_id", "user_id", f"{name}_ts")
    return joins.interval(of("click", "click"), of("purchase", "purchase"), "user_id", "click_ts", "purchase_ts", 3600).select("click_id", "purchase_id", "user_id")


@query("""SELECT o_orderkey, l.l_partkey, l.l_extendedprice FROM orders, LATERAL (
SELECT l_partkey, l_extendedprice FROM lineitem WHERE l_orderkey = o_orderkey ORDER BY l_extendedprice DESC, l_partkey LIMIT 2) l""")
def join_lateral(s, d):
    orders = table(s, d, "orders", ["o_orderkey"]).alias("o")
    best = table(s, d, "lineitem").filter(F.col("l_orderkey") == F.col("o.o_orderkey").outer()).orderBy(F.desc("l_extendedprice"), "l_partkey").limit(2).select("l_partkey", "l_extendedprice")
    return orders.lateralJoin(best).select("o_orderkey", "l_partkey", "l_extendedprice")


@query("""SELECT r_name, year(o_orderdate)::INTEGER AS yr, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey
JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2""")
def join_star(s, d):
    rows = table(s, d, "lineitem", ["l_orderkey", "l_extendedprice", "l_discount"]).join(table(s, d, "orders", ["o_orderkey", "o_custkey", "o_orderdate"]), F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(table(s, d, "customer", ["c_custkey", "c_nationkey"]), F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return rows.groupBy("r_name", F.year("o_orderdate").alias("yr")).agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query(f"WITH {EDGES} SELECT src, dst FROM edges")
def part_graph(s, d):
    return links.part_edges(table(s, d, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber"]))


@query(f"WITH {TOK}, f AS (SELECT word, count(*) AS cf FROM tok GROUP BY word) SELECT doc_id, sum(cf)::BIGINT AS weight FROM tok JOIN f USING (word) GROUP BY doc_id")
def join_salted(s, d):
    rows = toks(s, d).select("doc_id", "pos", "word")
    count = rows.groupBy("word").agg(N().alias("cf"))
    return joins.salted(rows, count, "word", 8, count.filter("cf > 1000")).groupBy("doc_id").agg(F.sum("cf").alias("weight"))


# Subqueries


SQL_TABLES = {"orders", "customer", "part"}


def run_sql(s, d, q):
    views = {t: table(s, d, t) for t in SQL_TABLES if t in q}
    for name, df in views.items():
        df.createOrReplaceTempView(f"cp_{name}")
    for name in views:
        q = q.replace(f"FROM {name}", f"FROM cp_{name}").replace(f"JOIN {name}", f"JOIN cp_{name}")
    return s.sql(q)


def plain(name, q):
    def fn(s, d):
        return run_sql(s, d, q)

    query(q, name)(fn)


plain("subquery_scalar", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)")
plain("subquery_in", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 150000)")
plain("subquery_exists", "SELECT c_custkey, c_name FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 150000)")
plain("subquery_correlated", "SELECT c_custkey, (SELECT max(o_totalprice) FROM orders WHERE o_custkey = c_custkey) AS top FROM customer")
plain("cte_chain", "WITH a AS (SELECT o_custkey AS k, count(*) AS n FROM orders GROUP BY o_custkey), b AS (SELECT n, count(*) AS m FROM a GROUP BY n) SELECT n AS n_orders, m AS n_customers FROM b")


@query(f"""WITH RECURSIVE {EDGES}, walk(node, depth) AS (SELECT p_partkey, 0 FROM part WHERE p_partkey < 5 UNION ALL SELECT DISTINCT dst, depth + 1 FROM walk JOIN edges ON src = node WHERE depth < 2)
SELECT node, min(depth) AS depth FROM walk GROUP BY node""")
def bfs_recursive(s, d):
    part_graph(s, d).createOrReplaceTempView("cp_edges")
    table(s, d, "part").createOrReplaceTempView("cp_part")
    return s.sql("""WITH RECURSIVE walk(node, depth) AS (SELECT p_partkey, 0 FROM cp_part WHERE p_partkey < 5
        UNION ALL SELECT dst, depth + 1 FROM walk JOIN cp_edges ON src = node WHERE depth < 2) SELECT node, min(depth) AS depth FROM walk GROUP BY node""")


# Aggregates


@query("""SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity)::DOUBLE AS sum_qty, round(sum(l_extendedprice), 2) AS sum_price, round(avg(l_discount), 6) AS avg_disc FROM lineitem GROUP BY 1, 2""")
def agg_basic(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(N().alias("n"), F.sum("l_quantity").alias("sum_qty"), F.round(F.sum("l_extendedprice"), 2).alias("sum_price"), F.round(F.avg("l_discount"), 6).alias("avg_disc"))


@query(f"WITH {TOK} SELECT word, count(*) AS n FROM tok GROUP BY word")
def agg_partial_final(s, d):
    return toks(s, d).groupBy("word").agg(N().alias("n"))


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS n_parts, count(DISTINCT l_suppkey) AS n_supps FROM lineitem GROUP BY l_returnflag")
def agg_distinct(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("n_parts"), F.countDistinct("l_suppkey").alias("n_supps"))


@query("SELECT user_id % 10 AS g, count(*) FILTER (WHERE event_type = 'click') AS clicks, round(sum(value) FILTER (WHERE event_type = 'purchase'), 2) AS spent FROM events GROUP BY 1")
def agg_filtered(s, d):
    return table(s, d, "events").groupBy(F.expr("user_id % 10").alias("g")).agg(F.expr("count(*) FILTER (WHERE event_type = 'click')").alias("clicks"), F.expr("round(sum(value) FILTER (WHERE event_type = 'purchase'), 2)").alias("spent"))


@query("""SELECT event_type, round(stddev_samp(value), 4) AS sd, round(var_pop(value), 4) AS var, round(corr(value, user_id), 6) AS r, round(regr_slope(value, user_id), 6) AS slope, round(covar_pop(value, user_id), 4) AS cov FROM events GROUP BY event_type""")
def agg_stats(s, d):
    v, u = F.col("value"), F.col("user_id").cast("double")
    return table(s, d, "events").groupBy("event_type").agg(F.round(F.stddev_samp(v), 4).alias("sd"), F.round(F.var_pop(v), 4).alias("var"), F.round(F.corr(v, u), 6).alias("r"), F.round(F.regr_slope(v, u), 6).alias("slope"), F.round(F.covar_pop(v, u), 4).alias("cov"))


@query("SELECT l_returnflag, quantile_cont(l_quantity, 0.5)::DOUBLE AS med, round(quantile_cont(l_extendedprice, 0.9), 2) AS p90 FROM lineitem GROUP BY l_returnflag")
def agg_percentile(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.median("l_quantity").alias("med"), F.round(F.percentile("l_extendedprice", 0.9), 2).alias("p90"))


@query("SELECT o_custkey, arg_max(o_orderkey, o_totalprice) AS top_order, arg_min(o_orderkey, o_totalprice) AS low_order FROM orders GROUP BY o_custkey")
def agg_argmax(s, d):
    return table(s, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", "o_totalprice").alias("top_order"), F.min_by("o_orderkey", "o_totalprice").alias("low_order"))


@query("SELECT user_id, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS types, count(*) AS n FROM events GROUP BY user_id")
def agg_collect(s, d):
    return table(s, d, "events").groupBy("user_id").agg(F.array_join(F.sort_array(F.collect_set("event_type")), ",").alias("types"), N().alias("n"))


@query("WITH c AS (SELECT user_id % 5 AS g, event_type, count(*) AS n FROM events GROUP BY 1, 2) SELECT g, string_agg(event_type || '=' || n, ',' ORDER BY event_type) AS entries FROM c GROUP BY g")
def agg_map(s, d):
    per = table(s, d, "events").groupBy(F.expr("user_id % 5").alias("g"), "event_type").agg(N().alias("n"))
    got = per.groupBy("g").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return got.select("g", F.array_join(F.transform(F.sort_array(F.map_entries("m")), lambda x: F.concat_ws("=", x["key"], x["value"])), ",").alias("entries"))


@query("SELECT user_id, bool_or(value > 90) AS any_big, bool_and(value > 1) AS all_big, bit_xor(event_id) AS bx FROM events GROUP BY user_id")
def agg_bool(s, d):
    return table(s, d, "events").groupBy("user_id").agg(F.bool_or(F.col("value") > 90).alias("any_big"), F.bool_and(F.col("value") > 1).alias("all_big"), F.bit_xor("event_id").alias("bx"))


@query("SELECT lang, source, grouping_id(lang, source)::BIGINT AS gid, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang, source), (lang), ())")
def agg_grouping_sets(s, d):
    rows = table(s, d, "documents", ["lang", "source"])
    return rows.groupingSets([["lang", "source"], ["lang"], []], "lang", "source").agg(F.grouping_id("lang", "source").alias("gid"), N().alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(s, d):
    return table(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(N().alias("n"))


@query("SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
def agg_rollup(s, d):
    return table(s, d, "documents", ["lang", "source"]).rollup("lang", "source").agg(N().alias("n"))


PIVOT = "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'purchase') AS purchase, count(*) FILTER (WHERE event_type = 'view') AS view FROM events GROUP BY 1"


@query(PIVOT)
def agg_pivot(s, d):
    rows = table(s, d, "events", ["ts", "event_type"]).withColumn("day", day("ts"))
    return rows.groupBy("day").pivot("event_type", ["click", "purchase", "view"]).agg(N()).na.fill(0)


@query(f"SELECT day, kind, n FROM (UNPIVOT ({PIVOT}) ON click, purchase, view INTO NAME kind VALUE n)")
def agg_unpivot(s, d):
    return agg_pivot(s, d).unpivot("day", ["click", "purchase", "view"], "kind", "n")


@query()
def agg_approx(s, d):
    return toks(s, d).agg(F.approx_count_distinct("word", 0.02).alias("words"), F.hll_sketch_estimate(F.hll_sketch_agg("word")).alias("hll"), F.approx_percentile("pos", 0.5).alias("mid"))


# Windows


EV = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"


def ev(s, d):
    return table(s, d, "events", ["event_id", "user_id", "ts", "value", "event_type"])


def by_user():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


@query("SELECT o_orderkey, row_number() OVER w::INTEGER AS rn, rank() OVER v::INTEGER AS rk, dense_rank() OVER v::INTEGER AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)".replace("row_number() OVER w::INTEGER", "(row_number() OVER w)::INTEGER").replace("rank() OVER v::INTEGER AS rk", "(rank() OVER v)::INTEGER AS rk").replace("dense_rank() OVER v::INTEGER", "(dense_rank() OVER v)::INTEGER"))
def win_ranking(s, d):
    w, v = W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"), W.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(s, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"))


@query(f"SELECT event_id, (ntile(4) {EV})::INTEGER AS quarter, round(percent_rank() {EV}, 6) AS pr, round(cume_dist() {EV}, 6) AS cd FROM events")
def win_distribution(s, d):
    return ev(s, d).select("event_id", F.ntile(4).over(by_user()).alias("quarter"), F.round(F.percent_rank().over(by_user()), 6).alias("pr"), F.round(F.cume_dist().over(by_user()), 6).alias("cd"))


@query("""SELECT event_id, lag(event_type) OVER w AS prev, lead(event_type, 2) OVER w AS next2, first_value(value) OVER w AS first_v, nth_value(value, 2) OVER w AS second_v FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def win_offsets(s, d):
    return ev(s, d).select("event_id", F.lag("event_type").over(by_user()).alias("prev"), F.lead("event_type", 2).over(by_user()).alias("next2"), F.first("value").over(by_user()).alias("first_v"), F.nth_value("value", 2).over(by_user()).alias("second_v"))


@query("""SELECT event_id, round(sum(value) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS running, round(avg(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS moving FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def win_rows(s, d):
    return ev(s, d).select("event_id", F.round(F.sum("value").over(by_user().rowsBetween(W.unboundedPreceding, 0)), 4).alias("running"), F.round(F.avg("value").over(by_user().rowsBetween(-2, 0)), 4).alias("moving"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n_day FROM (SELECT *, date_trunc('second', ts) AS t FROM events)".replace("epoch(ts)::BIGINT", "floor(epoch(ts))::BIGINT"))
def win_range(s, d):
    rows = ev(s, d).withColumn("t", F.unix_seconds(F.col("ts").cast("timestamp")))
    return rows.select("event_id", N().over(W.partitionBy("user_id").orderBy("t").rangeBetween(-86400, 0)).alias("n_day"))


@query("SELECT o_custkey, o_orderkey, strftime(o_orderdate, '%Y-%m-%d') AS day FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey DESC) AS rn FROM orders) WHERE rn = 1")
def win_latest(s, d):
    last = W.partitionBy("o_custkey").orderBy(F.desc("o_orderdate"), F.desc("o_orderkey"))
    return table(s, d, "orders").withColumn("rn", F.row_number().over(last)).filter("rn = 1").select("o_custkey", "o_orderkey", day("o_orderdate").alias("day"))


@query("SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def win_tumbling(s, d):
    return ev(s, d).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(N().alias("n"), F.round(F.sum("value"), 4).alias("total")).select(stamp("w.start").alias("start"), "event_type", "n", "total")


@query("""SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT ts, time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR AS s FROM events, range(0, 4) t(k)) GROUP BY 1""")
def win_sliding(s, d):
    return ev(s, d).groupBy(F.window("ts", "24 hours", "6 hours").alias("w")).agg(N().alias("n")).select(stamp("w.start").alias("start"), "n")


@query(f"""WITH g AS (SELECT user_id, ts, CASE WHEN ts > lag(ts) {EV} + INTERVAL 30 MINUTE OR lag(ts) {EV} IS NULL THEN 1 ELSE 0 END AS b FROM events),
h AS (SELECT user_id, ts, sum(b) OVER (PARTITION BY user_id ORDER BY ts) AS sid FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM h GROUP BY user_id, sid""")
def win_session(s, d):
    return ev(s, d).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(N().alias("n"), F.min("ts").alias("t")).select("user_id", stamp("t").alias("start"), "n")


# Order, sets, samples


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey")
def sort_global(s, d):
    return table(s, d, "orders", ["o_orderkey", "o_totalprice"]).orderBy(F.desc("o_totalprice"), "o_orderkey")


@query("SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l USING (doc_id) ORDER BY quality DESC NULLS LAST, doc_id")
def sort_nulls(s, d):
    return table(s, d, "documents", ["doc_id"]).join(table(s, d, "labels"), "doc_id", "left").select("doc_id", "quality").orderBy(F.desc_nulls_last("quality"), "doc_id")


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk_global(s, d):
    return table(s, d, "orders", ["o_orderkey", "o_totalprice"]).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@query("SELECT o_custkey, o_orderkey, rn::INTEGER AS rn FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3")
def topk_per_group(s, d):
    best = W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(s, d, "orders").withColumn("rn", F.row_number().over(best)).filter("rn <= 3").select("o_custkey", "o_orderkey", "rn")


@query("SELECT c_custkey, c_name FROM customer ORDER BY c_custkey LIMIT 10 OFFSET 20")
def limit_offset(s, d):
    return table(s, d, "customer", ["c_custkey", "c_name"]).orderBy("c_custkey").offset(20).limit(10)


def words(s, d, name, id_col):
    return text.tokens(table(s, d, name), id_col=id_col).select("word")


BOTH = r"a AS (SELECT word FROM tok), b AS (SELECT word FROM (SELECT unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+')) AS word FROM benchmark) WHERE word <> '')"


def pair(s, d):
    return words(s, d, "documents", "doc_id"), words(s, d, "benchmark", "item_id")


@query(f"WITH {TOK}, {BOTH} SELECT word FROM a UNION SELECT word FROM b")
def set_union(s, d):
    a, b = pair(s, d)
    return a.union(b).distinct()


@query("SELECT s_name AS name, s_acctbal AS balance, NULL::VARCHAR AS segment FROM supplier UNION ALL SELECT c_name, c_acctbal, c_mktsegment FROM customer")
def set_union_by_name(s, d):
    a = table(s, d, "supplier").select(F.col("s_name").alias("name"), F.col("s_acctbal").alias("balance"))
    b = table(s, d, "customer").select(F.col("c_mktsegment").alias("segment"), F.col("c_acctbal").alias("balance"), F.col("c_name").alias("name"))
    return a.unionByName(b, allowMissingColumns=True)


@query(f"WITH {TOK}, {BOTH} SELECT word FROM a INTERSECT SELECT word FROM b")
def set_intersect(s, d):
    a, b = pair(s, d)
    return a.intersect(b)


@query(f"WITH {TOK}, {BOTH} SELECT word FROM a INTERSECT ALL SELECT word FROM b")
def set_intersect_all(s, d):
    a, b = pair(s, d)
    return a.intersectAll(b)


@query(f"WITH {TOK}, {BOTH} SELECT word FROM b EXCEPT SELECT word FROM a")
def set_except(s, d):
    a, b = pair(s, d)
    return b.subtract(a)


@query(f"WITH {TOK}, {BOTH} SELECT word FROM b EXCEPT ALL SELECT word FROM a")
def set_except_all(s, d):
    a, b = pair(s, d)
    return b.exceptAll(a)


@query("SELECT doc_id FROM documents WHERE ('0x' || md5(doc_id::VARCHAR)[1:8])::BIGINT % 10 = 0")
def sample_hash(s, d):
    return table(s, d, "documents", ["doc_id"]).filter(F.pmod(hashing.key_hash(F.col("doc_id").cast("string")), F.lit(10)) == 0)


# Functions


@query("""SELECT p_partkey, upper(p_name) AS up, trim(p_brand) AS br, substring(p_type, 1, 5) AS head, instr(p_name, 'a')::INTEGER AS at_a, lpad(p_size::VARCHAR, 4, '0') AS pad, reverse(p_brand) AS rev,
translate(p_brand, 'B', 'b') AS tr, length(p_type)::INTEGER AS len, concat_ws('-', p_brand, p_type) AS both, levenshtein(p_brand, 'Brand#11')::INTEGER AS lev, md5(p_name) AS dig FROM part""")
def fn_string(s, d):
    return table(s, d, "part").select(
        "p_partkey", F.upper("p_name").alias("up"), F.trim("p_brand").alias("br"), F.substring("p_type", 1, 5).alias("head"), F.instr("p_name", "a").alias("at_a"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("pad"), F.reverse("p_brand").alias("rev"),
        F.translate("p_brand", "B", "b").alias("tr"), F.length("p_type").alias("len"), F.concat_ws("-", "p_brand", "p_type").alias("both"), F.levenshtein("p_brand", F.lit("Brand#11")).alias("lev"), F.md5(F.col("p_name").cast("binary")).alias("dig"),
    )


@query(r"SELECT page_id, regexp_extract(url, '://([^/]+)', 1) AS host, regexp_replace(url, '[0-9]+', 'N', 'g') AS shape, len(regexp_extract_all(html, '<p>'))::INTEGER AS n_p FROM pages")
def fn_regex(s, d):
    return pages(s, d).select("page_id", F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "N").alias("shape"), F.regexp_count("html", F.lit("<p>")).alias("n_p"))


@query(r"SELECT page_id, regexp_replace(regexp_replace(url, '#.*$', ''), '\?.*$', '') AS canon, regexp_extract(url, '^([a-z]+)://', 1) AS scheme FROM pages")
def fn_url(s, d):
    return pages(s, d).select("page_id", text.canonical("url").alias("canon"), F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"))


@query(f"WITH {LNK} SELECT page_id, link_no::INTEGER AS link_no, target FROM lnk")
def html_links(s, d):
    return text.links(pages(s, d)).select("page_id", "link_no", "target")


@query("SELECT page_id, regexp_extract(html, '(?s)<title>(.*?)</title>', 1) AS title FROM pages")
def html_title(s, d):
    return pages(s, d).select("page_id", text.title("html").alias("title"))


@query(r"""SELECT page_id, trim(regexp_replace(regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<script.*?</script>', ' ', 'g'), '(?s)<style.*?</style>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '[ \t\n\r]+', ' ', 'g')) AS body FROM pages""")
def html_text(s, d):
    return pages(s, d).select("page_id", text.strip_html("html").alias("body"))


@query("""SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS mon, year(o_orderdate)::INTEGER AS y, dayofyear(o_orderdate)::INTEGER AS doy, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INTEGER AS since,
strftime(o_orderdate + INTERVAL 10 DAY, '%Y-%m-%d') AS later, epoch(o_orderdate)::BIGINT AS ep FROM orders""")
def fn_date(s, d):
    c = F.col("o_orderdate")
    return table(s, d, "orders").select(
        "o_orderkey", day(F.date_trunc("month", c.cast("timestamp"))).alias("mon"), F.year(c).alias("y"), F.dayofyear(c).alias("doy"), F.datediff(c, F.lit("1992-01-01").cast("date")).alias("since"),
        day(F.date_add(c.cast("date"), 10)).alias("later"), F.unix_seconds(c.cast("timestamp")).alias("ep"),
    )


@query("SELECT event_id, strftime(ts + INTERVAL 90 MINUTE, '%Y-%m-%d %H:%M:%S') AS later, strftime(ts - INTERVAL 1 MONTH, '%Y-%m-%d') AS before FROM events")
def fn_interval(s, d):
    return ev(s, d).select("event_id", stamp(F.expr("ts + INTERVAL 90 MINUTES")).alias("later"), day(F.expr("ts - INTERVAL 1 MONTH")).alias("before"))


@query("SELECT l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) AS lg, round(pow(l_quantity, 1.5), 4) AS pw, floor(l_extendedprice / 100)::BIGINT AS fl, abs(l_quantity - 25) AS ab, l_orderkey % 7 AS md, l_orderkey // 7 AS dv, ceil(l_discount * 10)::BIGINT AS ce FROM lineitem")
def fn_math(s, d):
    return table(s, d, "lineitem").select(
        "l_orderkey", "l_linenumber", F.round(F.ln("l_extendedprice"), 6).alias("lg"), F.round(F.pow("l_quantity", F.lit(1.5)), 4).alias("pw"), F.floor(F.col("l_extendedprice") / 100).alias("fl"), F.abs(F.col("l_quantity") - 25).alias("ab"),
        F.expr("l_orderkey % 7").alias("md"), F.expr("l_orderkey div 7").alias("dv"), F.ceil(F.col("l_discount") * 10).alias("ce"),
    )


@query("SELECT o_orderkey, o_orderkey & 255 AS low, o_orderkey | 1 AS odd, xor(o_orderkey, 85) AS x, o_orderkey >> 3 AS sr, o_orderkey << 2 AS sl, bit_count(o_orderkey)::INTEGER AS bc FROM orders")
def fn_bits(s, d):
    k = F.col("o_orderkey")
    return table(s, d, "orders").select("o_orderkey", k.bitwiseAND(255).alias("low"), k.bitwiseOR(1).alias("odd"), k.bitwiseXOR(85).alias("x"), F.shiftright(k, 3).alias("sr"), F.shiftleft(k, 2).alias("sl"), F.bit_count(k).alias("bc"))


@query(f"WITH {TOK}, w AS (SELECT DISTINCT word FROM tok) SELECT word, ('0x' || md5(word)[1:8])::BIGINT AS h, {region_sql('word')} AS r64, {region_sql('word', 48)} AS r48, (('0x' || md5(word)[1:8])::BIGINT % 64)::INTEGER AS m64 FROM w")
def fn_hash_region(s, d):
    h = hashing.key_hash("word")
    rows = toks(s, d).select("word").distinct().withColumn("h", h)
    return rows.select("word", "h", hashing.region_of("h", 64).alias("r64"), hashing.region_of("h", 48).alias("r48"), hashing.region_of("h", 64, "modulo").alias("m64"))


@query("SELECT l_returnflag, sum(l_extendedprice::DECIMAL(18,4))::DOUBLE AS exact, count(*) AS n FROM lineitem GROUP BY l_returnflag")
def fn_decimal(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,4)")).cast("double").alias("exact"), N().alias("n"))


ARR = "string_split(p_type, ' ')"


@query(f"SELECT p_partkey, len({ARR})::INTEGER AS n, list_contains({ARR}, 'STEEL') AS steel, array_to_string(list_sort({ARR}), ',') AS srt, array_to_string(list_slice({ARR}, 1, 2), ',') AS two, len(list_distinct({ARR}))::INTEGER AS nd FROM part")
def fn_array(s, d):
    a = F.split("p_type", " ")
    return table(s, d, "part").select("p_partkey", F.size(a).alias("n"), F.array_contains(a, "STEEL").alias("steel"), F.array_join(F.sort_array(a), ",").alias("srt"), F.array_join(F.slice(a, 1, 2), ",").alias("two"), F.size(F.array_distinct(a)).alias("nd"))


@query(f"SELECT p_partkey, array_to_string(list_transform({ARR}, lambda x: lower(x)), ',') AS low, len(list_filter({ARR}, lambda x: length(x) > 5))::INTEGER AS n_long, list_sum(list_transform({ARR}, lambda x: length(x)))::INTEGER AS chars FROM part")
def fn_array_hof(s, d):
    a = F.split("p_type", " ")
    return table(s, d, "part").select("p_partkey", F.array_join(F.transform(a, F.lower), ",").alias("low"), F.size(F.filter(a, lambda x: F.length(x) > 5)).alias("n_long"), F.aggregate(a, F.lit(0), lambda n, x: n + F.length(x)).alias("chars"))


@query(f"SELECT p_partkey, pos::INTEGER AS pos, piece FROM (SELECT p_partkey, unnest({ARR}) AS piece, generate_subscripts({ARR}, 1) - 1 AS pos FROM part)")
def explode_pos(s, d):
    return table(s, d, "part").select("p_partkey", F.posexplode(F.split("p_type", " ")).alias("pos", "piece"))


@query("SELECT a.vec_id, round(sqrt(list_dot_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[])), 4) AS norm, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS cos0 FROM embeddings a, (SELECT embedding FROM embeddings WHERE vec_id = 0) b")
def fn_vector(s, d):
    zero = table(s, d, "embeddings", ["embedding"], "vec_id = 0").select(F.col("embedding").alias("z"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda t, x: t + x)
    rows = table(s, d, "embeddings").crossJoin(F.broadcast(zero))  # one row
    return rows.select("vec_id", F.round(F.sqrt(dot("embedding", "embedding")), 4).alias("norm"), F.round(dot("embedding", "z") / F.sqrt(dot("embedding", "embedding")) / F.sqrt(dot("z", "z")), 4).alias("cos0"))


@query("SELECT n_nationkey, n_name AS name_of, 2 AS n_keys, n_name || '|' || n_regionkey AS entries FROM nation")
def fn_map(s, d):
    m = F.create_map(F.lit("a"), F.col("n_name"), F.lit("b"), F.col("n_regionkey").cast("string"))
    return table(s, d, "nation").select("n_nationkey", m["a"].alias("name_of"), F.size(F.map_keys(m)).alias("n_keys"), F.array_join(F.map_values(m), "|").alias("entries"))


@query("SELECT n_nationkey, n_name AS nm, n_regionkey + 1 AS rk FROM nation")
def fn_struct(s, d):
    rows = table(s, d, "nation").select("n_nationkey", F.struct(F.col("n_name").alias("nm"), F.struct(F.col("n_regionkey").alias("k")).alias("in")).alias("st"))
    return rows.select("n_nationkey", "st.nm", (F.col("st.in.k") + 1).alias("rk"))


@query("SELECT event_id, (props ->> '$.k')::INTEGER AS k, (props ->> '$.k')::INTEGER * 2 AS k2 FROM events")
def fn_json(s, d):
    parsed = F.from_json("props", "k int")
    return table(s, d, "events", ["event_id", "props"]).select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), (parsed["k"] * 2).alias("k2"))


# SQL surface and Python functions


@query(f"SELECT url, ('0x' || md5(url)[1:8])::BIGINT AS h, {region_sql('url')} AS region FROM pages")
def sql_surface(s, d):
    sql.register(s, d, ["pages"])
    return s.sql("SELECT url, cp_hash(url) AS h, cp_region(cp_hash(url), 64) AS region FROM pages WHERE cp_oid_region(cp_oid(cp_region(cp_hash(url), 64), 5)) >= 0 AND cp_oid_local(cp_oid(3, 5)) = 5")


@query("SELECT n_nationkey, lower(n_name) AS low FROM nation")
def udf_scalar(s, d):
    low = F.udf(lambda x: x.lower() if x is not None else None, "string")
    return table(s, d, "nation").select("n_nationkey", low("n_name").alias("low"))


@query("SELECT o_orderkey, round(o_totalprice * 1.1, 6) AS up FROM orders")
def udf_pandas(s, d):
    @F.pandas_udf("double")
    def up(x: pd.Series) -> pd.Series:
        return x * 1.1

    return table(s, d, "orders").select("o_orderkey", F.round(up("o_totalprice"), 6).alias("up"))


@query("SELECT l_returnflag, round(avg(l_quantity), 4) AS mean_qty FROM lineitem GROUP BY l_returnflag")
def udaf_pandas(s, d):
    @F.pandas_udf("double")
    def mean(x: pd.Series) -> float:
        return float(x.mean())

    return table(s, d, "lineitem", ["l_returnflag", "l_quantity"]).groupBy("l_returnflag").agg(F.round(mean("l_quantity"), 4).alias("mean_qty"))


@query(r"""SELECT page_id, (generate_subscripts(a, 1) - 1)::INTEGER AS link_no, unnest(a) AS href FROM (SELECT page_id, regexp_extract_all(html, '(?i)<a\s[^>]*?href="([^"]*)"', 1) AS a FROM pages)""")
def udtf_links(s, d):
    sql.register(s, d, ["pages"])
    return s.sql("SELECT page_id, l.link_no, l.href FROM pages, LATERAL cp_links(html) l")


@query("SELECT o_orderkey, count(l_orderkey) AS n_lines, coalesce(sum(l_quantity), 0)::DOUBLE AS qty FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def cogroup_drain(s, d):
    """One region's state and queue in pandas: the form for routines that columns can't express."""
    region = lambda c: hashing.region_of(hashing.key_hash(F.col(c).cast("string")), 16)
    state = table(s, d, "orders", ["o_orderkey"]).withColumn("region", region("o_orderkey"))
    queue = table(s, d, "lineitem", ["l_orderkey", "l_quantity"]).withColumn("region", region("l_orderkey"))

    def drain(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        per = b.groupby("l_orderkey")["l_quantity"].agg(["size", "sum"])
        got = per.reindex(a["o_orderkey"])
        return pd.DataFrame({"o_orderkey": a["o_orderkey"].to_numpy(), "n_lines": got["size"].fillna(0).astype("int64").to_numpy(), "qty": got["sum"].fillna(0.0).to_numpy()})

    return state.groupBy("region").cogroup(queue.groupBy("region")).applyInPandas(drain, "o_orderkey long, n_lines long, qty double")


@query()
def stream_counters(s, d):
    """Counters of a stream of the events table's files, drained into memory; equals the batch counts."""
    stream = streaming.read(s, f"{d}/events.parquet*", "events")
    name = f"cp_counts_{uuid.uuid4().hex[:8]}"
    state = f"{shared_dir(s)}/{name}"
    running = streaming.windows(stream, "1 day").writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", state).trigger(availableNow=True).start()
    running.awaitTermination()
    return s.table(name).select(stamp("w.start").alias("start"), "event_type", "n", F.round("total", 4).alias("total"))

