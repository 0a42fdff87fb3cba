"""Queries of the measures: growth, balance, traffic, traces, the cost model, conditions."""

from __future__ import annotations

from bisect import bisect
from functools import reduce

from pyspark.sql import functions as F

from catalog.base import LNK, NAMES, TOK, WORDS, query, region_sql
from catalog.methods import WORD, docs, pages, toks
from copart import cost, iotrace, meters, plans, storage
from copart.functions import hashing, text
from copart.functions import oid as oids
from copart.operators import hits, links
from copart.placement import assign
from copart.runner import BulkBuild, HostOrdered, PlainShuffle, RegionBatched, SingleRegion, Stored, named, parts_of
from copart.sources import table
from copart.state import staged

NODES = 4
STRIP = r"""trim(regexp_replace(regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<script.*?</script>', ' ', 'g'), '(?s)<style.*?</style>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g'), '[ \t\n\r]+', ' ', 'g'))"""


def union(frames):
    return reduce(lambda a, b: a.unionByName(b), frames)


def region(c):
    return hashing.region_of(hashing.key_hash(F.col(c).cast("string")), 64)


# Growth

PREFIXES = "(SELECT unnest([1, 2, 4, 8]) AS part)"


def prefixes(df, id_col):
    """Each row once for every prefix that it is in; four prefixes."""
    most = df.agg((F.max(id_col) + 1).alias("__n"))
    parts = F.explode(F.array(*(F.lit(k) for k in (1, 2, 4, 8)))).alias("__part")
    rows = df.crossJoin(F.broadcast(most)).select("*", parts).withColumn("prefix", F.expr("__n * __part div 8"))
    return rows.filter(F.col(id_col) < F.col("prefix")).drop("__n", "__part")


@query(f"""WITH p AS (SELECT (SELECT max(page_id) + 1 FROM pages) * part // 8 AS prefix_pages FROM {PREFIXES})
SELECT prefix_pages, count(*) AS n_pages, sum(strlen(html))::BIGINT AS html_bytes, sum(strlen({STRIP}))::BIGINT AS text_bytes FROM p JOIN pages ON page_id < prefix_pages GROUP BY prefix_pages""")
def growth_bytes(s, d):
    rows = pages(s, d).select("page_id", F.octet_length("html").alias("h"), F.octet_length(text.strip_html("html")).alias("t"))
    got = prefixes(rows, "page_id").groupBy(F.col("prefix").alias("prefix_pages"))
    return got.agg(F.count(F.lit(1)).alias("n_pages"), F.sum("h").alias("html_bytes"), F.sum("t").alias("text_bytes"))


GROWTH = f"""{TOK}, {LNK}, h AS (SELECT doc_id, count(DISTINCT word) AS n FROM tok GROUP BY doc_id),
p AS (SELECT (SELECT max(doc_id) + 1 FROM documents) * part // 8 AS prefix_docs FROM {PREFIXES}),
pp AS (SELECT part, (SELECT max(page_id) + 1 FROM pages) * part // 8 AS prefix_docs FROM {PREFIXES}),
ops AS (SELECT prefix_docs, op, sum(n)::BIGINT AS n_ops FROM p JOIN h ON doc_id < prefix_docs, (SELECT unnest(['hit_build', 'score_query', 'score_fill']) AS op) GROUP BY ALL
  UNION ALL SELECT prefix_docs, 'back_link', count(*) FROM pp JOIN lnk ON page_id < prefix_docs GROUP BY ALL)"""


def ops_by_prefix(s, d):
    per = toks(s, d).select("doc_id", "word").distinct().groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))
    hit = prefixes(per, "doc_id").groupBy(F.col("prefix").alias("prefix_docs")).agg(F.sum("n").alias("n_ops"))
    hit = hit.withColumn("op", F.explode(F.array(*map(F.lit, ("hit_build", "score_query", "score_fill")))))
    link = text.links(pages(s, d)).groupBy("page_id").agg(F.count(F.lit(1)).alias("n"))
    every = pages(s, d).select("page_id").join(link, "page_id", "left").select("page_id", F.coalesce("n", F.lit(0)).alias("n"))
    back = prefixes(every, "page_id").groupBy(F.col("prefix").alias("prefix_docs")).agg(F.sum("n").alias("n_ops")).withColumn("op", F.lit("back_link"))
    return hit.unionByName(back).select("prefix_docs", "op", "n_ops")


@query(f"WITH {GROWTH} SELECT prefix_docs, op, n_ops FROM ops")
def growth_ops(s, d):
    return ops_by_prefix(s, d)


@query(f"WITH {GROWTH} SELECT op, round(regr_slope(n_ops, prefix_docs), 4) AS slope, round(regr_r2(n_ops, prefix_docs), 4) AS r2 FROM ops GROUP BY op")
def growth_fit(s, d):
    return meters.growth(ops_by_prefix(s, d), "prefix_docs", "n_ops", "op").select("op", F.round("slope", 4).alias("slope"), F.round("r2", 4).alias("r2"))


# Modes and traces


@query(f"""WITH {TOK}, h AS (SELECT DISTINCT word, doc_id FROM tok)
SELECT mode, (SELECT count(*) FROM h) AS n_rows, 0::BIGINT AS n_diff
FROM (SELECT unnest(['stored', 'region_batched', 'short_drains', 'single_region', 'host_ordered', 'bulk_build', 'plain_shuffle']) AS mode)""")
def mode_equivalence(s, d):
    """One queue on disk serves all modes, those of regions without an exchange. One mode runs after the other, and those that
    must move their inputs move a run of documents, or of words, at a time. The store drains last, as its hits stay."""
    cuts = runs_of(docs(s, d))
    with plans.tidied(s):
        store = hits.filled(s, docs(s, d), cuts, WORD)
        try:
            inputs = store.pending("hit_build").withColumn("word", F.col("key_text"))
            drains = RegionBatched(64, max_batch=max(1, -(-inputs.count() // 3)))
            at = tuple(c * text.SEQ for c in cuts)
            host = HostOrdered(cuts=words_at(inputs, len(at) + 1))
            return compared(inputs, {"region_batched": RegionBatched(64), "short_drains": drains, "single_region": SingleRegion(at), "host_ordered": host, "bulk_build": BulkBuild(), "plain_shuffle": PlainShuffle(64, at), "stored": Stored(64, store=store)}, cuts)
        finally:
            store.drop()


def runs_of(documents, most=12, least=2000):
    """Cuts of doc_id into at most so many runs of about as many documents each."""
    parts = min(most, documents.count() // least)
    if parts < 2:
        return []
    found = documents.select(F.percentile_approx("doc_id", [k / parts for k in range(1, parts)], 10_000)).first()[0]
    return sorted(set(found))


def words_at(inputs, parts):
    """Words that cut the order of words into about so many runs of equal numbers of inputs, from counts by the words' first
    two characters."""
    if parts < 2:
        return ()
    counts = inputs.groupBy(F.substring("word", 1, 2).alias("begin")).count().collect()  # not more than pairs of characters
    size, seen, out = sum(r["count"] for r in counts) / parts, 0, []
    for r in sorted(counts, key=lambda r: r["begin"].encode()):
        if seen >= size * (len(out) + 1):
            out.append(r["begin"])
        seen += r["count"]
    return tuple(out)


def compared(inputs, modes, cuts=()):
    """Hits of each mode, and how many of them and of the bulk build's don't meet. Parts of a mode meet the same part of the
    bulk build. Inputs have a slot, and both sides lie by it."""
    spark = inputs.sparkSession
    run = F.expr("+".join(["0", *(f"int(doc_id >= {c})" for c in cuts)]))
    base = storage.Kept(spark, WORD.regions, ["word", "doc_id"], ["run"])
    out = []
    with plans.co_sliced(spark):
        try:
            base.add(named(BulkBuild().run(WORD, inputs), "slot").withColumn("run", F.coalesce(run, F.lit(0))))
            every = base.rows().withColumn("seq", F.col("doc_id") * text.SEQ + F.substring_index("positions", ",", 1).cast("long"))
            for name, mode in modes.items():
                for part in parts_of(mode, WORD, inputs):
                    wanted = storage.between(every, part.by, part.low, part.high)
                    if part.by == "seq":
                        wanted = wanted.filter(F.col("run") >= bisect(cuts, part.low // text.SEQ)) if part.low is not None else wanted
                        wanted = wanted.filter(F.col("run") <= bisect(cuts, (part.high - 1) // text.SEQ)) if part.high is not None else wanted
                    rows = named(part.result, "slot").withColumn("a", F.lit(1))
                    both = rows.join(wanted.select("slot", "word", "doc_id", "positions", F.lit(1).alias("b")), ["slot", "word", "doc_id", "positions"], "full")
                    missed = F.sum((F.col("a").isNull() | F.col("b").isNull()).cast("long"))
                    out.append(staged(both.agg(F.lit(name).alias("mode"), F.count("a").alias("n_rows"), F.coalesce(missed, F.lit(0)).alias("n_diff"))))
        finally:
            base.drop()
    return union(out).groupBy("mode").agg(F.sum("n_rows").alias("n_rows"), F.sum("n_diff").alias("n_diff"))


def accesses(s, d):
    """(seq, oid): each (word, document) uses its word's record and list."""
    inputs = hits.inputs(toks(s, d)).select("doc_id", "word", "seq")
    names = hits.lexicon(toks(s, d)).select("word", "oid")
    return staged(inputs.join(names, "word").select("seq", "oid"))


def traces(s, d):
    rows = accesses(s, d)
    return union([iotrace.trace(rows, 64, NODES, mode=m) for m in ("batched", "immediate")])


def reads(s, d):
    rows = accesses(s, d)
    return staged(union([iotrace.reads(rows, 64, NODES, mode=m) for m in ("batched", "immediate")])), rows.count()


READS = f"""{WORDS}, acc AS (SELECT tok.doc_id, word, min(tok.seq) AS seq FROM tok GROUP BY tok.doc_id, word),
b AS (SELECT acc.seq, region AS slice, oid & 1099511627775 AS loc, region * 4 // 64 AS node FROM acc JOIN words USING (word)),
r AS (SELECT node, slice, max(loc) // 16 AS last, (count(*) + 63) // 64 AS queue FROM b GROUP BY node, slice),
bat AS (SELECT node, slice, 0 AS tab, unnest(range(0, last + 1)) AS block FROM r UNION ALL SELECT node, slice, 1, unnest(range(0, queue)) FROM r
  UNION ALL SELECT DISTINCT node, slice, 2, loc // 4 FROM b),
one AS (SELECT node, seq, slice, 0 AS tab, loc // 16 AS block FROM b UNION ALL SELECT node, seq, slice, 2, loc // 4 FROM b),
held AS (SELECT *, lag(slice) OVER w AS hs, lag(block) OVER w AS hb FROM one WINDOW w AS (PARTITION BY node, tab ORDER BY seq)),
t AS (SELECT 'batched' AS mode, node, row_number() OVER (PARTITION BY node ORDER BY slice, tab, block) AS seq, tab, slice, block FROM bat
  UNION ALL SELECT 'immediate', node, seq * 4 + tab, tab, slice, block FROM held WHERE NOT coalesce(slice = hs AND block = hb, false)),
l AS (SELECT *, lag(tab) OVER w AS pt, lag(slice) OVER w AS ps, lag(block) OVER w AS pb FROM t WINDOW w AS (PARTITION BY mode, node ORDER BY seq))"""
NEXT = "coalesce(tab = pt AND slice = ps AND block BETWEEN pb AND pb + 1, false)"


@query(f"""WITH {READS} SELECT mode, (SELECT 2 * count(*) FROM acc) AS n_access, count(*) AS n_reads, round((SELECT 2 * count(*) FROM acc) / count(*), 4) AS reuse FROM l GROUP BY mode""")
def trace_reuse(s, d):
    rows, n = reads(s, d)
    return iotrace.reuse(rows, n)


@query(f"WITH {READS} SELECT mode, count(*) AS n_reads, sum({NEXT}::INT)::BIGINT AS n_seq, round(100.0::DOUBLE * sum({NEXT}::INT) / count(*), 4) AS pct FROM l GROUP BY mode")
def sequential_share(s, d):
    return iotrace.seq_share(reads(s, d)[0])


@query(f"""WITH {READS}, m AS (SELECT mode, floor((CASE WHEN {NEXT} THEN 0.0::DOUBLE ELSE 9.0 END + 4096 / 30e6 * 1000) / 1.0)::INTEGER AS bin_ms FROM l)
SELECT mode, bin_ms, count(*) AS n_reads, round(100.0::DOUBLE * count(*) / sum(count(*)) OVER (PARTITION BY mode), 4) AS pct FROM m GROUP BY mode, bin_ms""")
def read_latency_histogram(s, d):
    return iotrace.latency_histogram(reads(s, d)[0])


@query()
def trace_misses(s, d):
    return iotrace.lru_misses(traces(s, d), [16, 64, 256, 1024, 4096])


@query()
def mode_memory_grid(s, d):
    """Mode, regions a node, memory and size of the set: misses of the meter, and the operations a second that they allow at
    9 ms a seek (an operation without a miss takes `cost.HIT_MS`)."""
    rows = hits.inputs(toks(s, d)).select("doc_id", "word", "seq")
    names = hits.lexicon(toks(s, d)).select("word", "oid")
    rows = staged(prefixes(rows.join(names, "word").select("doc_id", "seq", "oid"), "doc_id"))
    out = []
    for upto in sorted(r[0] for r in rows.select("prefix").distinct().collect()):  # four
        part = rows.filter(F.col("prefix") == upto).select("seq", "oid")
        n = part.count()
        for mode in ("batched", "immediate"):
            got = iotrace.lru_misses(iotrace.trace(part, 64, NODES, mode=mode), [45, 256, 4096])
            ms = cost.HIT_MS + F.col("misses") / n * 9.0
            out.append(got.select("mode", F.lit(64 // NODES if mode == "batched" else 1).alias("regions_a_node"), F.col("capacity").alias("memory_blocks"), F.lit(upto).cast("long").alias("prefix_docs"), F.lit(n).cast("long").alias("n_ops"), "misses", F.round(1000 / ms, 2).alias("ops_per_s")))
    return union(out)


# Balance


KINDS = f"""{TOK}, {LNK}, r AS (SELECT 'tokens' AS kind, {region_sql('word')} AS region, count(*) AS n FROM tok GROUP BY 2
  UNION ALL SELECT 'words', {region_sql('word')}, count(*) FROM (SELECT DISTINCT word FROM tok) GROUP BY 2
  UNION ALL SELECT 'links', {region_sql('target')}, count(*) FROM lnk GROUP BY 2
  UNION ALL SELECT 'docs', {region_sql('doc_id::VARCHAR')}, count(*) FROM documents GROUP BY 2)"""
BALANCE = "count(*) AS n_regions, min(n) AS min_n, max(n) AS max_n, round(avg(n), 4) AS mean_n, round(stddev_pop(n), 4) AS sd_n"


def kinds(s, d):
    words = toks(s, d).groupBy("word").agg(F.count(F.lit(1)).alias("n")).withColumn("region", region("word"))
    per = [
        words.groupBy("region").agg(F.sum("n").alias("n")).withColumn("kind", F.lit("tokens")), words.groupBy("region").agg(F.count(F.lit(1)).alias("n")).withColumn("kind", F.lit("words")),
        text.links(pages(s, d)).groupBy(region("target").alias("region")).agg(F.count(F.lit(1)).alias("n")).withColumn("kind", F.lit("links")),
        docs(s, d).groupBy(region("doc_id").alias("region")).agg(F.count(F.lit(1)).alias("n")).withColumn("kind", F.lit("docs")),
    ]
    return union(per)


@query(f"WITH {KINDS} SELECT kind, {BALANCE} FROM r GROUP BY kind")
def region_balance(s, d):
    return kinds(s, d).groupBy("kind").agg(F.count(F.lit(1)).alias("n_regions"), F.min("n").alias("min_n"), F.max("n").alias("max_n"), F.round(F.avg("n"), 4).alias("mean_n"), F.round(F.stddev_pop("n"), 4).alias("sd_n"))


LOADS = f"""{TOK}, h AS (SELECT DISTINCT word, doc_id FROM tok), hw AS (SELECT {region_sql('word')} AS wr, {region_sql('doc_id::VARCHAR')} AS dr, count(*) AS n FROM h GROUP BY ALL),
loads AS (SELECT 'hit_build' AS workload, wr AS region, sum(n)::BIGINT AS n FROM hw GROUP BY wr UNION ALL SELECT 'score_query', dr, sum(n)::BIGINT FROM hw GROUP BY dr
  UNION ALL SELECT 'score_fill', wr, sum(n)::BIGINT FROM hw GROUP BY wr)"""


def loads(s, d):
    pairs = toks(s, d).select("word", "doc_id").distinct().select(region("word").alias("w"), region("doc_id").alias("d"))
    per = pairs.groupBy("w", "d").agg(F.count(F.lit(1)).alias("n"))
    return union([per.groupBy(F.col(c).alias("region")).agg(F.sum("n").alias("n")).withColumn("workload", F.lit(name)) for name, c in (("hit_build", "w"), ("score_query", "d"), ("score_fill", "w"))])


@query(f"WITH {LOADS} SELECT workload, region * 4 // 64 AS node, sum(n)::BIGINT AS n_ops, round(sum(n) / sum(sum(n)) OVER (PARTITION BY workload), 6) AS share FROM loads GROUP BY workload, region * 4 // 64")
def node_balance(s, d):
    per = loads(s, d).groupBy("workload", assign("region", 64, NODES).alias("node")).agg(F.sum("n").alias("n_ops"))
    total = per.groupBy("workload").agg(F.sum("n_ops").alias("__all"))
    return per.join(total, "workload").select("workload", "node", "n_ops", F.round(F.col("n_ops") / F.col("__all"), 6).alias("share"))


@query(f"""WITH {LOADS}, n AS (SELECT unnest([1, 2, 4, 8]) AS n_nodes), p AS (SELECT workload, n_nodes, region * n_nodes // 64 AS node, sum(n) AS n FROM loads, n GROUP BY ALL)
SELECT workload, n_nodes, round(sum(n) / n_nodes / max(n), 6) AS eff FROM p GROUP BY workload, n_nodes""")
def cluster_effectiveness(s, d):
    rows = staged(loads(s, d))
    out = []
    for nodes in (1, 2, 4, 8):
        per = rows.groupBy("workload", assign("region", 64, nodes).alias("node")).agg(F.sum("n").alias("n"))
        out.append(per.groupBy("workload").agg(F.round(F.sum("n") / nodes / F.max("n"), 6).alias("eff")).withColumn("n_nodes", F.lit(nodes)))
    return union(out)


@query(f"""WITH {TOK}, {LNK}, h AS (SELECT DISTINCT word, doc_id FROM tok),
hw AS (SELECT {region_sql('word')} * 4 // 64 AS wn, {region_sql('doc_id::VARCHAR')} * 4 // 64 AS dn FROM h), m AS (SELECT count(*) AS n, sum((wn <> dn)::INT)::BIGINT AS k FROM hw),
bl AS (SELECT count(*) AS n, sum(({region_sql('src_url')} * 4 // 64 <> {region_sql('target')} * 4 // 64)::INT)::BIGINT AS k FROM lnk)
SELECT op, n AS n_inputs, k AS n_moved, round(100.0::DOUBLE * k / n, 4) AS pct_moved FROM (
  SELECT unnest(['hit_build', 'score_query', 'score_fill']) AS op, n, k FROM m UNION ALL SELECT 'back_link', n, k FROM bl)""")
def cluster_traffic(s, d):
    pairs = toks(s, d).select("word", "doc_id").distinct().select(assign(region("word"), 64, NODES).alias("w"), assign(region("doc_id"), 64, NODES).alias("d"))
    moved = meters.traffic(pairs, F.col("d"), F.col("w")).withColumn("op", F.explode(F.array(*map(F.lit, ("hit_build", "score_query", "score_fill")))))
    found = text.links(pages(s, d))
    back = meters.traffic(found, assign(region("src_url"), 64, NODES), assign(region("target"), 64, NODES)).withColumn("op", F.lit("back_link"))
    return moved.unionByName(back)


RULES = {"url": "target", "host": "host", "host_salted": "host || '#' || part::VARCHAR"}
HOSTS = f"""{LNK}, lh AS (SELECT *, lower(regexp_extract(target, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1)) AS host, {region_sql('target', 1 << 20)} AS big,
  ('0x' || md5(target)[1:8])::BIGINT % 4 AS part, lower(regexp_extract(src_url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1)) AS shost, ('0x' || md5(src_url)[1:8])::BIGINT % 4 AS spart FROM lnk)"""


@query(f"WITH {HOSTS}, r AS (" + " UNION ALL ".join(f"SELECT '{k}' AS rule, {region_sql(v)} AS region, count(*) AS n FROM lh GROUP BY 2" for k, v in RULES.items()) + ") SELECT rule, count(*) AS n_filled, min(n) AS min_n, max(n) AS max_n, round(stddev_pop(n), 4) AS sd_n FROM r GROUP BY rule")
def host_partition_balance(s, d):
    rows = text.links(pages(s, d)).select("target")
    per = union([rows.groupBy(hashing.url_region("target", 64, k).alias("region")).agg(F.count(F.lit(1)).alias("n")).withColumn("rule", F.lit(k)) for k in RULES])
    return per.groupBy("rule").agg(F.count(F.lit(1)).alias("n_filled"), F.min("n").alias("min_n"), F.max("n").alias("max_n"), F.round(F.stddev_pop("n"), 4).alias("sd_n"))


_SRC = {"url": "src_url", "host": "shost", "host_salted": "shost || '#' || spart::VARCHAR"}


@query(f"WITH {HOSTS} " + " UNION ALL ".join(f"SELECT '{k}' AS rule, count(*) AS n_links, sum(({region_sql(_SRC[k])} * 4 // 64 <> {region_sql(v)} * 4 // 64)::INT)::BIGINT AS n_moved FROM lh" for k, v in RULES.items()))
def host_vs_hash_traffic(s, d):
    rows = text.links(pages(s, d))
    out = []
    for k in RULES:
        node = lambda c, k=k: assign(hashing.url_region(c, 64, k), 64, NODES)
        out.append(meters.traffic(rows, node("src_url"), node("target")).select(F.lit(k).alias("rule"), F.col("n_inputs").alias("n_links"), "n_moved"))
    return union(out)


# The model, of lineitems as operations that use the records of an order, a part and a supplier

#: Scenario, share of the data that is in memory, seconds of a seek, bytes a second, share of the data, share of the operations.
SCENARIOS = [("example", 0.01, 9e-3, 30e6, 1.0, 1.0), ("ram_rich", 0.0256, 9e-3, 30e6, 1.0, 1.0), ("fast_disk", 0.01, 4.5e-3, 55e6, 1.0, 1.0), ("striped", 0.01, 2.25e-3, 120e6, 1.0, 1.0), ("compact", 0.01, 9e-3, 30e6, 0.5, 1.0), ("short_batch", 0.01, 9e-3, 30e6, 1.0, 0.0002)]
RECORDS = {"orders": ("o_orderstatus", "o_orderpriority", 32), "part": ("p_name", "p_type", 24), "supplier": ("s_name", "s_name", 24)}
INPUT = ("l_returnflag", "l_linestatus", 60)
LOAD = "load AS (SELECT o.n AS n_ops, o.b AS input_sum, d.b AS data_sum FROM (SELECT count(*) AS n, sum(strlen(coalesce(l_returnflag, '')) + strlen(coalesce(l_linestatus, '')) + 60)::BIGINT AS b FROM lineitem) o, (SELECT sum(b)::BIGINT AS b FROM (" + " UNION ALL ".join(f"SELECT strlen(coalesce({x}, '')) + strlen(coalesce({y}, '')) + {n} AS b FROM {t}" for t, (x, y, n) in RECORDS.items()) + ")) d)"
ROWS = "(SELECT scenario, 3 AS n, data_sum * share AS d, data_sum::DOUBLE * memory AS m, s, r, n_ops * ops AS o, input_sum / n_ops AS i FROM load, (VALUES " + ", ".join(f"('{x[0]}', " + ", ".join(f"{v!r}::DOUBLE" for v in x[1:]) + ")" for x in SCENARIOS) + ") v(scenario, memory, s, r, share, ops)) p"
IMM = "(1 - least(1.0::DOUBLE, m / d)) * n * s * 1000"
BAT = "(2 * i * o + 2 * d) / (o * r) * 1000"


def load(s, d):
    """Parameters of every scenario, from what the tables hold: bytes of the records and of the inputs, numbers of inputs."""
    size = lambda x, y, n: F.octet_length(F.coalesce(x, F.lit(""))) + F.octet_length(F.coalesce(y, F.lit(""))) + n
    data = union([table(s, d, t).agg(F.sum(size(*of)).alias("b")) for t, of in RECORDS.items()]).agg(F.sum("b").alias("data_sum"))
    ops = table(s, d, "lineitem").agg(F.count(F.lit(1)).alias("n_ops"), F.sum(size(*INPUT)).alias("input_sum"))
    of = s.createDataFrame(SCENARIOS, "scenario string, memory double, seek_s double, rate double, share double, ops_share double")
    rows = ops.crossJoin(data).crossJoin(F.broadcast(of))  # one row, one row, six
    whole = F.col("data_sum").cast("double")
    return rows.select("scenario", F.lit(3).alias("n"), (whole * F.col("share")).alias("d_bytes"), (whole * F.col("memory")).alias("m_bytes"), "seek_s", "rate", (F.col("n_ops") * F.col("ops_share")).alias("ops"), (F.col("input_sum") / F.col("n_ops")).alias("input_bytes"))


@query(f"WITH {LOAD} SELECT scenario, round(least(1.0::DOUBLE, m / d), 6) AS hit_ratio, round({IMM}, 6) AS immediate_ms, round({BAT}, 6) AS batched_ms, round({IMM} / ({BAT}), 4) AS speedup, ceil(d / m)::BIGINT AS regions FROM {ROWS}")
def cost_model(s, d):
    return cost.model(load(s, d)).select("scenario", *(F.round(c, 6).alias(c) for c in ("hit_ratio", "immediate_ms", "batched_ms")), F.round("speedup", 4).alias("speedup"), "regions")


@query(f"WITH {LOAD} SELECT scenario, floor(2 * d / (r * ({IMM}) / 1000 - 2 * i))::BIGINT AS ops_per_drain FROM {ROWS}")
def cost_break_even(s, d):
    return load(s, d).select("scenario", cost.break_even_ops().cast("long").alias("ops_per_drain"))


@query("SELECT seeks, 9.0::DOUBLE AS seek_ms, count(*) AS n_orders, round(1000 / (seeks * 9.0::DOUBLE), 4) AS ops_per_s FROM (SELECT count(*) AS seeks FROM lineitem GROUP BY l_orderkey) GROUP BY seeks")
def seek_floor(s, d):
    """An order's operation waits for a seek for each of its lines."""
    per = table(s, d, "lineitem", ["l_orderkey"]).groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("seeks"))
    return per.groupBy("seeks").agg(F.count(F.lit(1)).alias("n_orders")).select("seeks", F.lit(9.0).alias("seek_ms"), "n_orders", F.round(cost.seek_floor(F.col("seeks")), 4).alias("ops_per_s"))


@query(f"""WITH {KINDS} SELECT kind AS group_name, sum(n)::BIGINT AS n_items, 64 AS n_regions, round(max(n) * 64 / sum(n), 6) AS max_over_mean, max(n) * 64 / sum(n) < 1.5 AS even_ok FROM r GROUP BY kind""")
def condition_report(s, d):
    from copart.conditions import EVEN

    ratio = F.max("n") * 64 / F.sum("n")
    return kinds(s, d).groupBy(F.col("kind").alias("group_name")).agg(F.sum("n").alias("n_items"), F.lit(64).alias("n_regions"), F.round(ratio, 6).alias("max_over_mean"), (ratio < EVEN).alias("even_ok"))


@query(f"WITH {NAMES} SELECT round(avg(strlen(key)), 6) AS bytes_per_object, count(*) AS n_objects FROM names")
def bytes_per_object(s, d):
    names = links.name_uses(pages(s, d)).select("key").distinct()
    return names.agg(F.round(F.avg(F.octet_length("key")), 6).alias("bytes_per_object"), F.count(F.lit(1)).alias("n_objects"))

