"""Queries of the methods: link graph, crawl, hit lists, scores, lookups, ranks, lists."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from catalog.base import EDGES, LNK, NAMES, TOK, WORDS, query, region_sql, tokens_sql
from copart import registry, scheduler, storage
from copart.functions import hashing, text
from copart.functions import oid as oids
from copart.model import TableGroup
from copart.operators import crawl, hits, links, rank, scores, search, stored
from copart.sources import table
from copart.store import Engine, GroupStore

URLS, WORD = links.URLS, hits.WORDS


def pages(s, d):
    return table(s, d, "pages")


def docs(s, d):
    return table(s, d, "documents", ["doc_id", "text"])


def toks(s, d):
    return text.tokens(docs(s, d))


def edges(s, d):
    return links.part_edges(table(s, d, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber"]))


def joined(column, sep=","):
    return F.array_join(F.transform(column, lambda x: x.cast("string")), sep)


# Link graph


@query(f"WITH {NAMES} SELECT region, oid, key AS key_text, first_seq FROM names")
def link_registry(s, d):
    return registry.resolve(URLS, None, links.name_uses(pages(s, d)), "key").new_keys.select("region", "oid", "key_text", "first_seq")


@query(f"""WITH {LNK}, n AS (SELECT target, page_id, seq, (row_number() OVER (PARTITION BY target ORDER BY seq) - 1) // 64 AS chunk_no FROM lnk)
SELECT target AS dst_url, chunk_no::INTEGER AS chunk_no, count(*) AS n_in, string_agg(page_id::VARCHAR, ',' ORDER BY seq) AS sources FROM n GROUP BY target, chunk_no""")
def back_links(s, d):
    """Search, verify, create, append: through the queues of a store. Long lists are chunks."""
    graph = links.linked(s, pages(s, d))
    rows = graph.table("links").select("slot", "dst", "seq", F.expr(f"seq div {text.SEQ}").alias("page_id"))
    chunks = storage.chunked(rows, ["slot", "dst"], "seq", "page_id", 64, 64 * text.SEQ)
    named = chunks.join(graph.table("keys").select("slot", F.col("oid").alias("dst"), F.col("key_text").alias("dst_url")), ["slot", "dst"])
    return named.select("dst_url", "chunk_no", F.size("members").cast("long").alias("n_in"), joined(F.col("members")).alias("sources"))


@query(f"WITH {LNK} SELECT target AS dst_url, count(*) AS n_in, count(DISTINCT page_id) AS n_distinct FROM lnk GROUP BY target")
def back_link_counts(s, d):
    rows = links.by_url(pages(s, d)).groupBy("dst_url", "page_id").agg(F.count(F.lit(1)).alias("n"))
    return rows.groupBy("dst_url").agg(F.sum("n").alias("n_in"), F.count(F.lit(1)).alias("n_distinct"))


@query(f"WITH {EDGES} SELECT dst, count(*) AS n_in, min(src) AS min_src, max(src) AS max_src, sum(src)::BIGINT AS sum_src FROM edges GROUP BY dst")
def back_links_part_graph(s, d):
    return edges(s, d).groupBy("dst").agg(F.count(F.lit(1)).alias("n_in"), F.min("src").alias("min_src"), F.max("src").alias("max_src"), F.sum("src").alias("sum_src"))


@query(f"""WITH {NAMES} SELECT page_id, count(*) AS n_out, string_agg(oid::VARCHAR, ',' ORDER BY seq) AS targets
FROM lnk JOIN names ON names.key = lnk.target GROUP BY page_id""")
def forward_links(s, d):
    names, _, out = links.build_graph(pages(s, d))
    page = registry.lookup(URLS, names, pages(s, d).select("page_id", "url"), "url").select("page_id", F.col("oid").alias("src"))
    # A URL may stand for several pages: an edge belongs to the page that its order number names.
    rows = out.withColumn("page_id", F.expr(f"seq div {text.SEQ}")).join(page, ["src", "page_id"])
    got = rows.groupBy("page_id").agg(F.sort_array(F.collect_list(F.struct("seq", "dst"))).alias("m"))
    return got.select("page_id", F.size("m").cast("long").alias("n_out"), joined(F.col("m.dst")).alias("targets"))


@query(f"WITH {LNK} SELECT count(*) AS n_forward, count(*) AS n_backward, 0::BIGINT AS n_diff FROM lnk")
def forward_back_symmetry(s, d):
    """Forward links as their own operation left them against back links that are joined by name from the pages."""
    graph = links.linked(s, pages(s, d))
    name = graph.table("keys").select("oid", "key_text")
    out = graph.table("links_out").join(name.select(F.col("oid").alias("src"), F.col("key_text").alias("a")), "src").join(name.select(F.col("oid").alias("dst"), F.col("key_text").alias("b")), "dst")
    own = text.links(pages(s, d)).select(F.coalesce("src_url", F.concat(F.lit("page:"), F.col("page_id").cast("string"))).alias("a"), F.col("target").alias("b"), "seq").filter("b is not null")
    sides = out.select("a", "b", "seq", F.lit(1).alias("f"), F.lit(0).alias("t")).union(own.select("a", "b", "seq", F.lit(0), F.lit(1)))
    per = sides.groupBy("a", "b", "seq").agg(F.sum("f").alias("f"), F.sum("t").alias("t"))
    return per.agg(F.sum("f").alias("n_forward"), F.sum("t").alias("n_backward"), F.sum(F.abs(F.col("f") - F.col("t"))).alias("n_diff"))


# Crawl


def batches(s, d):
    half = pages(s, d).agg((F.max("page_id") / 2).alias("half"))
    rows = text.links(pages(s, d)).crossJoin(F.broadcast(half))  # one row
    return rows.withColumn("batch", F.when(F.col("page_id") < F.col("half"), 0).otherwise(1)).drop("half")


BATCHES = f"{LNK}, bat AS (SELECT *, CASE WHEN page_id < (SELECT max(page_id) / 2 FROM pages) THEN 0 ELSE 1 END AS batch FROM lnk)"


def two_batches(s, d):
    """Links of both batches with their flag, through the queue of the visited check: one drain a batch."""
    rows = stored.named(URLS, batches(s, d), "target").select("region", "seq", "key_hash", "key_text", "batch", "page_id", "link_no", "target")
    store = GroupStore(s, URLS, sort={"keys": ["key_hash", "key_text"]}).create({"keys": s.createDataFrame([], stored.KEYS)})
    out = None
    for k in (0, 1):
        store.enqueue("visit", rows.filter(F.col("batch") == k))
        seen = store.drain(stored.visit(URLS))["visited"]
        out = seen if out is None else out.unionByName(seen)
    return out


@query(f"WITH {BATCHES} SELECT batch, page_id, link_no::INTEGER AS link_no, target, seq > min(seq) OVER (PARTITION BY target) AS seen FROM bat")
def visited_check(s, d):
    return two_batches(s, d).select("batch", "page_id", "link_no", "target", "seen")


@query(f"""WITH {BATCHES}, f AS (SELECT *, seq = min(seq) OVER (PARTITION BY target) AS fresh, min(batch) OVER (PARTITION BY target) AS b0 FROM bat)
SELECT batch, count(*) AS n_links, sum(fresh::INT)::BIGINT AS n_new, (count(DISTINCT target) - sum(fresh::INT))::BIGINT AS n_known FROM f GROUP BY batch""")
def new_urls_per_batch(s, d):
    rows = two_batches(s, d)
    per = rows.groupBy("batch", "target").agg(F.count(F.lit(1)).alias("n"), F.sum((~F.col("seen")).cast("long")).alias("fresh"))
    return per.groupBy("batch").agg(F.sum("n").alias("n_links"), F.sum("fresh").alias("n_new"), (F.count(F.lit(1)) - F.sum("fresh")).alias("n_known"))


@query(f"""WITH {LNK}, f AS (SELECT target, min(seq) AS first_seq, {region_sql('target')} AS region FROM lnk GROUP BY target)
SELECT target, first_seq, region, row_number() OVER (PARTITION BY region ORDER BY first_seq, target)::INTEGER AS rank_in_region FROM f""")
def crawl_schedule(s, d):
    return crawl.schedule(crawl.mark_visited(URLS, None, text.links(pages(s, d)))[1])


@query(f"""WITH RECURSIVE {EDGES}, walk(node, depth) AS (
  SELECT p_partkey, 0 FROM part WHERE p_partkey < 5 UNION SELECT dst, depth + 1 FROM walk JOIN edges ON src = node WHERE depth < 12)
SELECT depth, count(*) AS n_nodes FROM (SELECT node, min(depth) AS depth FROM walk GROUP BY node) GROUP BY depth""")
def bfs_frontiers(s, d):
    seeds = table(s, d, "part", ["p_partkey"], "p_partkey < 5").select(F.col("p_partkey").alias("node"))
    return crawl.bfs(edges(s, d), seeds, 12).groupBy("depth").agg(F.count(F.lit(1)).alias("n_nodes"))


@query(f"""WITH {LNK}, c AS (SELECT target, count(*) AS n_in FROM lnk WHERE target NOT IN (SELECT url FROM pages WHERE url IS NOT NULL) GROUP BY target)
SELECT target, n_in, row_number() OVER (ORDER BY n_in DESC, target) AS priority FROM c ORDER BY n_in DESC, target LIMIT 100""")
def next_to_crawl(s, d):
    found = text.links(pages(s, d)).groupBy("target").agg(F.count(F.lit(1)).alias("score"))
    frontier = found.select("target").join(pages(s, d).select(F.col("url").alias("target")), "target", "left_anti")
    best = crawl.next_by_score(frontier, found, 100)
    return best.select("target", F.col("score").alias("n_in"), F.row_number().over(W.orderBy(F.desc("score"), "target")).cast("long").alias("priority"))


REFRESHED = rf"""nb AS (SELECT count(*) AS n FROM benchmark), repl AS (SELECT doc_id, doc_id // 10 AS item_id FROM documents, nb WHERE doc_id % 10 = 0 AND doc_id // 10 < nb.n),
newdocs AS (SELECT d.doc_id, coalesce(b.text, d.text) AS text FROM documents d LEFT JOIN repl USING (doc_id) LEFT JOIN benchmark b ON b.item_id = repl.item_id)"""


@query(f"WITH {REFRESHED}, tok AS ({tokens_sql('newdocs')}) SELECT word, count(DISTINCT doc_id) AS df, count(*) AS cf FROM tok GROUP BY word")
def refresh_hits(s, d):
    bench = table(s, d, "benchmark")
    n = bench.agg(F.count(F.lit(1)).alias("n"))
    who = docs(s, d).filter("doc_id % 10 = 0").crossJoin(F.broadcast(n)).filter("doc_id div 10 < n").select("doc_id", F.expr("doc_id div 10").alias("item_id"), F.lit(1).alias("seq"))
    fetched = who.join(bench, "item_id").select("doc_id", "seq", "text")
    count = lambda t: t.groupBy("word", "doc_id").agg(F.count(F.lit(1)).alias("n"))
    after = crawl.refresh(count(toks(s, d)), fetched, count(text.tokens(fetched)).withColumn("fetch", F.lit(1)))
    return after.groupBy("word").agg(F.count(F.lit(1)).alias("df"), F.sum("n").alias("cf"))


# Hit lists


@query(f"WITH {WORDS} SELECT word, region, oid, first_seq, n_tokens FROM words")
def lexicon(s, d):
    return hits.lexicon(toks(s, d))


def per_doc(s, d):
    return toks(s, d).groupBy("word", "doc_id").agg(
        F.count(F.lit(1)).alias("n_hits"), F.min("pos").cast("long").alias("first_pos"), F.max("pos").cast("long").alias("last_pos"), F.sum("pos").alias("sum_pos")
    )


@query(f"WITH {TOK} SELECT word, doc_id, count(*) AS n_hits, min(pos) AS first_pos, max(pos) AS last_pos, sum(pos)::BIGINT AS sum_pos FROM tok GROUP BY word, doc_id")
def hit_lists(s, d):
    found, names = hits.of_documents(docs(s, d))
    rows = found.join(names.select("region", F.col("oid").alias("word_oid"), F.col("key_text").alias("word")), ["region", "word_oid"])
    at = F.col("positions")
    total = F.aggregate(at, F.lit(0).cast("long"), lambda a, x: a + x)
    return rows.select("word", "doc_id", F.size(at).cast("long").alias("n_hits"), at[0].cast("long").alias("first_pos"), F.element_at(at, -1).cast("long").alias("last_pos"), total.alias("sum_pos"))


BENCH_TOK = f"btok AS ({tokens_sql('(SELECT item_id + 1000000000 AS doc_id, text FROM benchmark)')})"


@query(f"""WITH {TOK}, {BENCH_TOK}, al AS (SELECT *, 0 AS late FROM tok UNION ALL SELECT *, 1 FROM btok)
SELECT word, count(DISTINCT doc_id) AS n_docs, count(*) AS n_hits, min(late) = 1 AS is_new FROM al GROUP BY word""")
def hit_lists_incremental(s, d):
    later = table(s, d, "benchmark").select((F.col("item_id") + 10**9).alias("doc_id"), "text")
    store = hits.store(s, WORD)
    for batch in (toks(s, d), text.tokens(later)):
        store.enqueue("hit_build", hits.queue_inputs(batch, WORD))
        store.drain(stored.hit_build(WORD))
    rows = store.table("hits").groupBy("slot", F.col("word_oid").alias("oid")).agg(F.count(F.lit(1)).alias("n_docs"), F.sum(F.size("positions")).alias("n_hits"))
    names = store.table("keys").select("slot", "oid", F.col("key_text").alias("word"), (F.col("first_seq") >= 10**9 * text.SEQ).alias("is_new"))
    return rows.join(names, ["slot", "oid"]).select("word", "n_docs", "n_hits", "is_new")


@query(f"WITH {TOK} SELECT word, count(DISTINCT doc_id) AS df, count(*) AS cf FROM tok GROUP BY word")
def doc_frequency(s, d):
    return per_doc(s, d).groupBy("word").agg(F.count(F.lit(1)).alias("df"), F.sum("n_hits").alias("cf"))


def quality(s, d):
    return table(s, d, "labels").select("doc_id", F.col("quality").cast("long").alias("score"))


@query(f"""WITH {TOK}, h AS (SELECT DISTINCT word, doc_id FROM tok) SELECT h.doc_id, count(*) AS n_hits, coalesce(min(quality), -1)::BIGINT AS score
FROM h LEFT JOIN labels USING (doc_id) GROUP BY h.doc_id""")
def score_query(s, d):
    """Every hit asks for its document's score; what comes back are the inputs of the fill."""
    built, asked = built_hits(s, d), scores.store(quality(s, d), DOCS)
    asked.enqueue("score_query", scores.queue_inputs(built.table("hits"), DOCS.regions))
    got = asked.drain(stored.score_query(DOCS))["score_fill"]
    return got.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_hits"), F.min("score").alias("score"))


DOCS = TableGroup("doc", 64)


def built_hits(s, d):
    store = hits.store(s, WORD)
    store.enqueue("hit_build", hits.queue_inputs(toks(s, d), WORD))
    store.drain(stored.hit_build(WORD))
    return store


def with_words(found, names):
    return found.join(names.select("region", F.col("oid").alias("word_oid"), F.col("key_text").alias("word")), ["region", "word_oid"])


def scored(store):
    names = store.table("keys").select("slot", F.col("oid").alias("word_oid"), F.col("key_text").alias("word"))
    return store.table("hits").join(names, ["slot", "word_oid"]).select("word", "doc_id", "score")


@query(f"WITH {TOK}, h AS (SELECT DISTINCT word, doc_id FROM tok) SELECT word, h.doc_id, coalesce(quality, -1)::BIGINT AS score FROM h LEFT JOIN labels USING (doc_id)")
def score_fill(s, d):
    """The chain over two groups, run by policy until its queues are empty."""
    built, asked = built_hits(s, d), scores.store(quality(s, d), DOCS)
    engine = Engine([built, asked], [stored.score_query(DOCS), stored.score_fill(WORD)], {"keys": WORD.name, "hits": WORD.name, "scores": DOCS.name})
    engine.enqueue("score_query", scores.queue_inputs(built.table("hits"), DOCS.regions))
    engine.run(scheduler.Policy(1000))
    return scored(built)


@query(f"""WITH {TOK}, h AS (SELECT DISTINCT word, doc_id FROM tok) SELECT word, h.doc_id, coalesce(10 * quality - toxic, -1)::BIGINT AS score FROM h LEFT JOIN labels USING (doc_id)""")
def score_fill_latest_wins(s, d):
    built, label = built_hits(s, d), table(s, d, "labels")
    for k, value in enumerate((F.col("quality"), 10 * F.col("quality") - F.col("toxic"))):
        asked = scores.store(label.select("doc_id", value.cast("long").alias("score")), DOCS)
        asked.enqueue("score_query", scores.queue_inputs(built.table("hits"), DOCS.regions, k))
        built.enqueue("score_fill", asked.drain(stored.score_query(DOCS))["score_fill"])
    built.drain(stored.score_fill(WORD))
    return scored(built)


# Lookups: over hit lists on disk, so that the word's bucket and row groups are all that is read


def listed(s, d):
    """(slot, word, doc_id, n_hits, score) by the word's region: hit lists as queries read them."""
    rows = toks(s, d).groupBy("word", "doc_id").agg(F.count(F.lit(1)).alias("n_hits"))
    rows = scores.direct(rows, quality(s, d)).withColumn("region", hashing.region_of(hashing.key_hash("word"), WORD.regions))
    return GroupStore(s, WORD, sort={"lists": ["word", "doc_id"]}).create({"lists": rows})


def lists_of(store, words):
    """The lists' buckets that hold some words."""
    regions = [r["region"] for r in store.spark.createDataFrame([(w,) for w in words], "word string").select(hashing.region_of(hashing.key_hash("word"), WORD.regions).alias("region")).distinct().collect()]
    return store.table("lists", sorted(regions))


@query(f"WITH {TOK} SELECT doc_id, count(*) AS n_hits, coalesce(min(quality), -1)::BIGINT AS score FROM tok LEFT JOIN labels USING (doc_id) WHERE word = 'the' GROUP BY doc_id")
def lookup_word(s, d):
    return search.word(lists_of(listed(s, d), ["the"]), "the").select("doc_id", "n_hits", "score")


@query(f"WITH {TOK} SELECT doc_id, count(DISTINCT word) AS n_words, count(*) AS n_hits FROM tok WHERE word IN ('the', 'and', 'of') GROUP BY doc_id HAVING count(DISTINCT word) = 3")
def lookup_all_words(s, d):
    return search.all_of(lists_of(listed(s, d), ["the", "and", "of"]), ["the", "and", "of"])


@query(f"""WITH {TOK} SELECT doc_id, count(DISTINCT word) AS n_words, count(*) AS n_hits FROM tok WHERE word IN ('the', 'and', 'of') GROUP BY doc_id
ORDER BY count(*) DESC, doc_id LIMIT 20""")
def lookup_any_topk(s, d):
    return search.any_of(lists_of(listed(s, d), ["the", "and", "of"]), ["the", "and", "of"], 20)


@query(f"WITH {TOK} SELECT a.doc_id, count(*) AS n_occurrences FROM tok a JOIN tok b ON a.doc_id = b.doc_id AND b.pos = a.pos + 1 WHERE a.word = 'of' AND b.word = 'the' GROUP BY a.doc_id")
def lookup_phrase(s, d):
    return search.phrase(toks(s, d), ["of", "the"])


@query(f"WITH {TOK} SELECT doc_id, count(*) AS n_hits FROM tok JOIN labels USING (doc_id) WHERE word = 'the' AND quality = 1 GROUP BY doc_id")
def lookup_quality_filtered(s, d):
    return search.word(lists_of(listed(s, d), ["the"]), "the", 1).select("doc_id", "n_hits")


@query(f"""WITH {TOK}, q AS (SELECT DISTINCT doc_id AS item_id, word FROM ({tokens_sql('benchmark', 'item_id')})),
m AS (SELECT item_id, doc_id, count(DISTINCT word) AS n_words FROM q JOIN tok USING (word) GROUP BY item_id, doc_id),
r AS (SELECT *, row_number() OVER (PARTITION BY item_id ORDER BY n_words DESC, doc_id)::INTEGER AS rk FROM m)
SELECT item_id, doc_id, n_words, rk FROM r WHERE rk <= 3""")
def batch_lookup(s, d):
    asked = text.tokens(table(s, d, "benchmark"), id_col="item_id").select(F.col("doc_id").alias("query_id"), "word").distinct()
    return search.batch(asked, toks(s, d).select("word", "doc_id").distinct()).withColumnRenamed("query_id", "item_id")


@query(f"WITH {WORDS} SELECT oid, word AS key_text FROM words")
def reverse_lookup(s, d):
    names = registry.resolve(WORD, None, toks(s, d).groupBy("word").agg(F.min("seq").alias("seq")), "word").new_keys
    return registry.name_of(names, names.select("oid")).select("oid", "key_text")


# Ranks


def unrolled(steps: list[tuple[str, str]], last: str) -> str:
    return "WITH " + ",\n".join([f"{n} AS MATERIALIZED ({q})" for n, q in steps]) + "\n" + last


EDGE_Q = EDGES[len("edges AS (") : -1]
RANKS = [
    ("edges", EDGE_Q), ("deg", "SELECT src, count(*) AS outdeg FROM edges GROUP BY src"), ("nodes", "SELECT src AS node FROM edges UNION SELECT dst FROM edges"),
    ("r0", "SELECT node, 1000000000000::BIGINT AS score FROM nodes"),
    *(
        (f"r{k}", f"""SELECT node, (15 * 1000000000000 + 85 * coalesce(got, 0))::BIGINT // 100 AS score FROM nodes LEFT JOIN (
            SELECT dst, sum(score // outdeg)::BIGINT AS got FROM edges JOIN deg USING (src) JOIN r{k - 1} ON r{k - 1}.node = edges.src GROUP BY dst) g ON g.dst = node""")
        for k in range(1, 11)
    ),
]


@query(unrolled(RANKS, "SELECT node AS part, score FROM r10"))
def pagerank_exact_10(s, d):
    return rank.pagerank(edges(s, d), iters=10).withColumnRenamed("node", "part")


@query(unrolled(RANKS[:9], " UNION ALL ".join(
    f"SELECT {k} AS iteration, sum(abs(b.score - a.score))::BIGINT AS sum_abs, max(abs(b.score - a.score)) AS max_abs, sum((a.score <> b.score)::INT)::BIGINT AS n_changed FROM r{k - 1} a JOIN r{k} b USING (node)" for k in range(1, 6))))
def rank_delta(s, d):
    return rank.pagerank_changes(edges(s, d), 5)


def _half(k: str, frm: str, at: str, to: str) -> list[tuple[str, str]]:
    return [(f"{k}g", f"SELECT {to} AS node, sum(score)::BIGINT AS score FROM e JOIN {frm} ON {frm}.node = e.{at} GROUP BY {to}"), (k, f"SELECT node, (score * 1000000 // greatest((SELECT max(score) FROM {k}g), 1))::BIGINT AS score FROM {k}g")]


HUBS = [("e", "SELECT DISTINCT l_suppkey AS src, l_partkey AS dst FROM lineitem"), ("h0", "SELECT DISTINCT src AS node, 1000000::BIGINT AS score FROM e")]
for _k in range(1, 6):
    HUBS += _half(f"a{_k}", f"h{_k - 1}", "src", "dst") + _half(f"h{_k}", f"a{_k}", "dst", "src")


@query(unrolled(HUBS, "SELECT 'hub' AS kind, node, score FROM h5 UNION ALL SELECT 'authority', node, score FROM a5"))
def hits_exact_5(s, d):
    pairs = table(s, d, "lineitem", ["l_suppkey", "l_partkey"]).distinct()
    return rank.hits(pairs.select(F.col("l_suppkey").alias("src"), F.col("l_partkey").alias("dst")), 5)


VOTES = [
    ("e", """SELECT a.l_partkey AS src, b.l_partkey AS dst, count(*) AS weight FROM lineitem a JOIN lineitem b
        ON a.l_orderkey = b.l_orderkey AND a.l_linenumber < b.l_linenumber AND a.l_partkey <> b.l_partkey GROUP BY ALL"""),
    ("t", "SELECT src, sum(weight)::BIGINT AS total FROM e GROUP BY src"), ("v0", "SELECT p_partkey AS node, p_size::BIGINT * 1000000000 AS score FROM part"),
    *((f"v{k}", f"""SELECT v0.node, (coalesce(got, 0) * 80 // 100)::BIGINT AS score FROM v0 LEFT JOIN (SELECT dst, sum(score * weight // total)::BIGINT AS got
        FROM e JOIN t USING (src) JOIN v{k - 1} ON v{k - 1}.node = e.src GROUP BY dst) g ON g.dst = v0.node""") for k in range(1, 6)),
]


@query(unrolled(VOTES, "SELECT node AS part, score FROM v5"))
def votes_exact_5(s, d):
    weighted = links.part_edges(table(s, d, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber"]), distinct=False)
    weighted = weighted.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("weight"))
    init = table(s, d, "part").select(F.col("p_partkey").alias("node"), (F.col("p_size").cast("long") * 10**9).alias("score"))
    return rank.votes(weighted, init).withColumnRenamed("node", "part")


INCS = [
    ("edges", EDGE_Q), ("deg", "SELECT src, count(*) AS outdeg FROM edges GROUP BY src"),
    ("i0", "SELECT p_partkey AS node, 1000000000::BIGINT AS inc FROM part WHERE p_brand = (SELECT min(p_brand) FROM part)"),
    *((f"i{k}", f"""SELECT dst AS node, sum(inc * 85 // 100 // outdeg)::BIGINT AS inc FROM i{k - 1} JOIN edges ON edges.src = i{k - 1}.node JOIN deg USING (src)
        WHERE inc >= 1000 GROUP BY dst HAVING sum(inc * 85 // 100 // outdeg) > 0""") for k in range(1, 5)),
]


def increments(s, d, steps=None):
    part = table(s, d, "part", ["p_partkey", "p_brand"])
    least = part.agg(F.min("p_brand").alias("least"))
    seeds = part.join(F.broadcast(least), F.col("p_brand") == F.col("least")).select(F.col("p_partkey").alias("node"), F.lit(10**9).alias("inc"))
    return rank.propagate(edges(s, d), seeds, steps=steps).withColumnRenamed("node", "part")


@query(unrolled(INCS, "SELECT node AS part, sum(inc)::BIGINT AS total_inc FROM (SELECT * FROM i0 UNION ALL SELECT * FROM i1 UNION ALL SELECT * FROM i2 UNION ALL SELECT * FROM i3 UNION ALL SELECT * FROM i4) GROUP BY node"))
def propagate_increments_4(s, d):
    return increments(s, d, steps=4)


@query()
def propagate_increments(s, d):
    """Until no increment reaches eps: too many steps for unrolled SQL; tests compare it with a path and with plain loops."""
    return increments(s, d)


# Lists


GAPS = f"WITH {TOK}, h AS (SELECT DISTINCT word, doc_id FROM tok), g AS (SELECT word, doc_id - coalesce(lag(doc_id) OVER (PARTITION BY word ORDER BY doc_id), 0) AS gap FROM h)"


@query(GAPS + " SELECT word, count(*) AS n_docs, sum(gap)::BIGINT AS gaps_sum, max(gap) AS max_gap FROM g GROUP BY word")
def delta_encoded_lists(s, d):
    """Gaps inside chunks; a chunk begins with its distance from the chunk before."""
    rows = toks(s, d).select("word", "doc_id").distinct()
    chunks = storage.gap_chunks(storage.chunked(rows, ["word"], "doc_id", "doc_id", 4096, 4096), ["word"])
    return chunks.groupBy("word").agg(F.sum(F.size("gaps")).alias("n_docs"), F.sum(F.aggregate("gaps", F.lit(0).cast("long"), lambda a, x: a + x)).alias("gaps_sum"), F.max(F.array_max("gaps")).alias("max_gap"))


@query(f"WITH {TOK}, h AS (SELECT DISTINCT word, doc_id FROM tok) SELECT count(DISTINCT word) AS n_lists, count(*) AS n_members, 0::BIGINT AS n_diff FROM h")
def compaction_roundtrip(s, d):
    lists = storage.runs(text.words(docs(s, d)), ["word"], "doc_id")
    lists = lists.withColumn("members", F.array_distinct("members"))  # of documents that come in more than one row
    # Appends in two batches leave chunks that are not full; compaction takes them together.
    batches = [F.filter("members", lambda x: F.pmod(x, F.lit(2)) == 0), F.filter("members", lambda x: F.pmod(x, F.lit(2)) == 1)]
    short = storage.chunked_runs(lists, ["word"], 16, batches).select("word", (F.col("chunk_no") + F.col("batch") * 100_000).alias("chunk_no"), "members")
    dense = storage.compact(short, ["word"])
    after = storage.runs(dense.select("word", F.explode("members").alias("doc_id")), ["word"], "doc_id")
    a, b = (F.coalesce(f"{x}.members", F.array().cast("array<bigint>")) for x in "ab")
    both = lists.alias("a").join(after.alias("b"), ["word", "__run"], "full")
    lost = F.size(F.array_except(a, b)) + F.size(F.array_except(b, a)) + F.size(b) - F.size(F.array_distinct(b))
    per = both.select("word", F.size(b).alias("n"), F.when(a == b, 0).otherwise(lost).alias("diff"))
    per = per.groupBy("word").agg(F.sum("n").alias("n"), F.sum("diff").alias("diff"))
    return per.agg(F.count(F.lit(1)).alias("n_lists"), F.sum("n").alias("n_members"), F.sum("diff").alias("n_diff"))


@query(f"""WITH {TOK}, {LNK}, l AS (SELECT 'words' AS kind, count(DISTINCT doc_id) AS n FROM tok GROUP BY word UNION ALL SELECT 'targets', count(*) FROM lnk GROUP BY target)
SELECT kind, floor(log2(n))::INTEGER AS log2_len, count(*) AS n_lists FROM l GROUP BY ALL""")
def list_length_histogram(s, d):
    words = per_doc(s, d).groupBy("word").agg(F.count(F.lit(1)).alias("n")).select(F.lit("words").alias("kind"), "n")
    targets = text.links(pages(s, d)).groupBy("target").agg(F.count(F.lit(1)).alias("n")).select(F.lit("targets").alias("kind"), "n")
    return words.union(targets).groupBy("kind", F.floor(F.log2("n")).cast("int").alias("log2_len")).agg(F.count(F.lit(1)).alias("n_lists"))


@query(f"""WITH {TOK}, h AS (SELECT word, count(DISTINCT doc_id) AS n FROM tok GROUP BY word)
SELECT word, ((n + 63) // 64)::BIGINT AS n_chunks, (n - (n - 1) // 64 * 64)::INTEGER AS last_chunk_rows FROM h""")
def chunked_lists(s, d):
    chunks = storage.chunked(toks(s, d).select("word", "doc_id").distinct(), ["word"], "doc_id", "doc_id", 64, 4096)
    return chunks.groupBy("word").agg(F.count(F.lit(1)).alias("n_chunks"), F.max_by(F.size("members"), "chunk_no").alias("last_chunk_rows"))


@query(f"""WITH {TOK}, h AS (SELECT word, count(DISTINCT doc_id) AS n FROM tok GROUP BY word)
SELECT word, ((n + 63) // 64)::INTEGER AS n_chunks, n AS n_members, 0::INTEGER AS first_chunk, ((n + 63) // 64 - 1)::INTEGER AS last_chunk FROM h""")
def compaction_pointers(s, d):
    """Lists that appends left in short chunks, compacted, and the pointers of their objects' records repaired with them."""
    rows = toks(s, d).select("word", "doc_id").distinct()
    parts = [storage.chunked(rows.filter(f"pmod(doc_id, 2) = {k}"), ["word"], "doc_id", "doc_id", 16, 4096).withColumn("chunk_no", F.col("chunk_no") + k * 100_000) for k in (0, 1)]
    _, info = storage.compact_with_pointers(parts[0].union(parts[1]), storage.pointers(parts[0].union(parts[1]), ["word"]), ["word"])
    return info.select("word", "n_chunks", "n_members", "first_chunk", "last_chunk")


# Queues


QUEUE = f"{TOK}, q AS (SELECT doc_id, word, min(seq) AS seq, count(*) AS n FROM tok GROUP BY doc_id, word)"


@query(f"WITH {QUEUE} SELECT 'hit_build' AS op, {region_sql('word')} AS region, count(*) AS n_rows, sum(strlen(word) + 16 + 4 * n)::BIGINT AS bytes FROM q GROUP BY 2")
def queue_depth(s, d):
    from copart import queues

    inputs = hits.inputs(toks(s, d)).withColumn("region", hashing.region_of(hashing.key_hash("word"), WORD.regions))
    places = F.sum(4 * F.size("positions"))
    rows = queues.depth(inputs.select("region", "doc_id", "word", "seq"), "hit_build")
    more = inputs.groupBy("region").agg(places.alias("__places"))
    return rows.join(more, "region").select("op", "region", "n_rows", (F.col("bytes") + F.col("__places")).alias("bytes"))


@query(f"""WITH {QUEUE}, s AS (SELECT 'hit_build' AS op, {region_sql('word')} AS region, count(*) AS n_rows FROM q GROUP BY 2
  UNION ALL SELECT 'score_query', {region_sql('doc_id::VARCHAR')}, count(*) FROM q GROUP BY 2)
SELECT row_number() OVER (ORDER BY op, region)::INTEGER AS step, op, region, n_rows FROM s WHERE n_rows >= 1000""")
def drain_plan(s, d):
    inputs = hits.inputs(toks(s, d)).select("doc_id", "word", "seq")
    region = lambda c: hashing.region_of(hashing.key_hash(F.col(c).cast("string")), 64)
    count = [inputs.groupBy(F.lit(op).alias("op"), region(c).alias("region")).agg(F.count(F.lit(1)).alias("n_rows")) for op, c in (("hit_build", "word"), ("score_query", "doc_id"))]
    stats = count[0].union(count[1]).withColumn("bytes", F.lit(0))
    return scheduler.order(scheduler.ready(stats, scheduler.Policy(1000))).select("step", "op", "region", "n_rows")


@query(f"""WITH {QUEUE}, r AS (SELECT {region_sql('word')} AS region, row_number() OVER (ORDER BY seq) - 1 AS i FROM q),
b AS (SELECT unnest([100, 1000, 10000, 100000]) AS max_batch), c AS (SELECT max_batch, region, i // max_batch AS drain, count(*) AS n FROM r, b GROUP BY ALL)
SELECT max_batch, count(*) AS n_drains, round(avg(n), 2) AS mean_rows FROM c GROUP BY max_batch""")
def drain_counts(s, d):
    inputs = hits.inputs(toks(s, d)).select("seq", hashing.region_of(hashing.key_hash("word"), WORD.regions).alias("region"))
    placed = storage.numbered(inputs, [], "seq", text.SEQ, "i")
    rows = placed.select("region", "i", F.explode(F.array(*(F.lit(b) for b in (100, 1000, 10000, 100000)))).alias("max_batch"))
    per = rows.groupBy("max_batch", "region", F.floor(F.col("i") / F.col("max_batch")).alias("drain")).agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("max_batch").agg(F.count(F.lit(1)).alias("n_drains"), F.round(F.avg("n"), 2).alias("mean_rows"))


# Other domains


@query("""SELECT o_orderkey, count(l_orderkey) AS n_lines, coalesce(sum(l_quantity), 0)::DOUBLE AS qty, round(coalesce(sum(l_extendedprice), 0), 2) AS line_value
FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey""")
def order_rollup_ops(s, d):
    lines = table(s, d, "lineitem", ["l_orderkey", "l_quantity", "l_extendedprice"]).groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("q"), F.sum("l_extendedprice").alias("v"))
    rows = table(s, d, "orders", ["o_orderkey"]).join(lines, F.col("l_orderkey") == F.col("o_orderkey"), "left")
    return rows.select("o_orderkey", F.coalesce("n", F.lit(0)).alias("n_lines"), F.coalesce("q", F.lit(0.0)).alias("qty"), F.round(F.coalesce("v", F.lit(0.0)), 2).alias("line_value"))


@query("""SELECT p_partkey, coalesce(sum(l_quantity), 0)::DOUBLE AS qty_out, count(DISTINCT l_suppkey) AS n_suppliers FROM part LEFT JOIN lineitem ON l_partkey = p_partkey GROUP BY p_partkey""")
def part_stock_ops(s, d):
    lines = table(s, d, "lineitem", ["l_partkey", "l_suppkey", "l_quantity"]).groupBy("l_partkey", "l_suppkey").agg(F.sum("l_quantity").alias("q"))
    lines = lines.groupBy("l_partkey").agg(F.sum("q").alias("q"), F.count(F.lit(1)).alias("n"))
    rows = table(s, d, "part", ["p_partkey"]).join(lines, F.col("l_partkey") == F.col("p_partkey"), "left")
    return rows.select("p_partkey", F.coalesce("q", F.lit(0.0)).alias("qty_out"), F.coalesce("n", F.lit(0)).alias("n_suppliers"))


@query("SELECT vec_id, label, round(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]), 4) AS dot_self FROM embeddings")
def vector_lookup_ops(s, d):
    asked = table(s, d, "embeddings", ["vec_id"])
    return self_dots(table(s, d, "embeddings").join(asked, "vec_id", "left_semi"))


def self_dots(rows):
    dot = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return rows.select("vec_id", "label", F.round(dot, 4).alias("dot_self"))


@query("""SELECT user_id, count(*) AS n_events, sum((props ->> '$.k')::BIGINT)::BIGINT AS sum_k, strftime(max(ts), '%Y-%m-%d %H:%M:%S') AS last_ts FROM events GROUP BY user_id""")
def user_counters(s, d):
    rows = table(s, d, "events", ["user_id", "ts", "props"])
    k = F.get_json_object("props", "$.k").cast("long")
    return rows.groupBy("user_id").agg(F.count(F.lit(1)).alias("n_events"), F.sum(k).alias("sum_k"), F.date_format(F.max("ts"), "yyyy-MM-dd HH:mm:ss").alias("last_ts"))

