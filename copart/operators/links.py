"""Link graph: back links, then forward links chained after them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from copart import registry
from copart.functions import hashing, text
from copart.functions import oid as oids
from copart.model import TableGroup
from copart.operators import stored
from copart.store import Engine, GroupStore

URLS = TableGroup("url", 64)
#: A page's own name comes after 2^19 of its links at most, and never shares an order number with one.
PAGE_SEQ = 1 << 19


def name_uses(pages: DataFrame) -> DataFrame:
    """(key, seq): page URLs and link targets in the order in which they are met."""
    own = pages.filter("url is not null").select(F.col("url").alias("key"), (F.col("page_id") * text.SEQ + PAGE_SEQ).alias("seq"))
    return own.unionByName(text.links(pages).select(F.col("target").alias("key"), "seq"))


def page_inputs(pages: DataFrame, group: TableGroup = URLS) -> DataFrame:
    """Inputs of stored.register_page: a page's own name and its links in page order, each with the hash that routes it. A
    page without a URL is known by its number."""
    own = pages.withColumn("__name", F.coalesce("url", F.concat(F.lit("page:"), F.col("page_id").cast("string"))))
    target = lambda href: text.resolved(F.col("url"), href)
    hashed = lambda c: hashing.key_hash(c, group.mode, group.hash_bits)
    found = F.transform(F.regexp_extract_all(F.col("html"), F.lit(text.ANCHOR), 1), lambda href, i: F.struct(target(href).alias("target"), text.order_number(F.col("page_id"), i).alias("seq")))
    found = F.transform(F.filter(found, lambda t: t["target"].isNotNull()), lambda t: F.struct(
        t["target"].alias("target"), hashing.region_of(hashed(t["target"]), group.regions, group.how, group.hash_bits).alias("region"), hashed(t["target"]).alias("key_hash"), t["seq"].alias("seq"),
    ))
    rows = own.select("__name", (F.col("page_id") * text.SEQ + PAGE_SEQ).alias("seq"), found.alias("targets"))
    return stored.named(group, rows, "__name").select("region", "seq", "key_hash", "key_text", "targets")


def store(spark: SparkSession, group: TableGroup = URLS) -> GroupStore:
    """An empty link graph: names and both directions of links."""
    empty = lambda schema: spark.createDataFrame([], schema)
    sort = {"keys": ["key_hash", "key_text"], "links": ["dst", "seq"], "links_out": ["src", "seq"]}
    tables = {"keys": empty(stored.KEYS), "links": empty("region int, dst long, seq long, src long"), "links_out": empty("region int, src long, seq long, dst long")}
    return GroupStore(spark, group, sort=sort).create(tables, appends=("links", "links_out"))


def linked(spark: SparkSession, pages: DataFrame, group: TableGroup = URLS) -> GroupStore:
    """The link graph of pages, by three chained operations and their queues."""
    out = store(spark, group)
    engine = Engine([out], [stored.register_page(group), stored.back_link(group), stored.forward_link(group)], dict.fromkeys(("keys", "links", "links_out"), group.name))
    engine.enqueue("register_page", page_inputs(pages, group))
    engine.run()
    return out


def forward_links(edges: DataFrame) -> DataFrame:
    """(region, src, seq, dst): what back_links emitted, routed to the region of the source."""
    return edges.select(oids.region("src").alias("region"), "src", "seq", "dst")


def build_graph(pages: DataFrame, group: TableGroup = URLS) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(registry, links in, links out) of pages: both directions from one hyperlink, by two chained operations."""
    names = registry.resolve(group, None, name_uses(pages), "key")
    sources = registry.lookup(group, names.new_keys, pages.select("page_id", "url"), "url").select("page_id", F.col("oid").alias("src"))
    batch = text.links(pages).join(sources, "page_id").select("src", "target", "seq")
    rows = registry.lookup(group, names.new_keys, batch, "target").select("region", F.col("oid").alias("dst"), "seq", "src")
    return names.new_keys, rows, forward_links(rows)


def lists(edges: DataFrame, key: str, member: str) -> DataFrame:
    """(region, key, members): a key's members in order of arrival. For keys whose lists are bounded; else chunks."""
    inside = F.sort_array(F.collect_list(F.struct("seq", member)))
    return edges.groupBy("region", key).agg(F.transform(inside, lambda x: x[member]).alias("members"))


def by_url(pages: DataFrame, group: TableGroup = URLS) -> DataFrame:
    """(region, dst_url, seq, page_id): back-link rows before names become ids."""
    rows = text.links(pages).withColumn("region", hashing.url_region("target", group.regions))
    return rows.select("region", F.col("target").alias("dst_url"), "seq", "page_id")


def part_edges(lineitem: DataFrame, distinct: bool = True) -> DataFrame:
    """Part to part inside an order for a rising line number: the graph that has enough links to iterate on."""
    a = lineitem.select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("src"), F.col("l_linenumber").alias("n"))
    b = lineitem.select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("dst"), F.col("l_linenumber").alias("m"))
    rows = a.join(b, "o").filter("n < m and src <> dst").select("src", "dst")
    return rows.distinct() if distinct else rows
