"""URL filters: a tree of path templates for each host, learned from labelled URLs, under fixed rules.

Paths become segments whose plain variables (numbers and hexadecimal names) are classes from the start.
Level by level, a segment that holds too little of its parent's URLs becomes a wildcard, so a parent has at most
1 / SHARE named children. The tree is as deep as its paths: the levels end where no parent has LEAST URLs left, since from
there on all segments are wildcards. Then siblings that differ in one segment are merged while a chi-squared test can't tell
their labels apart. A template is rejected if the share of blocked URLs among its labelled ones, smoothed towards the
share over all, reaches PURE. Everything is counted on distinct (host, classed path) pairs, summed before each shuffle.

A null url and one without `://` have an empty host and path, and count as a host of their own. Repeated rows count as
often as they come. Columns other than those named aren't read.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from copart.llm.common import ship_package, staged, table

#: The rules of the query (host, path, verdict).
RULES = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block")]
#: Least count and share of a named child, critical chi-squared (two degrees, 5 %), weight of the
#: overall share, rejecting purity, and labelled URLs that a rejected template has.
LEAST, SHARE, CRITICAL, WEIGHT, PURE, EVIDENCE = 3, 0.02, 5.99, 4.0, 0.8, 3


def host_and_path(url: Column) -> tuple[Column, Column]:
    split = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    host = F.translate(F.regexp_extract(url, split, 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.coalesce(host, F.lit("")), F.coalesce(F.regexp_extract(url, split, 2), F.lit(""))


def rule_for(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> Column:
    """The longest rule that fits as a struct (rule, verdict), or null."""
    out = F.lit(None).cast("struct<rule: string, verdict: string>")
    for h, p, verdict in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        out = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def classed(path: Column) -> Column:
    """Segments of a path, variables as classes."""

    def name(s: Column) -> Column:
        s = F.lower(s)
        plain = F.when(s.rlike(r"^\d+$"), "{n}").when(s.rlike(r"^\d+\.\w{1,5}$"), F.concat(F.lit("{n}."), F.substring_index(s, ".", -1)))
        return plain.when(s.rlike(r"^[0-9a-f-]{12,}$"), "{h}").otherwise(s)

    return F.transform(F.filter(F.split(path, "/"), lambda s: s != ""), name)


def _alike(a: list[float], b: list[float]) -> float:
    """Chi-squared of two rows of counts (blocked, allowed, unlabelled); labelled ones aren't like those without a label."""
    if bool(a[0] + a[1]) != bool(b[0] + b[1]):
        return float("inf")
    total = sum(a) + sum(b)
    out = 0.0
    for x, y in zip(a, b, strict=True):
        for mine, row in ((x, sum(a)), (y, sum(b))):
            if (x + y) * row:
                out += (mine - (x + y) * row / total) ** 2 * total / ((x + y) * row)
    return out


def merge_names(names: list[str], counts: list[list[float]]) -> list[str]:
    """The merged name of each sibling: the most alike pair first, while the test can't tell them apart."""
    groups = [([n], list(c)) for n, c in sorted(zip(names, counts, strict=True))]
    while len(groups) > 1:
        far, i, j = min((_alike(groups[i][1], groups[j][1]), i, j) for i in range(len(groups)) for j in range(i + 1, len(groups)))
        if far >= CRITICAL:
            break
        groups[i] = (groups[i][0] + groups[j][0], [x + y for x, y in zip(groups[i][1], groups[j][1], strict=True)])
        del groups[j]
    told = {n: "|".join(sorted(g)) for g, _ in groups for n in g}
    return [told[n] for n in names]


def templates(urls: DataFrame) -> DataFrame:
    """(host, segments, template, n, blocked, allowed) for each distinct classed path of urls (host, path, label).

    label is 1 for a blocked URL, 0 for an allowed one, else null.
    """
    base = urls.groupBy("host", classed(F.col("path")).alias("segments")).agg(
        F.count(F.lit(1)).alias("n"), F.sum(F.coalesce(F.col("label") == 1, F.lit(False)).cast("long")).alias("blocked"), F.sum(F.coalesce(F.col("label") == 0, F.lit(False)).cast("long")).alias("allowed")
    )
    tree = staged(base.withColumn("template", F.array().cast("array<string>")))
    d = 1
    while True:
        seg = F.get("segments", F.lit(d - 1))
        going = tree.filter(F.size("segments") >= d)
        parent = going.groupBy("host", "template").agg(F.sum("n").alias("__here"))
        if (parent.agg(F.max("__here")).first()[0] or 0) < LEAST:
            break
        child = going.groupBy("host", "template", seg.alias("__seg")).agg(F.sum("n").alias("__n"))
        parent = tree.groupBy("host", "template").agg(F.sum("n").alias("__all"))
        named = child.join(parent, ["host", "template"]).filter((F.col("__n") >= LEAST) & (F.col("__n") >= SHARE * F.col("__all")))
        named = named.select(F.col("host").alias("__h"), F.col("template").alias("__t"), "__seg", F.lit(True).alias("__named"))
        joined = tree.join(named, (F.col("host") == F.col("__h")) & (F.col("template") == F.col("__t")) & (seg == F.col("__seg")), "left")
        grown = F.when(seg.isNull(), F.col("template")).otherwise(F.concat("template", F.array(F.when(F.col("__named"), seg).otherwise("*"))))
        tree = staged(joined.select("host", "segments", "n", "blocked", "allowed", grown.alias("template")))  # used three times
        d += 1
    deep, below = d - 1, F.size("segments") - F.size("template")
    tree = tree.withColumn("template", F.when(below > 0, F.concat("template", F.array_repeat(F.lit("*"), below))).otherwise(F.col("template")))

    @F.pandas_udf("array<string>")
    def merged(names: pd.Series, counts: pd.Series) -> pd.Series:
        return pd.Series([merge_names(list(n), [list(c) for c in k]) for n, k in zip(names, counts, strict=True)])

    for d in range(deep, 0, -1):
        at, rest = F.get("template", F.lit(d - 1)), F.transform("template", lambda x, i: F.when(i == d - 1, F.lit("")).otherwise(x))
        sums = tree.filter(F.size("template") >= d).groupBy("host", rest.alias("__rest"), at.alias("__name")).agg(*(F.sum(c).cast("double").alias(f"__{c}") for c in ("n", "blocked", "allowed")))
        family = sums.groupBy("host", "__rest").agg(F.sort_array(F.collect_list(F.struct("__name", F.array("__blocked", "__allowed", F.expr("__n - __blocked - __allowed")).alias("c")))).alias("__all")).filter(F.size("__all") > 1)
        family = family.withColumn("__to", merged(F.col("__all.__name"), F.col("__all.c")))
        way = family.select(F.col("host").alias("__h"), "__rest", F.explode(F.arrays_zip(F.col("__all.__name").alias("name"), F.col("__to").alias("to"))).alias("w")).filter("w.name <> w.to")
        way = way.select("__h", "__rest", F.col("w.name").alias("__name"), F.col("w.to").alias("__new"))
        joined = tree.join(way, (F.col("host") == F.col("__h")) & (rest == F.col("__rest")) & (at == F.col("__name")), "left")
        tree = staged(joined.select("host", "segments", "n", "blocked", "allowed", F.transform("template", lambda x, i: F.when(i == d - 1, F.coalesce("__new", x)).otherwise(x)).alias("template")))
    return tree


def judged(tree: DataFrame) -> DataFrame:
    """(host, segments, template, purity, verdict)."""
    blocked, allowed = tree.agg(F.coalesce(F.sum("blocked"), F.lit(0)), F.coalesce(F.sum("allowed"), F.lit(0))).first()
    prior = WEIGHT * blocked / max(1, blocked + allowed)
    own = tree.groupBy("host", "template").agg(F.sum("blocked").alias("__bad"), F.sum(F.col("blocked") + F.col("allowed")).alias("__told"))
    own = own.withColumn("purity", (F.col("__bad") + prior) / (F.col("__told") + WEIGHT))
    own = own.withColumn("verdict", F.when((F.col("purity") >= PURE) & (F.col("__told") >= EVIDENCE), "block").otherwise("allow"))
    return tree.select("host", "segments", "template").join(own.select("host", "template", "purity", "verdict"), ["host", "template"])


def filter_urls(df: DataFrame, rules: list[tuple[str, str, str]], id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(page_id, host, path, rule, verdict, template, purity): rules where one fits, else the tree that they taught."""
    ship_package(df.sparkSession)
    host, path = host_and_path(F.col(url_col))
    rows = df.select(F.col(id_col).alias("page_id"), host.alias("host"), path.alias("path"))
    rows = rows.withColumn("__rule", rule_for(F.col("host"), F.col("path"), rules))
    told = judged(templates(rows.select("host", "path", F.when(F.col("__rule.verdict") == "block", 1).when(F.col("__rule.verdict") == "allow", 0).alias("label"))))
    told = told.select(F.col("host").alias("__h"), "segments", "template", "purity", F.col("verdict").alias("__verdict"))
    rows = rows.withColumn("__segments", classed(F.col("path"))).join(told, (F.col("host") == F.col("__h")) & (F.col("__segments") == F.col("segments")), "left")
    return rows.select("page_id", "host", "path", F.col("__rule.rule").alias("rule"), F.coalesce(F.col("__rule.verdict"), F.col("__verdict"), F.lit("allow")).alias("verdict"), F.concat(F.lit("/"), F.array_join("template", "/")).alias("template"), "purity")


def op3_url_filter(spark, sf_dir: str) -> DataFrame:
    return filter_urls(table(spark, sf_dir, "pages").select("page_id", "url"), RULES)
