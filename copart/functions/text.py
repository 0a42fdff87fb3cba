"""Texts, pages and URLs as columns: tokens, links, plain text, canonical names. No Python runs on rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Documents have up to 2^20 tokens in the order number of a token.
SEQ = 1 << 20
NOT_WORD = r"[^\p{L}\p{N}]+"
ANCHOR = r'(?i)<a\s[^>]*?href="([^"]*)"'


def order_number(id_col: Column, at: Column) -> Column:
    """The order number of the at-th token or link of an object; an object of more than SEQ of them is an error."""
    most = F.raise_error(F.concat(F.lit(f"more than {SEQ} tokens or links in object "), id_col.cast("string"))).cast("long")
    return F.when(at < SEQ, id_col * SEQ + at).otherwise(most)


def tokens(df: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(doc_id, pos, word, seq): lower-cased runs of letters and digits; null text has none."""
    parts = F.posexplode(F.split(F.lower(F.col(text_col)), NOT_WORD))
    rows = df.select(F.col(id_col).alias("doc_id"), parts.alias("pos", "word")).filter("word <> ''")
    return rows.withColumn("seq", order_number(F.col("doc_id"), F.col("pos")))


def words(df: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(word, doc_id): the words of tokens, once for each row that has them."""
    found = F.explode(F.array_distinct(F.split(F.lower(F.col(text_col)), NOT_WORD)))
    return df.select(found.alias("word"), F.col(id_col).alias("doc_id")).filter("word <> ''")


def resolved(base: Column, href: Column) -> Column:
    """A root-relative reference gets scheme and host of the page it stands on."""
    root = F.regexp_extract(base, r"^([A-Za-z][A-Za-z0-9+.-]*://[^/?#]*)", 1)
    return F.when(href.startswith("/"), F.concat(root, href)).otherwise(href)


def links(pages: DataFrame, url_col: str = "url", html_col: str = "html", id_col: str = "page_id") -> DataFrame:
    """(page_id, link_no, src_url, target, seq): quoted anchors in page order; null pages have none."""
    found = F.posexplode(F.regexp_extract_all(F.col(html_col), F.lit(ANCHOR), 1))
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("src_url"), found.alias("link_no", "href"))
    return rows.select("page_id", "link_no", "src_url", resolved(F.col("src_url"), F.col("href")).alias("target"), order_number(F.col("page_id"), F.col("link_no")).alias("seq"))


def canonical(url: Column | str, keep_query: bool = False, drop_scheme: bool = False, drop_prefix: bool = False) -> Column:
    """Host in lower case, no fragment, no query; optionally without scheme and a leading www. or m."""
    url = F.col(url) if isinstance(url, str) else url
    out = F.regexp_replace(url, r"#.*$", "")
    out = out if keep_query else F.regexp_replace(out, r"\?.*$", "")
    scheme = F.regexp_extract(out, r"^([A-Za-z][A-Za-z0-9+.-]*://)", 1)
    host = F.lower(F.regexp_extract(out, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1))
    rest = F.regexp_extract(out, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*(.*)$", 1)
    host = F.regexp_replace(host, r"^(www|m)\.", "") if drop_prefix else host
    return F.concat(host, rest) if drop_scheme else F.concat(F.lower(scheme), host, rest)


def title(html: Column | str) -> Column:
    html = F.col(html) if isinstance(html, str) else html
    return F.regexp_extract(html, r"(?s)<title>(.*?)</title>", 1)


def strip_html(html: Column | str) -> Column:
    """Text without scripts, styles, comments and tags, white space as single spaces."""
    out = F.col(html) if isinstance(html, str) else html
    for pattern in (r"(?s)<script.*?</script>", r"(?s)<style.*?</style>", r"(?s)<!--.*?-->", r"<[^>]*>"):
        out = F.regexp_replace(out, pattern, " ")
    return F.trim(F.regexp_replace(out, r"[ \t\n\r]+", " "))
