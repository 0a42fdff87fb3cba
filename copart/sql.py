"""The SQL surface: functions that Catalyst inlines, views of tables, and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from copart.model import TABLES
from copart.sources import table


@udtf(returnType="link_no int, href string")
class LinkRows:
    """Anchors of one page; columns do the same without Python (see functions.text.links)."""

    def eval(self, html: str):
        import re

        for k, href in enumerate(re.findall(r'(?i)<a\s[^>]*?href="([^"]*)"', html or "")):
            yield k, href


def register(spark: SparkSession, sf_dir: str | None = None, tables: list[str] | None = None) -> None:
    """cp_hash, cp_region, cp_oid, cp_oid_region, cp_oid_local, cp_links; views of the input tables if a folder is given."""
    for name, args, returns, body in (
        ("cp_hash", "k STRING", "BIGINT", "CAST(conv(substring(md5(CAST(k AS BINARY)), 1, 8), 16, 10) AS BIGINT)"),
        ("cp_region", "h BIGINT, p INT", "INT", "CAST(shiftright(h * CAST(p AS BIGINT), 32) AS INT)"),
        ("cp_oid", "region INT, local BIGINT", "BIGINT", "shiftleft(CAST(region AS BIGINT), 40) | local"),
        ("cp_oid_region", "oid BIGINT", "INT", "CAST(shiftrightunsigned(oid, 40) AS INT)"),
        ("cp_oid_local", "oid BIGINT", "BIGINT", "oid & 1099511627775"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {returns} RETURN {body}")
    spark.udtf.register("cp_links", LinkRows)
    for name in tables or (TABLES if sf_dir else ()):
        table(spark, sf_dir, name).createOrReplaceTempView(name)
