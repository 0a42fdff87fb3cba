"""Session settings that the engine relies on; all but the builder's can be set on a running session."""

from __future__ import annotations

from pyspark.sql import SparkSession

#: spark.sql.requireAllClusterKeysForCoPartition stays at its default: see plans.co_sliced.
RUNTIME = {
    "spark.sql.sources.bucketing.enabled": "true",
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
}


def tune(spark: SparkSession) -> SparkSession:
    for key, value in RUNTIME.items():
        spark.conf.set(key, value)
    return spark


def build(app: str = "copart", **conf: str) -> SparkSession:
    builder = SparkSession.builder.appName(app)
    for key, value in (RUNTIME | conf).items():
        builder = builder.config(key, value)
    return tune(builder.getOrCreate())
