"""Keeping an intermediate table: in the shared folder that the cluster names, never on one machine's disk."""

from __future__ import annotations

import os
import re
import tempfile
import zipfile

from pyspark.sql import DataFrame, SparkSession


_shipped: set[str] = set()


def ship_package(spark: SparkSession) -> None:
    """Makes this package importable in Python workers wherever the driver was started."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    top = os.path.dirname(os.path.abspath(__file__))
    if os.path.isdir(top):
        path = os.path.join(tempfile.mkdtemp(), "copart_package.zip")  # the driver's own copy; Spark sends it on
        with zipfile.ZipFile(path, "w") as z:
            for folder, _, names in os.walk(top):
                for name in names:
                    if name.endswith(".py"):
                        full = os.path.join(folder, name)
                        z.write(full, os.path.relpath(full, os.path.dirname(top)))
        sc.addPyFile(path)
    _shipped.add(sc.applicationId)


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a temporary one only on one machine, where the session names none, as in tests."""
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not named:
        if not re.fullmatch(r"local(\[.*\])?", context.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        named = os.path.join(tempfile.gettempdir(), "checkpoints")
    if not context.getCheckpointDir():
        context.setCheckpointDir(named)
    return named


def staged(df: DataFrame) -> DataFrame:
    """df, computed once; its lineage ends in files of the shared folder, so a lost executor costs nothing, and Spark's
    cleaner removes them."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)
