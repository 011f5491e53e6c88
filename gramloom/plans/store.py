"""Tables that several queries share, written once per application under the shared folder."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_tables: dict[tuple, str] = {}
_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Give executors this package, once per application."""
    context = spark.sparkContext
    if context.applicationId in _shipped:
        return
    _shipped.add(context.applicationId)
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    archive = os.path.join(tempfile.mkdtemp(), "gramloom.zip")
    with zipfile.ZipFile(archive, "w") as out:
        for folder, _, names in os.walk(os.path.join(root, "gramloom")):
            for name in names:
                if name.endswith(".py"):
                    path = os.path.join(folder, name)
                    out.write(path, os.path.relpath(path, root))
    context.addPyFile(archive)


def scratch(spark: SparkSession) -> str:
    """A new folder under the folder that the cluster names in spark.checkpoint.dir.

    Only a local session, whose tasks share the driver's disk, may leave that unset.
    """
    context = spark.sparkContext
    base = context.getConf().get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not base:
        if not context.master.startswith("local[") and context.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="gramloom-"))
        base = context.getCheckpointDir()
    return f"{base.rstrip('/')}/gramloom/{uuid.uuid4().hex}"


def written(df: DataFrame, *by: str) -> str:
    """Write a table to a new shared folder, with a folder for each value of ``by``; its path."""
    path = scratch(df.sparkSession)
    df.write.partitionBy(*by).parquet(path)
    return path


def shared(spark: SparkSession, key: tuple, build: Callable[[], DataFrame]) -> DataFrame:
    """The table of ``key``, built and written at its first use; keys name data and parameters."""
    own = (spark.sparkContext.applicationId, *key)
    if own not in _tables:
        _tables[own] = written(build())
    return spark.read.parquet(_tables[own])
