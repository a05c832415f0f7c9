"""Results kept for later steps of one job: written to the shared folder that spark.checkpoint.dir names and read back."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_root(spark: SparkSession) -> str:
    """The shared folder; a temporary one only where none is set and the master is local, as in tests. On a cluster other
    machines could not see that."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.conf.get("spark.master", "local").startswith(("local[", "local ")) and spark.conf.get("spark.master", "local") != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all machines share")
        root = getattr(spark, "_quarry_scratch", None)
        if root is None:
            root = spark._quarry_scratch = "file://" + tempfile.mkdtemp(prefix="quarry-")
    return root.rstrip("/")


def fresh_path(spark: SparkSession, tag: str) -> str:
    return f"{scratch_root(spark)}/{tag}-{uuid.uuid4().hex}"


def staged(df: DataFrame, tag: str) -> DataFrame:
    path = fresh_path(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


_kept: dict[tuple, str] = {}


def kept(df: DataFrame, *key) -> DataFrame:
    """As staged, but written once for a key in an application: later calls read what the first one wrote."""
    spark = df.sparkSession
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        path = fresh_path(spark, str(key[1]))
        df.write.parquet(path)
        _kept[key] = path
    return spark.read.schema(df.schema).parquet(_kept[key])


def kept_path(spark: SparkSession, make, *key) -> str:
    """The folder that make(path) filled when it was first called for a key in an application."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        path = fresh_path(spark, str(key[1]))
        make(path)
        _kept[key] = path
    return _kept[key]
