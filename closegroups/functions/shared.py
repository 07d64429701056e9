"""Intermediate tables in the folder that all executors share, and size checks."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

#: Used only where the session names no shared folder and runs on one machine, as in tests.
UNSET_DIR = "file:///tmp/checkpoints/closegroups"


def root(spark: SparkSession) -> str:
    """This application's folder below the one that all executors share."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = UNSET_DIR
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{base.rstrip('/')}/closegroups-{spark.sparkContext.applicationId}")
    named = path.getFileSystem(spark._jsc.hadoopConfiguration()).makeQualified(path).toString()  # with its scheme, for readers outside Spark
    return named if "://" in named else named.replace(":/", ":///", 1)


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path below the folder that all executors share."""
    return f"{root(spark)}/{name}-{uuid.uuid4().hex}"


def clear(spark: SparkSession) -> bool:
    """Removes all intermediate tables of this application; call it when its results are written."""
    path = spark._jvm.org.apache.hadoop.fs.Path(root(spark))
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def saved(df: DataFrame, name: str) -> DataFrame:
    """Writes df once and reads it back: each round of an iteration starts from a table, with no lineage."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
