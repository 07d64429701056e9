"""Shared helpers: intermediate tables in the cluster's shared folder, and checked broadcasts."""

from __future__ import annotations

import sys
import types
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Used only where the session names no shared folder and runs on one machine, as in tests.
UNSET_DIR = "file:///tmp/checkpoints/closegroups"

#: Models and rule tables sent to every task must stay below this many bytes.
MODEL_BYTES = 64 << 20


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
    """Writes df once and reads it back: cuts lineage, and survives lost executors."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crc_of(value: Column) -> Column:
    return F.crc32(value.cast("string").cast("binary"))


def checked(data: bytes, what: str) -> bytes:
    """Refuses to ship a model that grew beyond its bound."""
    if len(data) > MODEL_BYTES:
        raise ValueError(f"{what} takes {len(data)} bytes; at most {MODEL_BYTES} are sent to every task")
    return data


def kept_in_worker(key: str, make):
    """An object that later tasks of the same Python worker find again."""
    store = sys.modules.setdefault("_closegroups_worker", types.ModuleType("_closegroups_worker")).__dict__
    if key not in store:
        store[key] = make()
    return store[key]
