"""Shared working folder, written tables that cut lineage, and worker set-up."""

from __future__ import annotations

import os
import tempfile
import uuid
from functools import lru_cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


#: Rows in an Arrow batch at most: whole texts travel in them, and a batch is held in memory.
BATCH_ROWS = 512


def prepare(spark: SparkSession) -> None:
    """Before a Python stage over texts: bound its batches, and let local workers import this package."""
    if not 0 < int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) <= BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS)
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)


@lru_cache(maxsize=None)
def _local(application: str) -> str:
    """A folder for a local application without a shared one."""
    return tempfile.mkdtemp(prefix=f"peakcube-{application}-")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, else (tests) a new local one.

    Raises where the setting is missing on a cluster, as a local folder would not be shared there.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = _local(spark.sparkContext.applicationId)
    return f"{base.rstrip('/')}/peakcube"


def fresh(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a Parquet table in the shared folder: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = fresh(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._peakcube_path = path
    return out


def discard(df: DataFrame) -> None:
    """Remove a table made by written(); the caller no longer reads it."""
    spark, path = df.sparkSession, df._peakcube_path
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def identity(df: DataFrame, name: str) -> Column:
    """The column that tells rows apart: a number, or a struct as it is."""
    column = F.col(name)
    return column if isinstance(df.schema[name].dataType, StructType) else column.cast("long").alias(name)


def width(df: DataFrame, spark: SparkSession) -> int:
    """Number of tasks for work that carries whole texts: the session's shuffle partitions."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
