"""Tables in the folder that driver and executors share (they cut lineage and outlive executors), and worker set-up."""

from __future__ import annotations

import os
import tempfile
import uuid
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession


def prepare_workers(spark: SparkSession) -> None:
    """Let local Python workers import this package when only the driver's sys.path has it."""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)


@lru_cache(maxsize=None)
def _local(application: str) -> str:
    """A folder for a local application without a shared one."""
    return tempfile.mkdtemp(prefix=f"peakcube-{application}-")


def folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a new local folder in local mode and an error elsewhere."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = _local(spark.sparkContext.applicationId)
    return f"{base.rstrip('/')}/peakcube"


def written(df: DataFrame) -> DataFrame:
    path = f"{folder(df.sparkSession)}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
