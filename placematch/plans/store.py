"""Tables kept in the folder that driver and executors share: iterations read them again instead of growing a plan."""

from __future__ import annotations

import gc
import re
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


_TEMPORARY: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The session's spark.checkpoint.dir; a temporary folder where it is unset and the session runs in one process, as in
    tests. On a cluster without the setting this raises: each machine would see a folder of its own."""
    there = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not there and not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if not there:
        there = _TEMPORARY.setdefault(spark.sparkContext.applicationId, "") or tempfile.mkdtemp(prefix="placematch-")
        _TEMPORARY[spark.sparkContext.applicationId] = there
    return there.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex[:16]}"


def keep(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read back."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def let_go(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of plans that are done with."""
    for _ in range(2):  # the second finds what the first has set free
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.3)
