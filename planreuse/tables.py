"""Reading the given tables, and cutting lineage between rounds."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Iterable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def table(spark: SparkSession, sf_dir: str, name: str, schema: StructType | None = None) -> DataFrame:
    return (spark.read if schema is None else spark.read.schema(schema)).parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The cluster's checkpoint folder. Where none is set, a new one on this machine, in local mode only."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if found:
        return found
    own = spark.sparkContext.getCheckpointDir()
    if not own:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="ckpt_"))
        own = spark.sparkContext.getCheckpointDir()
    return own


def commit(df: DataFrame, how: str = "reliable") -> DataFrame:
    """End a round's lineage: a checkpoint, or a Parquet table that outlives the session's references."""
    spark = df.sparkSession
    folder = shared_folder(spark)
    if how == "reliable":
        return df.checkpoint()
    if how == "parquet":
        path = f"{folder.rstrip('/')}/{spark.sparkContext.applicationId}/{uuid.uuid4().hex}"  # a folder per session, to be removed after it
        df.write.parquet(path)
        return spark.read.schema(df.schema).parquet(path)
    raise ValueError(how)


def at_a_time(spark: SparkSession, run: Callable, items: Iterable, threads: int = 6) -> list:
    """run(item) of each item, in order, some at a time: chains of short Spark jobs and of the driver's planning leave executors idle. Threads know the session, as plan texts are cut by its settings."""
    with ThreadPoolExecutor(threads, initializer=lambda: spark._jvm.org.apache.spark.sql.classic.SparkSession.setActiveSession(spark._jsparkSession)) as pool:
        return list(pool.map(run, items))
