"""Cutting lineage in driver loops by written tables in the shared checkpoint folder; all of a session's lie in one folder that can be deleted."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, StringType

FOLDER = "graphsieve"


def shared_folder(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names.  Where it is unset a local master gets a temporary folder for as long as the process runs, and a cluster an error: executors of other machines would not see what one of them wrote."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if base:
        return base
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    own = tempfile.mkdtemp(prefix=f"{FOLDER}-")
    atexit.register(shutil.rmtree, own, ignore_errors=True)
    spark.sparkContext.setCheckpointDir(own)
    return spark.sparkContext.getCheckpointDir()


def session_folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/{FOLDER}-{spark.sparkContext.applicationId}"


def new_path(spark: SparkSession) -> str:
    return f"{session_folder(spark)}/{uuid.uuid4().hex}"


def settle(df: DataFrame) -> DataFrame:
    """df written once as Parquet and read back: its lineage ends there."""
    spark, path = df.sparkSession, new_path(df.sparkSession)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def settle_counted(df: DataFrame) -> DataFrame:
    """settle() for tables of many rows in few bytes: Spark sizes a table by its files, and ids beside keys of few values lie in half a byte a row.  A table whose rows take more than the broadcast threshold is marked to be merged, however small its files are; the write counts the rows."""
    spark, path, seen = df.sparkSession, new_path(df.sparkSession), Observation()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    rows = seen.get.get("rows")
    most = spark._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold()
    return out.hint("merge") if (out.count() if rows is None else rows) * row_bytes(df) > most else out


def row_bytes(df: DataFrame) -> int:
    """About the room of a row of ids, numbers and short texts in memory."""
    return 8 + sum(32 if isinstance(f.dataType, (StringType, BinaryType)) else 8 for f in df.schema.fields)


def release(spark: SparkSession) -> None:
    """Delete every table of this session; for when no result that reads one is wanted any more."""
    from graphsieve.sources import store

    store.forget(spark)
    path = spark._jvm.org.apache.hadoop.fs.Path(session_folder(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
