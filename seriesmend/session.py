"""The shared folder, tables cut from their lineage, and the session's partitioning."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """A fresh folder below spark.checkpoint.dir, as a full URI, so Spark and Arrow mean the same place. Where the
    setting is unset, a temporary folder if all tasks run in this process, else an error."""
    context = spark.sparkContext
    base = context.getConf().get("spark.checkpoint.dir")
    if not base:
        if not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="seriesmend-")
    place = context._jvm.org.apache.hadoop.fs.Path(base)
    full = place.getFileSystem(context._jsc.hadoopConfiguration()).makeQualified(place).toString()
    if full.startswith("file:/") and not full.startswith("file://"):
        full = "file://" + full.removeprefix("file:")
    return f"{full.rstrip('/')}/seriesmend-{uuid.uuid4().hex}"


def materialise(df: DataFrame) -> DataFrame:
    """Writes df once to the shared folder and reads it back; survives the loss of executors."""
    spark = df.sparkSession
    path = shared_folder(spark)
    df.write.parquet(path)
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(place)
    return spark.read.schema(df.schema).parquet(path)


def source_bytes(df: DataFrame) -> int:
    """Catalyst's estimate from file sizes; no job runs."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
