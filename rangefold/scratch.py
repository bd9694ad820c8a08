"""Intermediate tables in the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_path(spark: SparkSession) -> str:
    """A new path in the shared folder. Only where the master is local may none be named: a local folder serves then."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            shared = held.get()
        elif spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster"):
            shared = tempfile.mkdtemp(prefix="rangefold_")
            spark.sparkContext.setCheckpointDir(shared)
        else:
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return f"{shared.rstrip('/')}/{uuid.uuid4().hex}"


def materialised(df: DataFrame) -> DataFrame:
    """Write once and read again, so that several readers share one evaluation. Removed when the session ends."""
    spark, path = df.sparkSession, scratch_path(df.sparkSession)
    df.write.parquet(path)
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    return spark.read.schema(df.schema).parquet(path)


def planned_bytes(df: DataFrame) -> int:
    """The optimiser's estimate of a result's size, without running anything."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
