"""Shared working storage: tables that every executor and the driver can see."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_KEY = "spark.checkpoint.dir"


def shared_dir(spark: SparkSession) -> str:
    """The folder the cluster names for checkpoints. Where none is named on one machine, as in tests, a temporary one; on a cluster that is an error, as no other folder is known to be shared."""
    found = spark.conf.get(_KEY, None)
    if not found:
        sc = spark.sparkContext
        held = sc._jsc.sc().getCheckpointDir()
        if held.isDefined():
            found = held.get()
        elif not sc.master.startswith("local"):
            raise ValueError(f"set {_KEY} to a folder that the driver and all executors share")
        else:
            found = tempfile.mkdtemp(prefix="ridsets_")
            sc.setCheckpointDir(found)
    return found.rstrip("/")


def fresh(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}_{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """df as a table in shared storage, which cuts its lineage. The table is deleted when the application ends."""
    spark = df.sparkSession
    path = fresh(spark, name)
    df.write.parquet(path)
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)
