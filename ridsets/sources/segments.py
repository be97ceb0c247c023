"""Encoded indexes as tables: Parquet by codec, bucketed tables by segment, cost tables."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.model import COST, SEGMENTS


def write_segments(segments: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """Partitioned by codec; rows of a list together, so that its row groups can be skipped by list_id."""
    segments.sortWithinPartitions("codec", "list_id", "seg").write.mode(mode).partitionBy("codec").parquet(path)


def read_segments(spark: SparkSession, path: str, ids: list[str] | None = None, codec: str | None = None) -> DataFrame:
    """Codec prunes partitions, list ids are pushed to the scan."""
    out = spark.read.schema(SEGMENTS).parquet(path)
    if codec:
        out = out.where(F.col("codec") == codec)
    return out.where(F.col("list_id").isin(ids)) if ids is not None else out


def save_bucketed(segments: DataFrame, table: str, buckets: int, path: str | None = None) -> None:
    """Bucketed and sorted by segment: set operations then need no shuffle. With `path` the table's files lie there, else in the warehouse."""
    out = segments.repartition(buckets, "seg").write.mode("overwrite").bucketBy(buckets, "seg").sortBy("seg")
    (out.option("path", path) if path else out).saveAsTable(table)


CATALOG = "list_id string, attr string, val string, n bigint, n_segs int, domain bigint, density double, mean_run double"


def write_catalog(lists: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """A catalog (build.catalog) sorted by attribute, so that one attribute's row groups are read alone."""
    lists.sortWithinPartitions("attr", "val").write.mode(mode).parquet(path)


def read_catalog(spark: SparkSession, path: str, attr: str | None = None) -> DataFrame:
    out = spark.read.schema(CATALOG).parquet(path)
    return out.where(F.col("attr") == attr) if attr is not None else out


def warm(df: DataFrame) -> DataFrame:
    """df in executor memory, so that a timing starts after the load."""
    df = df.persist(StorageLevel.MEMORY_AND_DISK)
    df.count()
    return df


def write_cost(cost: DataFrame, path: str, fmt: str = "parquet") -> None:
    cost.write.mode("append").format(fmt).save(path)


def read_cost(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    return spark.read.schema(COST).format(fmt).load(path)
