"""Dense row ids in a given order, without a single-partition sort."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ridsets.sources.shared import written


def assign_rid(df: DataFrame, order_cols: list[str], partitions: int | None = None) -> DataFrame:
    """df with `rid` 0, 1, 2, ... in the order of the columns (nulls first; equal rows in any order).

    Range partitions are sorted and written once with a provisional id (partition, place); a second pass adds the number of rows in earlier partitions.
    The counts are one row for each partition and are broadcast.
    """
    parted = df.repartitionByRange(partitions, *order_cols) if partitions else df.repartitionByRange(*order_cols)
    placed = written(parted.sortWithinPartitions(*order_cols).withColumn("__place", F.monotonically_increasing_id()), "rids")
    part = F.shiftright("__place", 33)
    counts = placed.groupBy(part.alias("__part")).count()
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # over as many rows as there are partitions
    starts = counts.select("__part", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("__start"))
    out = placed.withColumn("__part", part).join(F.broadcast(starts), "__part")
    return out.select(*df.columns, (F.col("__start") + F.col("__place").bitwiseAND(F.lit(2**33 - 1))).alias("rid"))
