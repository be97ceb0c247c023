"""Weighted rendezvous sharding of stable record keys, with gapless slots, in native expressions only.

Every (key, shard) pair gets a hash; a shard's cost is -ln(u) / weight for u in (0, 1], and a key goes to
its cheapest shard.  Adding a shard moves only the keys for which the new shard is cheapest, all of
them into it; removing one moves only its own keys.  A change of weight moves keys into or out of that
shard alone.

Slots number the rows of a shard from 0.  Rows are counted per (shard, cell), where a cell is a hash range of
key and text checksum; the counts give each cell's first slot and a row number inside the cell does the rest, so that no task holds a
whole shard, nor all rows of one key unless their texts are equal too.  There are about as many cells as ROWS_OF_CELL goes into a shard's rows, between LEAST_CELLS and MOST_CELLS; the table of counts has
at most shards x MOST_CELLS rows and is therefore broadcast.

Edge cases: a null key is a key like any other; equal keys share a shard, equal rows are ordered by their
size; a null text has size 8 and checksum 0, as an empty one; an empty table gives an empty table;
other columns, whatever their names, are not looked at.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

LEAST_CELLS, MOST_CELLS, ROWS_OF_CELL = 512, 1 << 16, 20_000
RECORD_OVERHEAD = 8


def rendezvous(key: Column, weights: list[float], seed: int = 17) -> Column:
    """The shard (0..len(weights) - 1) of a key; shards of weight 0 get nothing."""
    if not weights or min(weights) < 0 or max(weights) <= 0:
        raise ValueError("weights must be non-negative with a positive one among them")
    costs = [
        F.struct(
            (-F.log((F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(shard), key), 11) + 1) / F.lit(float(2**53))) / F.lit(float(weight))).alias("cost"),
            F.lit(shard).alias("shard"),
        )
        for shard, weight in enumerate(weights)
        if weight > 0
    ]
    best = costs[0] if len(costs) == 1 else F.least(*costs)
    return best["shard"]


def assign_shards(df: DataFrame, key: str, text: str, weights: list[float], grown_weights: list[float] | None = None, seed: int = 17) -> DataFrame:
    """Columns key, size, text_crc32, shard, grown_shard and slot, one row for each row of df."""
    body = F.coalesce(F.col(text), F.lit(""))
    cells = min(MOST_CELLS, max(LEAST_CELLS, df.count() // (max(1, len(weights)) * ROWS_OF_CELL)))
    cell = F.pmod(F.xxhash64(F.lit(seed + 1), F.col("key"), F.col("text_crc32")), F.lit(cells)).cast("int")
    keyed = df.select(F.col(key).alias("key"), F.crc32(body).alias("text_crc32"))
    counts = keyed.select(rendezvous(F.col("key"), weights, seed).alias("shard"), cell.alias("cell")).groupBy("shard", "cell").count()
    before = Window.partitionBy("shard").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("shard", "cell", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("start"))
    rows = df.select(F.col(key).alias("key"), (F.octet_length(body) + F.lit(RECORD_OVERHEAD)).cast("long").alias("size"), F.crc32(body).alias("text_crc32"))
    rows = rows.select("*", rendezvous(F.col("key"), weights, seed).alias("shard"), cell.alias("cell"))
    inside = Window.partitionBy("shard", "cell").orderBy("key", "text_crc32", "size")
    placed = rows.withColumn("nth", F.row_number().over(inside)).join(F.broadcast(starts), ["shard", "cell"])
    grown = rendezvous(F.col("key"), grown_weights, seed) if grown_weights else F.lit(None).cast("int")
    return placed.select("key", "size", "text_crc32", "shard", grown.alias("grown_shard"), (F.col("start") + F.col("nth") - 1).cast("long").alias("slot"))


def op6_rendezvous_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = assign_shards(docs, "doc_id", "text", [1.0] * 24, [1.0] * 25)
    return out.select(F.col("key").alias("doc_id"), "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")
