"""Routes inside the JVM: built-in bitmaps, relational set operations, arrays, and sizes by formula."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BUCKET = 32768


def bitmap_index(postings: DataFrame) -> DataFrame:
    """(list_id, bucket, bitmap): built-in bitmaps of 32 768 ids. Ids are shifted by one, as the first bucket starts at id 1."""
    shifted = F.col("rid") + 1
    x = postings.select("list_id", F.bitmap_bucket_number(shifted).alias("bucket"), F.bitmap_bit_position(shifted).alias("bit"))
    return x.groupBy("list_id", "bucket").agg(F.bitmap_construct_agg("bit").alias("bitmap"))


def _positions(bitmaps: DataFrame) -> DataFrame:
    """Set bits of (bucket, bitmap) rows: the hex digits of the bitmap, empty ones skipped."""
    digit = F.posexplode(F.split(F.hex("bitmap"), "")).alias("at", "digit")
    x = bitmaps.select("bucket", digit).where("digit <> '0' and digit <> ''")
    value = F.conv("digit", 16, 10).cast("int")
    low = F.when(F.col("at") % 2 == 1, 0).otherwise(4)
    bits = F.explode(F.array(*[F.lit(k) for k in range(4)])).alias("b")
    x = x.select("bucket", "at", value.alias("v"), low.alias("low"), bits).where(F.bit_get("v", F.col("b")) == 1)
    return x.select(((F.col("bucket") - 1) * BUCKET + F.floor(F.col("at") / 2) * 8 + F.col("low") + F.col("b")).cast("long").alias("rid"))


def native_and(bitmaps: DataFrame, ids: list[str]) -> DataFrame:
    """Members of all lists, over the buckets that all lists have."""
    x = bitmaps.where(F.col("list_id").isin(ids)).groupBy("bucket").agg(F.bitmap_and_agg("bitmap").alias("bitmap"), F.count("*").alias("k"))
    return _positions(x.where(F.col("k") == len(set(ids))))


def native_or(bitmaps: DataFrame, ids: list[str]) -> DataFrame:
    return _positions(bitmaps.where(F.col("list_id").isin(ids)).groupBy("bucket").agg(F.bitmap_or_agg("bitmap").alias("bitmap")))


def native_count(bitmaps: DataFrame) -> DataFrame:
    """Members of each list."""
    return bitmaps.groupBy("list_id").agg(F.sum(F.bitmap_count("bitmap")).alias("n"))


def relational_and(postings: DataFrame, ids: list[str]) -> DataFrame:
    """Ids that are in every list: one aggregation with partial counts."""
    x = postings.where(F.col("list_id").isin(ids)).groupBy("rid").agg(F.count_distinct("list_id").alias("k"))
    return x.where(F.col("k") == len(set(ids))).select("rid")


def relational_and_chain(postings: DataFrame, ids: list[str]) -> DataFrame:
    """The same by a chain of semi joins."""
    parts = [postings.where(F.col("list_id") == i).select("rid") for i in ids]
    out = parts[0].distinct()
    for p in parts[1:]:
        out = out.join(p, "rid", "left_semi")
    return out


def relational_or(postings: DataFrame, ids: list[str]) -> DataFrame:
    return postings.where(F.col("list_id").isin(ids)).select("rid").distinct()


def array_index(postings: DataFrame, segment_bits: int = 16) -> DataFrame:
    """(list_id, seg, ids): sorted arrays of a segment's ids, bounded by the segment."""
    x = postings.withColumn("seg", F.shiftright("rid", segment_bits))
    return x.groupBy("list_id", "seg").agg(F.array_sort(F.collect_set("rid")).alias("ids"))


def array_and(arrays: DataFrame, a: str, b: str) -> DataFrame:
    x, y = (arrays.where(F.col("list_id") == i).select("seg", F.col("ids").alias(n)) for i, n in ((a, "x"), (b, "y")))
    return x.join(y, "seg").select(F.explode(F.array_intersect("x", "y")).alias("rid"))


def array_or(arrays: DataFrame, a: str, b: str) -> DataFrame:
    x, y = (arrays.where(F.col("list_id") == i).select("seg", F.col("ids").alias(n)) for i, n in ((a, "x"), (b, "y")))
    both = F.array_union(F.coalesce("x", F.array().cast("array<long>")), F.coalesce("y", F.array().cast("array<long>")))
    return x.join(y, "seg", "full_outer").select(F.explode(both).alias("rid"))


def with_gaps(postings: DataFrame, segment_bits: int = 20) -> DataFrame:
    """Position, block and gap of each member; the first gap is the first member.

    Members are ordered inside (list, segment), so a hot list is many tasks; a table of one row for each of these carries counts and last members over.
    """
    x = postings.withColumn("seg", F.shiftright("rid", segment_bits))
    inside = Window.partitionBy("list_id", "seg").orderBy("rid")
    order = Window.partitionBy("list_id").orderBy("seg")
    ends = x.groupBy("list_id", "seg").agg(F.count("*").alias("n"), F.max("rid").alias("hi"))
    carried = ends.select("list_id", "seg", F.coalesce(F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("start"), F.lag("hi").over(order).alias("before_seg"))
    x = x.select("list_id", "seg", "rid", (F.row_number().over(inside) - 1).alias("at"), F.lag("rid").over(inside).alias("before")).join(carried, ["list_id", "seg"])
    x = x.select("list_id", "rid", (F.col("start") + F.col("at")).cast("long").alias("pos"), (F.col("rid") - F.coalesce("before", "before_seg", F.lit(0))).alias("gap"))
    return x.withColumn("block", F.floor(F.col("pos") / 128))


def groups(postings: DataFrame, width: int) -> DataFrame:
    """(list_id, grp, members, previous group) of the non-empty groups of a bitmap."""
    x = postings.groupBy("list_id", F.floor(F.col("rid") / width).alias("grp")).agg(F.count("*").alias("members"))
    return x.withColumn("before", F.coalesce(F.lag("grp").over(Window.partitionBy("list_id").orderBy("grp")), F.lit(-1)))


def bit_length(x: Column) -> Column:
    return F.when(x <= 0, 0).otherwise(F.length(F.bin(x)))


def size_by_formula(postings: DataFrame, codec: str) -> DataFrame:
    """(list_id, bytes) without encoding, for the layouts whose size is a formula: payload and skip pointers."""
    if codec == "plain_list":
        out = postings.groupBy("list_id").agg((4 * F.count("*")).alias("bytes"))
    elif codec == "bitset":
        out = postings.groupBy("list_id").agg(F.floor((F.max("rid") + 8) / 8).alias("bytes"))
    elif codec == "chunk16":
        x = postings.groupBy("list_id", F.shiftright("rid", 16).alias("key")).agg(F.count("*").alias("n"))
        out = x.groupBy("list_id").agg((F.lit(4) + F.sum(F.lit(8) + F.when(F.col("n") > 4096, 8192).otherwise(2 * F.col("n")))).alias("bytes"))
    elif codec in ("vb", "quad_bytes"):
        step = 7 if codec == "vb" else 8
        size = F.lit(1) + sum((F.col("gap") >= F.lit(1 << k)).cast("int") for k in range(step, 32, step) if k < 32)
        x = with_gaps(postings).groupBy("list_id", "block").agg(F.sum(size).alias("data"), F.count("*").alias("n"))
        head = F.ceil(F.col("n") / 4) if codec == "quad_bytes" else F.lit(0)
        out = x.groupBy("list_id").agg(F.sum(F.col("data") + head + 8).alias("bytes"))
    elif codec in ("patched_full", "lane_patched_full"):
        x = with_gaps(postings).groupBy("list_id", "block").agg(F.max("gap").alias("most"))
        out = x.groupBy("list_id").agg(F.sum(F.lit(9) + 16 * bit_length(F.col("most"))).alias("bytes"))
    elif codec == "lane_bp128_fixed":
        x = with_gaps(postings).groupBy("list_id", "block").agg((F.max("rid") - F.min("rid")).alias("most"))
        out = x.groupBy("list_id").agg(F.sum(F.lit(9) + 16 * bit_length(F.col("most"))).alias("bytes"))
    elif codec == "wah":
        x = groups(postings, 31)
        joined = (F.col("members") == 31) & (F.lag("members").over(Window.partitionBy("list_id").orderBy("grp")) == 31) & (F.col("grp") == F.col("before") + 1)
        x = x.withColumn("joined", F.coalesce(joined, F.lit(False)))
        out = x.groupBy("list_id").agg((4 * F.sum((~F.col("joined")).cast("int") + (F.col("grp") > F.col("before") + 1).cast("int"))).alias("bytes"))
    else:
        raise ValueError(f"the size of {codec} has no formula")
    return out.select("list_id", F.col("bytes").cast("long"))
