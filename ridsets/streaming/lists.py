"""Lists from event streams: windows, sessions, duplicates, and an index that grows batch by batch.

All but `append_segments` and `stream_events` work on batch tables too.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.operators.build import label
from ridsets.operators.ops import encode_lists
from ridsets.sources.tables import SCHEMAS


def stream_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(SCHEMAS["events"]).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def with_event_time(df: DataFrame, ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Watermarks need a timestamp with a zone; the column is cast in the session's."""
    return df.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)


def window_lists(df: DataFrame, attr: str, rid: str = "event_id", ts: str = "ts", size: str = "1 day", slide: str | None = None) -> DataFrame:
    """Lists of each window: (start, list_id, bucket, bitmap, n). Windows overlap if `slide` is given."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    shifted = F.col(rid) + 1
    x = df.select(w.alias("w"), label(attr, F.col(attr)).alias("list_id"), F.bitmap_bucket_number(shifted).alias("bucket"), F.bitmap_bit_position(shifted).alias("bit"))
    out = x.groupBy("w", "list_id", "bucket").agg(F.bitmap_construct_agg("bit").alias("bitmap"))
    return out.select(F.col("w.start").alias("start"), "list_id", "bucket", "bitmap", F.bitmap_count("bitmap").alias("n"))


def session_lists(df: DataFrame, user: str = "user_id", ts: str = "ts", gap: str = "30 minutes") -> DataFrame:
    """(user, start, n) of each session: events of a user less than the gap apart."""
    x = df.groupBy(user, F.session_window(ts, gap).alias("s")).agg(F.count("*").alias("n"))
    return x.select(user, F.col("s.start").alias("start"), "n")


def dedupe(df: DataFrame, key: str = "event_id") -> DataFrame:
    """One row for each key inside the watermark; on a batch table, one for each key."""
    return df.dropDuplicatesWithinWatermark([key]) if df.isStreaming else df.dropDuplicates([key])


def interval_pairs(left: DataFrame, right: DataFrame, key: str, left_ts: str, right_ts: str, within: str = "1 hour") -> DataFrame:
    """Rows of one key whose right time is at most `within` after the left one; on streams, with watermarks on both sides."""
    a, b = left.alias("a"), right.alias("b")
    soon: Column = (F.col(f"b.{right_ts}") >= F.col(f"a.{left_ts}")) & (F.col(f"b.{right_ts}") <= F.col(f"a.{left_ts}") + F.expr(f"interval {within}"))
    return a.join(b, (F.col(f"a.{key}") == F.col(f"b.{key}")) & soon)


def append_segments(path: str, attr: str, rid: str = "event_id", codec: str = "chunk16"):
    """A foreachBatch function: encodes a batch's lists into a folder of its own, so that a replayed batch replaces itself.

    Batches that touch one segment leave a row each; the operations of `ops` take their union, `ops.compacted` makes one row of them.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        postings = batch.select(label(attr, F.col(attr)).alias("list_id"), F.col(rid).cast("bigint").alias("rid"))
        encode_lists(postings, codec).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write


def read_appended(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def build_index(stream: DataFrame, path: str, checkpoint: str, attr: str, **opts):
    """Runs over all that is available now; returns the finished query."""
    query = stream.writeStream.foreachBatch(append_segments(path, attr, **opts)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def segment_state(postings: DataFrame, codec: str = "chunk16", segment_bits: int = 20) -> DataFrame:
    """Open segments as state: on each batch, the encoded (list_id, seg, n, payload) of every segment that got new members. Output mode 'update'. A segment bounds the state of a key."""
    import pandas as pd

    from ridsets import codecs

    def run(key, batches, state):
        held = np.frombuffer(state.get[0], "<u4").astype(np.int64) if state.exists else np.zeros(0, np.int64)
        both = np.unique(np.concatenate([held, *(b["local"].to_numpy(np.int64) for b in batches)]))
        if len(both) > len(held):
            state.update((both.astype("<u4").tobytes(),))
            e = codecs.get(codec).encode(both)
            yield pd.DataFrame({"list_id": [key[0]], "seg": [key[1]], "n": [e.n], "payload": [e.payload]})

    mask = (1 << segment_bits) - 1
    rows = postings.select("list_id", F.shiftright("rid", segment_bits).cast("int").alias("seg"), F.col("rid").bitwiseAND(F.lit(mask)).cast("int").alias("local"))
    return rows.groupBy("list_id", "seg").applyInPandasWithState(run, "list_id string, seg int, n int, payload binary", "members binary", "update", "NoTimeout")


def closed_segments(postings: DataFrame, ts: str = "ts", idle: str = "1 hour", codec: str = "chunk16", segment_bits: int = 20) -> DataFrame:
    """Every (list_id, seg, n, payload) once, encoded when it is full or when the watermark has passed its last event by `idle`; its state goes then. Output mode 'append'.

    `postings` has list_id, rid and a watermarked event time. A segment that gets members after it closed is closed again with the new ones, and `ops.lists_of` unites the rows.
    """
    import pandas as pd

    from ridsets import codecs

    full, wait = 1 << segment_bits, int(pd.Timedelta(idle).total_seconds() * 1000)

    def run(key, batches, state):
        held = np.frombuffer(state.get[0], "<u4").astype(np.int64) if state.exists else np.zeros(0, np.int64)
        last = state.get[1] if state.exists else 0
        if not state.hasTimedOut:
            for b in batches:
                held = np.union1d(held, b["local"].to_numpy(np.int64))
                last = max(last, int(b["ms"].max()))
            if len(held) < full:
                state.update((held.astype("<u4").tobytes(), last))
                state.setTimeoutTimestamp(max(last + wait, state.getCurrentWatermarkMs() + 1))
                return
        state.remove()
        e = codecs.get(codec).encode(held)
        yield pd.DataFrame({"list_id": [key[0]], "seg": [key[1]], "n": [e.n], "payload": [e.payload]})

    mask = full - 1
    rows = postings.select("list_id", F.shiftright("rid", segment_bits).cast("int").alias("seg"), F.col("rid").bitwiseAND(F.lit(mask)).cast("int").alias("local"), F.unix_millis(ts).alias("ms"), ts)
    return rows.groupBy("list_id", "seg").applyInPandasWithState(run, "list_id string, seg int, n int, payload binary", "members binary, last long", "append", "EventTimeTimeout")


def with_static(stream: DataFrame, table: DataFrame, key: str) -> DataFrame:
    """A stream's rows with the columns of a table that does not change while the query runs; rows without a partner stay."""
    return stream.join(table, key, "left")


def late_rows(query) -> int:
    """Rows that a query's stateful operators dropped behind the watermark, in the progress that Spark still keeps."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])
