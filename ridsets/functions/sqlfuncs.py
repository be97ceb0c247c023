"""SQL functions over encoded sets, Arrow-vectorised: rl_encode, rl_decode, rl_and, rl_or, rl_count, rl_contains, rl_bytes, rl_explode, rl_query, and the aggregates rl_and_agg, rl_or_agg.

A set is one binary: n and n_bits (4 bytes each), the number of skip pointers and the pointers, then the payload.
"""

from __future__ import annotations

import struct
from collections import Counter

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ridsets import codecs
from ridsets.kernels import sets
from ridsets.model import SEGMENT_BITS, Encoded
from ridsets.operators.ops import merged
from ridsets.plans.algebra import evaluate, parse


def to_blob(e: Encoded) -> bytes:
    return struct.pack("<III", e.n, e.n_bits, len(e.skips)) + e.skips.astype("<u4").tobytes() + e.payload


def from_blob(blob: bytes) -> Encoded:
    n, n_bits, k = struct.unpack_from("<III", blob)
    skips = np.frombuffer(blob, "<u4", 2 * k, 12).astype(np.int64).reshape(-1, 2)
    return Encoded(bytes(blob[12 + 8 * k :]), n, n_bits, skips)


def _live(*columns: pa.Array) -> tuple[np.ndarray, list[list]]:
    """Which rows have no null argument, and the arguments of those rows."""
    live = np.ones(len(columns[0]), dtype=bool)
    for c in columns:
        live &= c.is_valid().to_numpy(zero_copy_only=False)
    keep = pa.array(live)
    return live, [c.filter(keep) for c in columns]


def _buffers(blobs: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a binary array and n + 1 bounds, without a copy of single values."""
    blobs = blobs.cast(pa.large_binary())
    bounds = np.frombuffer(blobs.buffers()[1], np.int64)[blobs.offset : blobs.offset + len(blobs) + 1] if len(blobs) else np.zeros(1, np.int64)
    return np.frombuffer(blobs.buffers()[2] or b"", np.uint8), bounds


def _blobs(column: pa.Array) -> list[Encoded]:
    data, bounds = _buffers(column)
    return [from_blob(data[a:b].tobytes()) for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]


def _lists(live: np.ndarray, members: list[np.ndarray]) -> pa.Array:
    """An array<int> column from the members of the live rows; the others are null."""
    sizes = np.zeros(len(live), np.int64)
    sizes[live] = [len(m) for m in members]
    flat = np.concatenate(members).astype(np.int32) if members else np.zeros(0, np.int32)
    edges = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(edges), pa.array(flat), mask=pa.array(~live))


def _filled(live: np.ndarray, values: np.ndarray, target: pa.DataType) -> pa.Array:
    out = np.zeros(len(live), values.dtype)
    out[live] = values
    return pa.array(out, target, mask=~live)


def rl_encode(ids: pa.Array, codec: pa.Array) -> pa.Array:
    live, (ids, codec) = _live(ids, codec)
    flat, bounds = ids.flatten(), np.concatenate([[0], np.cumsum(pa.compute.list_value_length(ids).to_numpy(zero_copy_only=False))]).astype(np.int64)
    valid = flat.is_valid().to_numpy(zero_copy_only=False)
    values = flat.fill_null(0).to_numpy(zero_copy_only=False)
    made = iter([to_blob(codecs.get(c).encode(values[a:b][valid[a:b]])) for a, b, c in zip(bounds[:-1], bounds[1:], codec.to_pylist(), strict=True)])
    return pa.array([next(made) if x else None for x in live], pa.binary())


def rl_decode(blob: pa.Array, codec: pa.Array) -> pa.Array:
    live, (blob, codec) = _live(blob, codec)
    return _lists(live, [codecs.get(c).decode(e) for e, c in zip(_blobs(blob), codec.to_pylist(), strict=True)])


def _paired(how, a: pa.Array, b: pa.Array, codec: pa.Array) -> pa.Array:
    live, (a, b, codec) = _live(a, b, codec)
    return _lists(live, [how(c, [x, y]) for x, y, c in zip(_blobs(a), _blobs(b), codec.to_pylist(), strict=True)])


def rl_and(a: pa.Array, b: pa.Array, codec: pa.Array) -> pa.Array:
    return _paired(sets.intersect, a, b, codec)


def rl_or(a: pa.Array, b: pa.Array, codec: pa.Array) -> pa.Array:
    return _paired(sets.union, a, b, codec)


def rl_count(blob: pa.Array) -> pa.Array:
    """Read from the heads of all sets at once."""
    live, (blob,) = _live(blob)
    data, bounds = _buffers(blob)
    heads = data[bounds[:-1, None] + np.arange(4)].astype(np.int64) if len(blob) else np.zeros((0, 4), np.int64)
    return _filled(live, (heads << (8 * np.arange(4))).sum(1), pa.int64())


def rl_contains(blob: pa.Array, codec: pa.Array, rid: pa.Array) -> pa.Array:
    live, (blob, codec, rid) = _live(blob, codec, rid)
    found = [r >= 0 and len(sets.narrow(codecs.get(c), e, np.array([r]), Counter())) > 0 for e, c, r in zip(_blobs(blob), codec.to_pylist(), rid.to_pylist(), strict=True)]
    return _filled(live, np.array(found, dtype=bool), pa.bool_())


def rl_bytes(blob: pa.Array) -> pa.Array:
    live, (blob,) = _live(blob)
    return _filled(live, np.diff(_buffers(blob)[1]).astype(np.int32), pa.int32())


def rl_and_agg(blobs: pd.Series, codec: pd.Series) -> bytes:
    return _aggregate(blobs, codec, sets.intersect)


def rl_or_agg(blobs: pd.Series, codec: pd.Series) -> bytes:
    return _aggregate(blobs, codec, sets.union)


def _aggregate(blobs: pd.Series, codec: pd.Series, how) -> bytes:
    live = blobs.notna()
    name = codec[live].iloc[0] if live.any() else "plain_list"
    return to_blob(codecs.get(name).encode(how(name, [from_blob(b) for b in blobs[live]])))


class Explode:
    """rl_explode(blob, codec): the members as rows."""

    def eval(self, blob: bytes, codec: str):
        if blob is not None and codec is not None:
            for i in codecs.get(codec).decode(from_blob(bytes(blob))).tolist():
                yield (i,)


class Query:
    """rl_query(table, '(a|b)&c', bits): the members of an expression over a table of segments, which the call partitions by segment."""

    @staticmethod
    def analyze(table, expression, bits=None):
        from pyspark.sql.types import LongType, StructType
        from pyspark.sql.udtf import AnalyzeResult, PartitioningColumn

        return AnalyzeResult(schema=StructType().add("rid", LongType()), partitionBy=[PartitioningColumn("seg")])

    def __init__(self):
        self.rows, self.seg, self.text, self.bits = {}, 0, "", SEGMENT_BITS

    def eval(self, row, expression: str, bits: int = SEGMENT_BITS):
        table = np.array([(s["off"], s["start"]) for s in row["skips"]], dtype=np.int64).reshape(-1, 2)
        self.rows.setdefault(row["list_id"], []).append((row["codec"], Encoded(bytes(row["payload"]), row["n"], row["n_bits"], table)))
        self.seg, self.text, self.bits = row["seg"], expression, bits

    def terminate(self):
        if self.rows:
            for i in evaluate(parse(self.text), {k: merged(v) for k, v in self.rows.items()}).tolist():
                yield (i + (self.seg << self.bits),)


def register(spark: SparkSession) -> None:
    """All functions under their names, for SQL and F.call_function."""
    types = {rl_encode: "binary", rl_decode: "array<int>", rl_and: "array<int>", rl_or: "array<int>", rl_count: "bigint", rl_contains: "boolean", rl_bytes: "int"}
    for f, ddl in types.items():
        spark.udf.register(f.__name__, F.arrow_udf(f, ddl))
    for f in (rl_and_agg, rl_or_agg):
        spark.udf.register(f.__name__, F.pandas_udf(f, "binary"))
    spark.udtf.register("rl_explode", F.udtf(Explode, returnType="local int"))
    spark.udtf.register("rl_query", F.udtf(Query))
