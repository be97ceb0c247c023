"""Encoding, decoding and set operations on lists, segment by segment.

A list is cut into segments of 2**segment_bits ids; one encoded row holds one (list, segment). That bounds a row, a
task's memory and the skew of a hot list at once. Operations filter the index to the lists of the expression and run it in one task for each
segment: one shuffle. Over a stored index, `prune` first keeps the segments in which the expression can hold at all, which costs a scan of two narrow columns. Lists that are not stored
are shuffled once by segment, and encoded and evaluated in the same task (`evaluate_postings`).

An index that grew by appending may hold several rows of one (list, segment); every operation here takes their union for the list's members.
"""

from __future__ import annotations

import time
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ridsets import codecs
from ridsets.model import SEGMENT_BITS, SEGMENTS, Encoded, as_set
from ridsets.operators import native
from ridsets.plans import advisor
from ridsets.plans.algebra import And, Leaf, Or, evaluate as evaluate_segment, leaves, normalise

_SKIP = pa.list_(pa.struct([("off", pa.int32()), ("start", pa.int32())]))
_SCHEMA = pa.schema(
    [
        ("list_id", pa.string()), ("seg", pa.int32()), ("codec", pa.string()), ("n", pa.int32()), ("lo", pa.int32()), ("hi", pa.int32()), ("n_bits", pa.int32()),
        ("payload", pa.binary()), ("skips", _SKIP), ("bytes_payload", pa.int32()), ("bytes_skips", pa.int32()),
    ]
)
FLUSH_ROWS, FLUSH_BYTES = 2000, 8 << 20


def encode_lists(postings: DataFrame, codec: str = "auto", segment_bits: int = SEGMENT_BITS, **opts) -> DataFrame:
    """postings (list_id, rid) to encoded segments. `codec` 'auto' picks a layout for each (list, segment). Repeated members count once; null ids and rids are dropped."""
    if not 16 <= segment_bits <= 31:
        raise ValueError("segment_bits must be from 16 to 31")
    if codec != "auto":
        codecs.get(codec)

    def run(batches):
        held: list = []
        key, parts, size = None, [], 0

        def flush():
            columns = list(zip(*held, strict=True)) if held else []
            out = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, _SCHEMA.types, strict=True)], schema=_SCHEMA) if held else None
            held.clear()
            return out

        def close():
            local = as_set(np.concatenate(parts))
            name = advisor.pick_segment(local) if codec == "auto" else codec
            e = codecs.get(name).encode(local, **opts)
            skips = [{"off": int(o), "start": int(s)} for o, s in e.skips]
            held.append((*key, name, e.n, int(local[0]), int(local[-1]), min(e.n_bits, 2**31 - 1), e.payload, skips, len(e.payload), 8 * len(skips)))
            return len(e.payload)

        for batch in batches:
            if not batch.num_rows:
                continue
            ids, seg, local = batch.column(0).dictionary_encode(), batch.column(1).to_numpy(), batch.column(2).to_numpy()
            code, names = ids.indices.to_numpy(), ids.dictionary.to_pylist()
            cuts = np.flatnonzero((np.diff(code) != 0) | (np.diff(seg) != 0)) + 1
            for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(seg)], strict=True):
                here = (names[code[a]], int(seg[a]))
                if here != key:
                    if key is not None:
                        size += close()
                    key, parts = here, []
                parts.append(local[a:b].astype(np.int64))
            if len(held) >= FLUSH_ROWS or size >= FLUSH_BYTES:
                if held:
                    yield flush()
                size = 0
        if key is not None:
            close()
        if held:
            yield flush()

    mask = (1 << segment_bits) - 1
    rows = postings.where("list_id is not null and rid is not null").select("list_id", F.shiftright("rid", segment_bits).cast("int").alias("seg"), F.col("rid").bitwiseAND(F.lit(mask)).cast("int").alias("local"))
    return rows.repartition("list_id", "seg").sortWithinPartitions("list_id", "seg", "local").mapInArrow(run, SEGMENTS)


def as_encoded(payload: bytes, n: int, n_bits: int, skips) -> Encoded:
    table = np.array([(s["off"], s["start"]) for s in skips], dtype=np.int64).reshape(-1, 2)
    return Encoded(payload, n, n_bits, table)


def _sets(batch) -> list[Encoded]:
    """The encoded sets of a batch's rows."""
    skips = batch.column("skips")
    skips = skips.combine_chunks() if isinstance(skips, pa.ChunkedArray) else skips
    flat = skips.flatten()
    pairs = np.stack([flat.field("off").to_numpy(), flat.field("start").to_numpy()], axis=1).astype(np.int64) if len(flat) else np.zeros((0, 2), np.int64)
    ends = np.cumsum(pa.compute.fill_null(pa.compute.list_value_length(skips), 0).to_numpy())
    columns = (batch.column(c).to_pylist() for c in ("payload", "n", "n_bits"))
    return [Encoded(p, n, b, pairs[a:z]) for p, n, b, a, z in zip(*columns, [0, *ends[:-1].tolist()], ends.tolist(), strict=True)]


def lists_of(rows) -> dict[str, tuple[str, Encoded]]:
    """The lists of one segment's rows; several rows of one list are united."""
    held: dict[str, list[tuple[str, Encoded]]] = {}
    for name, codec, e in zip(rows.column("list_id").to_pylist(), rows.column("codec").to_pylist(), _sets(rows), strict=True):
        held.setdefault(name, []).append((codec, e))
    return {name: merged(sets) for name, sets in held.items()}


def merged(sets: list[tuple[str, Encoded]]) -> tuple[str, Encoded]:
    """One set for the sets that batches appended to one (list, segment), in the layout of the first."""
    if len(sets) == 1:
        return sets[0]
    return sets[0][0], codecs.get(sets[0][0]).encode(np.concatenate([codecs.get(c).decode(e) for c, e in sets]))


def compacted(segments: DataFrame) -> DataFrame:
    """One row for each (list, segment): rows that batches appended are united, in the layout of the first."""

    def run(key, table):
        rows = table.combine_chunks()
        ((name, (codec, e)),) = lists_of(rows).items()
        local = codecs.get(codec).decode(e)
        skips = [{"off": int(o), "start": int(s)} for o, s in e.skips]
        row = (name, key[1].as_py(), codec, e.n, int(local[0]), int(local[-1]), e.n_bits, e.payload, skips, len(e.payload), 8 * len(skips))
        return pa.table([pa.array([x], t) for x, t in zip(row, _SCHEMA.types, strict=True)], schema=_SCHEMA)

    return segments.select(*_SCHEMA.names).groupBy("list_id", "seg").applyInArrow(run, SEGMENTS)


def decode_lists(segments: DataFrame, ids: list[str] | None = None, segment_bits: int = SEGMENT_BITS) -> DataFrame:
    """Encoded segments to postings, row by row and without a shuffle: a member that two batches appended comes twice, unless the index is `compacted`."""
    if ids is not None:
        segments = segments.where(F.col("list_id").isin(ids))

    def run(batches):
        for batch in batches:
            for i, (name, e) in enumerate(zip(batch.column("codec").to_pylist(), _sets(batch), strict=True)):
                rid = codecs.get(name).decode(e) + (batch.column("seg")[i].as_py() << segment_bits)
                yield pa.RecordBatch.from_arrays([pa.array([batch.column("list_id")[i].as_py()] * len(rid), pa.string()), pa.array(rid, pa.int64())], ["list_id", "rid"])

    return segments.select("list_id", "seg", "codec", "n", "n_bits", "payload", "skips").mapInArrow(run, "list_id string, rid bigint")


def _can_hold(x) -> Column:
    """Whether an expression can have members in a segment, from the presence of its lists there."""
    if isinstance(x, Leaf):
        return F.array_contains("present", x.list_id)
    parts = [_can_hold(p) for p in x.parts]
    out = parts[0]
    for p in parts[1:]:
        out = (out & p) if isinstance(x, And) else (out | p)
    return out


def complete_segments(segments: DataFrame, expr) -> DataFrame:
    """The segments (seg) in which an expression can hold: an aggregation over two narrow columns."""
    present = segments.groupBy("seg").agg(F.collect_set("list_id").alias("present"))
    return present.where(_can_hold(expr)).select("seg")


_COSTS = "seg int, counter string, value long"


def _answer(expr, of, seg: int, segment_bits: int, with_cost: bool) -> pa.Table:
    counters: Counter = Counter()
    began = time.perf_counter_ns()
    found = evaluate_segment(expr, of, counters)
    if not with_cost:
        return pa.table({"rid": pa.array(found + (seg << segment_bits), pa.int64())})
    counters["kernel_ns"] = time.perf_counter_ns() - began
    counters["members"] = len(found)
    return pa.table({"seg": pa.array([seg] * len(counters), pa.int32()), "counter": pa.array(list(counters), pa.string()), "value": pa.array(list(counters.values()), pa.int64())})


def evaluate(segments: DataFrame, expr, segment_bits: int = SEGMENT_BITS, prune: bool = False, with_cost: bool = False) -> DataFrame:
    """Members (rid) of an And/Or expression, once each, or with `with_cost` the work counters of every segment (seg, counter, value). `prune` is for a stored index: `segments` is read twice."""
    expr = normalise(expr)
    ids = leaves(expr)
    mine = segments.where(F.col("list_id").isin(ids))
    if prune and isinstance(expr, And):
        mine = mine.join(complete_segments(mine.select("seg", "list_id"), expr), "seg", "left_semi")

    def run(key, table):
        return _answer(expr, lists_of(table.combine_chunks()), key[0].as_py(), segment_bits, with_cost)

    picked = mine.select("seg", "list_id", "codec", "n", "n_bits", "payload", "skips")
    return picked.groupBy("seg").applyInArrow(run, _COSTS if with_cost else "rid long")


FEW_LISTS = 32
QUERY_BITS = 16  # short segments: more tasks on small domains, less memory for each on large ones


def evaluate_postings(postings: DataFrame, expr, codec: str = "auto", segment_bits: int = QUERY_BITS, with_cost: bool = False, **opts) -> DataFrame:
    """As `evaluate` over lists that are not stored: one shuffle by segment, and one task for each that encodes its lists and evaluates them. Null ids and rids are dropped."""
    if not 16 <= segment_bits <= 31:
        raise ValueError("segment_bits must be from 16 to 31")
    expr = normalise(expr)
    ids = leaves(expr)

    def run(key, table):
        which, local = table.column("which").to_numpy(), table.column("local").to_numpy()
        order = np.argsort(which, kind="stable")
        which, local = which[order], local[order].astype(np.int64)
        cut = np.flatnonzero(np.diff(which, prepend=0))
        of = {}
        for a, b in zip(cut.tolist(), [*cut[1:].tolist(), len(which)], strict=True):
            members = np.unique(local[a:b])
            name = advisor.pick_segment(members) if codec == "auto" else codec
            of[ids[which[a] - 1]] = (name, codecs.get(name).encode(members, **opts))
        return _answer(expr, of, key[0].as_py(), segment_bits, with_cost)

    mask = (1 << segment_bits) - 1
    mine = postings.where(F.col("list_id").isin(ids) & F.col("rid").isNotNull())
    if len(ids) <= FEW_LISTS:
        mine = mine.withColumn("which", F.array_position(F.array(*map(F.lit, ids)), F.col("list_id")).cast("int"))
    else:  # a row for each list of the expression
        mine = mine.join(F.broadcast(postings.sparkSession.createDataFrame([(i, k + 1) for k, i in enumerate(ids)], "list_id string, which int")), "list_id")
    mine = mine.select(F.shiftright("rid", segment_bits).cast("int").alias("seg"), "which", F.col("rid").bitwiseAND(F.lit(mask)).cast("int").alias("local"))
    return mine.groupBy("seg").applyInArrow(run, _COSTS if with_cost else "rid long")


def intersect(segments: DataFrame, ids: list[str], **opts) -> DataFrame:
    return evaluate(segments, And(*map(Leaf, ids)), **opts)


FAN_IN, PARTS = 64, 64


def union(segments: DataFrame, ids: list[str] | DataFrame, segment_bits: int = SEGMENT_BITS, fan_in: int = FAN_IN) -> DataFrame:
    """Members of any list; `ids` may be a table (list_id) of any length. Of more than `fan_in` lists, those of one hash part are united first, all parts in one shuffle, and then the parts by a distinct."""
    if isinstance(ids, list) and len(ids) <= fan_in:
        return evaluate(segments, Or(*map(Leaf, ids)), segment_bits)
    if isinstance(ids, list):
        mine, parts = segments.where(F.col("list_id").isin(ids)), -(-len(ids) // fan_in)
    else:
        mine, parts = segments.join(ids.select("list_id").distinct(), "list_id", "left_semi"), PARTS

    def run(key, table):
        of = lists_of(table.combine_chunks())
        return _answer(Or(*map(Leaf, of)), of, key[0].as_py(), segment_bits, False)

    picked = mine.select("seg", F.pmod(F.xxhash64("list_id"), F.lit(parts)).cast("int").alias("part"), "list_id", "codec", "n", "n_bits", "payload", "skips")
    return picked.groupBy("seg", "part").applyInArrow(run, "rid long").distinct()


def difference(segments: DataFrame, a: str, b: str, segment_bits: int = SEGMENT_BITS) -> DataFrame:
    """Members of a that are not in b."""
    both = decode_lists(segments, [a, b], segment_bits)
    return both.where(F.col("list_id") == a).select("rid").distinct().join(both.where(F.col("list_id") == b).select("rid"), "rid", "left_anti")


def symmetric_difference(segments: DataFrame, a: str, b: str, segment_bits: int = SEGMENT_BITS) -> DataFrame:
    """Members of exactly one of two lists."""
    both = decode_lists(segments, [a, b], segment_bits)
    return both.groupBy("rid").agg(F.count_distinct("list_id").alias("n")).where("n = 1").select("rid")


def to_list(segments: DataFrame, list_id: str, segment_bits: int = SEGMENT_BITS) -> DataFrame:
    """One list as rows of sorted ids by segment: (seg, ids)."""
    rows = decode_lists(segments, [list_id], segment_bits)
    return rows.groupBy(F.shiftright("rid", segment_bits).cast("int").alias("seg")).agg(F.array_sort(F.collect_set("rid")).alias("ids"))


def to_bitmap(segments: DataFrame, list_id: str, segment_bits: int = SEGMENT_BITS) -> DataFrame:
    """One list as built-in bitmaps: (list_id, bucket, bitmap)."""
    return native.bitmap_index(decode_lists(segments, [list_id], segment_bits))


def cardinality(segments: DataFrame, expr, segment_bits: int = SEGMENT_BITS) -> DataFrame:
    """How many members an expression has (one row, `n`). A single list is decoded only in segments that have several rows of it."""
    expr = normalise(expr)
    if isinstance(expr, Leaf):
        mine = segments.where(F.col("list_id") == expr.list_id)
        rows = mine.groupBy("seg").agg(F.count("*").alias("rows"), F.sum("n").alias("n"))
        several = evaluate(mine.join(rows.where("rows > 1").select("seg"), "seg", "left_semi"), expr, segment_bits).agg(F.count("*").alias("n"))
        return rows.where("rows = 1").select(F.col("n").cast("long").alias("n")).unionByName(several).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("n"))
    return evaluate(segments, expr, segment_bits).agg(F.count("*").alias("n"))
