"""Removal of repeated spans: Rabin-Karp hashes of every window of WINDOW words, first occurrence kept.

Documents are cut into chunks by ranges of their ids: equal ranges as a rule, and finer ones where ids lie so close that a range holds more than twice the wanted bytes; what is broadcast for that is a
number for each such range, and there are at most half as many as wanted chunks. Each chunk sends the sorted distinct hashes of its windows, packed
and split by their leading bits into buckets; a bucket marks the hashes that a smaller chunk also holds and
sends one bit for each back; with those bits the chunk knows of all its windows which start earlier elsewhere, and merges them into maximal
intervals of words to remove. A hash leaves a chunk once however often it repeats there, so a passage that every document holds costs a bucket one
entry for each chunk. Chunks and buckets both grow with the input up to a bound, so that a message still holds some tens of hashes at 1e14 bytes. All counts are over all windows; nothing is sampled or cut.

Hashes have 64 bits: leading bits pick the bucket, the other 56 are sent. Windows are judged on the input, not on what is left.

Edge cases: null and empty texts have no words and the digest of the empty text; documents shorter than a window lose nothing;
repeated rows of one id follow each other in the order of their text, so all but the first lose what they share; a null id
sorts first; rows of one id, or without one, are one chunk; an empty table gives an empty one; other columns are not looked at.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.llm.textops import Words, as_buffer, slices, window_hashes

WINDOW = 20
CHUNK_BYTES, MOST_CHUNK_BYTES = 8 << 20, 64 << 20
BUCKET_BYTES, MOST_BUCKET_BYTES = 16 << 20, 256 << 20
FINER = 4  # bits by which a range that holds too much is cut
PIECE = 4_000_000  # hashes of a bucket sorted at once
WINDOW_BASE = 0x9FB21C651E98DF25


def _start(key: Column, shift: int) -> Column:
    """The first key of the range of 2**shift keys that holds a key."""
    return F.shiftleft(F.shiftright(key, shift), shift)


def chunked(docs: DataFrame, wanted: int, low: int, high: int, total: int) -> DataFrame:
    """docs with the first id of their chunk's range; null ids have the least number."""
    n = max(1, -(-total // wanted))
    shift = max(0, (high - low).bit_length() - (n - 1).bit_length()) if n > 1 else 64
    if shift >= 64:
        return docs.withColumn("chunk", F.lit(-(2**63)))
    out = docs.withColumn("chunk", _start(F.col("doc_id"), shift))
    while shift:
        heavy = out.where("chunk is not null").groupBy("chunk").agg(F.sum(F.octet_length("text")).alias("bytes"), F.min("doc_id").alias("a"), F.max("doc_id").alias("b"))
        heavy = [r["chunk"] for r in heavy.where(F.col("bytes") > 2 * wanted).where("a < b").select("chunk").collect()]
        if not heavy:
            break
        shift = max(0, shift - FINER)
        crowded = F.broadcast(docs.sparkSession.createDataFrame([(h, True) for h in heavy], "chunk long, crowded boolean"))
        out = out.join(crowded, "chunk", "left").select("doc_id", "text", F.when(F.col("crowded"), _start(F.col("doc_id"), shift)).otherwise(F.col("chunk")).alias("chunk"))
    return out.withColumn("chunk", F.coalesce("chunk", F.lit(-(2**63))))


def _ordered(table: pa.Table) -> pa.Table:
    table = table.select(["doc_id", "text"])
    return table.take(pc.sort_indices(table, [("doc_id", "ascending"), ("text", "ascending")], null_placement="at_start"))


def _chunk_windows(texts: pa.Array, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Window hashes, the word each starts at, and n + 1 word bounds of the texts."""
    hashes, counts = [], [0]
    for _, _, buf, offsets in slices(texts):
        words = Words(buf, offsets)
        hashes.append(words.hashes())
        counts += np.diff(words.first).tolist()
    first = np.cumsum(counts)
    words = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
    windows, bounds = window_hashes(words, first, size, WINDOW_BASE)
    starts = np.repeat(first[:-1], np.diff(bounds)) + (np.arange(len(windows)) - np.repeat(bounds[:-1], np.diff(bounds)))
    return windows, starts, first


def _sender(size: int, bits: int):
    """Chunk to (chunk, bucket, packed hashes)."""

    def run(key, table):
        windows, _, _ = _chunk_windows(_ordered(table).column("text").combine_chunks(), size)
        distinct = np.unique(windows)
        of = (distinct >> np.uint64(64 - bits)).astype(np.int32)
        packed = np.ascontiguousarray(distinct.view(np.uint8).reshape(-1, 8)[:, :7])
        first = np.flatnonzero(np.diff(of, prepend=-1))
        edges = (7 * np.append(first, len(of))).astype(np.int64)
        blobs = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(first), [None, pa.py_buffer(edges), pa.py_buffer(packed)])
        return pa.table({"chunk": pa.array(np.full(len(first), key[0].as_py(), np.int64)), "bucket": pa.array(of[first]), "hashes": blobs.cast(pa.binary())})

    return run


def _judge(key, table):
    """Bucket to one bit for each hash: is it in a smaller chunk too?"""
    table = table.sort_by("chunk").combine_chunks()
    blobs = table.column("hashes")
    lengths = (pa.compute.binary_length(blobs).to_numpy() // 7).astype(np.int64)
    raw = np.frombuffer(b"".join(blobs.to_pylist()), np.uint8).reshape(-1, 7)
    later = np.zeros(len(raw), dtype=bool)
    parts = 1 if len(raw) <= PIECE else 256
    for part in range(parts):  # a large bucket by the hashes' next byte
        at = np.arange(len(raw)) if parts == 1 else np.flatnonzero(raw[:, 6] == part)
        wide = np.zeros((len(at), 8), np.uint8)
        wide[:, :7] = raw if parts == 1 else raw[at]
        values = wide.view(np.uint64).ravel()
        order = np.argsort(values, kind="stable")
        ranked = values[order]
        later[at[order[1:]]] = ranked[1:] == ranked[:-1]
    edges = np.concatenate([[0], np.cumsum(lengths)])
    return pa.table({"chunk": table.column("chunk"), "bucket": table.column("bucket"), "bits": pa.array([np.packbits(later[a:b]).tobytes() for a, b in zip(edges[:-1], edges[1:], strict=True)], pa.binary()), "n": pa.array(lengths, pa.int32())})


def _covered(table: pa.Table, answers: pa.Table, size: int) -> tuple[pa.Table, np.ndarray, np.ndarray]:
    """The chunk in order, whether each of its words goes, and the word bounds of its texts."""
    table = _ordered(table)
    windows, starts, first = _chunk_windows(table.column("text").combine_chunks(), size)
    gone = np.zeros(first[-1] + 1, dtype=np.int32)
    if len(windows):
        answers = answers.sort_by("bucket")
        later = [np.unpackbits(np.frombuffer(b, np.uint8))[:n].astype(bool) for b, n in zip(answers.column("bits").to_pylist(), answers.column("n").to_pylist(), strict=True)]
        _, at, which = np.unique(windows, return_index=True, return_inverse=True)
        repeated = np.concatenate(later)[which]
        here = np.ones(len(windows), dtype=bool)
        here[at] = False
        begin = starts[repeated | here]
        np.add.at(gone, begin, 1)
        np.subtract.at(gone, begin + size, 1)
    return table, np.cumsum(gone)[:-1] > 0, first


def _spans_of(size: int):
    def run(key, table, answers):
        table, gone, first = _covered(table, answers, size)
        edge = np.diff(gone.astype(np.int8), prepend=0, append=0)
        spans = [[] for _ in range(table.num_rows)]
        inner = first[1:-1]  # runs end with their document
        begin = np.union1d(np.flatnonzero(edge == 1), inner[gone[np.minimum(inner, len(gone) - 1)] & (inner < len(gone))] if len(gone) else inner[:0])
        owner = np.searchsorted(first, begin, side="right") - 1
        for b, d in zip(begin.tolist(), owner.tolist(), strict=True):
            stop = b + int(np.argmin(np.append(gone[b : first[d + 1]], False)))
            spans[d].append({"first_word": b - int(first[d]), "n_words": stop - b})
        kind = pa.list_(pa.struct([("first_word", pa.int64()), ("n_words", pa.int64())]))
        return pa.table({"doc_id": table.column("doc_id"), "spans": pa.array(spans, kind), "kept": pa.array([k.decode() for k in _kept(table, gone, first)], pa.string())})

    return run


def _kept(table: pa.Table, gone: np.ndarray, first: np.ndarray):
    buf, offsets = as_buffer(table.column("text"))
    raw, stay = buf.tobytes(), (~gone).tolist()
    for d in range(table.num_rows):
        words = raw[offsets[d] : offsets[d + 1]].split()
        yield b" ".join(compress(words, stay[first[d] : first[d + 1]]))


def _digests_of(size: int):
    def run(key, table, answers):
        table, gone, first = _covered(table, answers, size)
        sums = np.concatenate([[0], np.cumsum(gone)])
        removed = sums[first[1:]] - sums[first[:-1]]
        return pa.table(
            {
                "doc_id": table.column("doc_id"),
                "n_words": pa.array(np.diff(first).astype(np.int64)),
                "n_removed": pa.array(removed.astype(np.int64)),
                "kept_sha256": pa.array([hashlib.sha256(k).hexdigest() for k in _kept(table, gone, first)], pa.string()),
            }
        )

    return run


def _run(df: DataFrame, id_col: str, text_col: str, size: int, finish, ddl: str) -> DataFrame:
    docs = df.select(df[id_col].cast("long").alias("doc_id"), df[text_col].alias("text"))
    low, high, total = docs.agg(F.min("doc_id"), F.max("doc_id"), F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()
    chunk_bytes = min(MOST_CHUNK_BYTES, max(CHUNK_BYTES, total >> 10))
    bucket_bytes = min(MOST_BUCKET_BYTES, max(BUCKET_BYTES, total >> 18))
    bits = max(8, (total // bucket_bytes).bit_length())
    rows = chunked(docs, chunk_bytes, low or 0, high or 0, total).select("chunk", "doc_id", "text")
    sent = rows.groupBy("chunk").applyInArrow(_sender(size, bits), "chunk long, bucket int, hashes binary")
    answers = sent.groupBy("bucket").applyInArrow(_judge, "chunk long, bucket int, bits binary, n int")
    return rows.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(finish(size), ddl)


def remove_repeats(df: DataFrame, id_col: str, text_col: str, size: int = WINDOW) -> DataFrame:
    """doc_id, spans (first_word, n_words: maximal runs of removed words) and kept (the remaining words, one space between)."""
    return _run(df, id_col, text_col, size, _spans_of, "doc_id long, spans array<struct<first_word:long,n_words:long>>, kept string")


def op5_rabin_karp_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return _run(docs, "doc_id", "text", WINDOW, _digests_of, "doc_id long, n_words long, n_removed long, kept_sha256 string")
