"""Matroska columns: a streaming EBML parser that turns files into packet tables, and a small lossless writer.

The parser walks variable-length elements (ids of 1-4 bytes, sizes of 1-8 bytes, unknown sizes of segments and
clusters included), reads tracks, clusters, simple blocks and block groups, all three lacings
and cues.  A packet is (track, timestamp, keyframe, first byte, length); bytes are not copied.

The writer stores a payload as 8-bit PCM frames, FRAME bytes each, with blocks of up to LACED frames of equal size
in fixed-size lacing, and a cue for every cluster.  Nothing in the file depends on anything but the payload, so equal texts
give equal files.

Edge cases: null and empty texts become one frame of spaces; a truncated or foreign file raises ValueError, and nothing else, in `parse`, and is one row with the reason in the packet table, whose other files are read on; texts of any
length are written and read cluster by cluster.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

# Element ids of the Matroska and EBML specifications.
EBML, EBML_VERSION, EBML_READ_VERSION, EBML_MAX_ID, EBML_MAX_SIZE = 0x1A45DFA3, 0x4286, 0x42F7, 0x42F2, 0x42F3
DOC_TYPE, DOC_VERSION, DOC_READ_VERSION = 0x4282, 0x4287, 0x4285
SEGMENT, INFO, TIMESTAMP_SCALE, MUXING_APP, WRITING_APP, DURATION = 0x18538067, 0x1549A966, 0x2AD7B1, 0x4D80, 0x5741, 0x4489
TRACKS, TRACK_ENTRY, TRACK_NUMBER, TRACK_UID, TRACK_TYPE, CODEC_ID, DEFAULT_DURATION = 0x1654AE6B, 0xAE, 0xD7, 0x73C5, 0x83, 0x86, 0x23E383
AUDIO, SAMPLING_RATE, CHANNELS, BIT_DEPTH, FLAG_LACING = 0xE1, 0xB5, 0x9F, 0x6264, 0x9C
CLUSTER, CLUSTER_TIMESTAMP, SIMPLE_BLOCK, BLOCK_GROUP, BLOCK, REFERENCE_BLOCK = 0x1F43B675, 0xE7, 0xA3, 0xA0, 0xA1, 0xFB
CUES, CUE_POINT, CUE_TIME, CUE_TRACK_POSITIONS, CUE_TRACK, CUE_CLUSTER_POSITION = 0x1C53BB6B, 0xBB, 0xB3, 0xB7, 0xF7, 0xF1
SEEK_HEAD, TAGS, CHAPTERS, ATTACHMENTS = 0x114D9B74, 0x1254C367, 0x1043A770, 0x1941A469

TOP_LEVEL = frozenset((INFO, TRACKS, CLUSTER, CUES, SEEK_HEAD, TAGS, CHAPTERS, ATTACHMENTS))
FRAME, LACED, BLOCKS_PER_CLUSTER, RATE = 192, 8, 64, 8000
SCALE_NS = 1_000_000


# -- writing ---------------------------------------------------------------------------------------------------------


def _size(n: int) -> bytes:
    width = 1
    while n >= (1 << (7 * width)) - 1:
        width += 1
    return ((1 << (7 * width)) | n).to_bytes(width, "big")


def _id(e: int) -> bytes:
    return e.to_bytes((e.bit_length() + 7) // 8, "big")


def element(e: int, body: bytes) -> bytes:
    return _id(e) + _size(len(body)) + body


def _uint(e: int, v: int) -> bytes:
    return element(e, v.to_bytes(max(1, (v.bit_length() + 7) // 8), "big"))


def lace(frames: list[bytes], kind: str) -> bytes:
    """Frame count, sizes and data of a laced block: 'xiph', 'ebml' or 'fixed'."""
    head = bytes([len(frames) - 1])
    if kind == "xiph":
        head += b"".join(b"\xff" * (len(f) // 255) + bytes([len(f) % 255]) for f in frames[:-1])
    elif kind == "ebml":
        head += _size(len(frames[0]))
        for a, b in zip(frames, frames[1:-1], strict=False):
            delta, width = len(b) - len(a), 1
            while not -(1 << (7 * width - 1)) < delta < (1 << (7 * width - 1)):
                width += 1
            head += ((1 << (7 * width)) | (delta + (1 << (7 * width - 1)) - 1)).to_bytes(width, "big")
    elif len({len(f) for f in frames}) > 1:
        raise ValueError("fixed-size lacing needs frames of one size")
    return head + b"".join(frames)


LACING = {"none": 0x00, "xiph": 0x02, "fixed": 0x04, "ebml": 0x06}
_HEADER = element(
    EBML,
    _uint(EBML_VERSION, 1) + _uint(EBML_READ_VERSION, 1) + _uint(EBML_MAX_ID, 4) + _uint(EBML_MAX_SIZE, 8) + element(DOC_TYPE, b"matroska") + _uint(DOC_VERSION, 4) + _uint(DOC_READ_VERSION, 2),
)
_FRAME_MS = FRAME * 1000 // RATE
_TRACKS = element(
    TRACKS,
    element(
        TRACK_ENTRY,
        _uint(TRACK_NUMBER, 1) + _uint(TRACK_UID, 1) + _uint(TRACK_TYPE, 2) + _uint(FLAG_LACING, 1) + _uint(DEFAULT_DURATION, _FRAME_MS * 1_000_000)
        + element(CODEC_ID, b"A_PCM/INT/LIT") + element(AUDIO, element(SAMPLING_RATE, bytes.fromhex("45fa0000")) + _uint(CHANNELS, 1) + _uint(BIT_DEPTH, 8)),
    ),
)
_INFO = element(INFO, _uint(TIMESTAMP_SCALE, SCALE_NS) + element(MUXING_APP, b"ridsets") + element(WRITING_APP, b"ridsets"))


def write_pcm(payload: bytes) -> bytes:
    """A Matroska file of one 8-bit PCM track; the payload's length is a positive multiple of FRAME."""
    if not payload or len(payload) % FRAME:
        raise ValueError(f"the payload must be a positive multiple of {FRAME} bytes")
    n, body, cues, at = len(payload) // FRAME, [_INFO, _TRACKS], [], len(_INFO) + len(_TRACKS)
    per = LACED * BLOCKS_PER_CLUSTER
    for c in range(0, n, per):
        blocks = [_uint(CLUSTER_TIMESTAMP, c * _FRAME_MS)]
        for b in range(c, min(n, c + per), LACED):
            k = min(LACED, n - b)
            flags = 0x80 | (LACING["fixed"] if k > 1 else 0)
            head = b"\x81" + ((b - c) * _FRAME_MS).to_bytes(2, "big") + bytes([flags]) + (bytes([k - 1]) if k > 1 else b"")
            blocks.append(element(SIMPLE_BLOCK, head + payload[b * FRAME : (b + k) * FRAME]))
        cluster = element(CLUSTER, b"".join(blocks))
        cues.append(element(CUE_POINT, _uint(CUE_TIME, c * _FRAME_MS) + element(CUE_TRACK_POSITIONS, _uint(CUE_TRACK, 1) + _uint(CUE_CLUSTER_POSITION, at))))
        body.append(cluster)
        at += len(cluster)
    body.append(element(CUES, b"".join(cues)))
    return _HEADER + element(SEGMENT, b"".join(body))


# -- reading ---------------------------------------------------------------------------------------------------------


def _read_id(data, at: int) -> tuple[int, int]:
    first = data[at] if at < len(data) else 0
    width = 9 - first.bit_length()
    if not 1 <= width <= 4 or at + width > len(data):
        raise ValueError(f"no element id at byte {at}")
    return int.from_bytes(data[at : at + width], "big"), at + width


def _read_size(data, at: int) -> tuple[int | None, int, int]:
    """Value (None: unknown), next byte, width."""
    first = data[at] if at < len(data) else 0
    width = 9 - first.bit_length()
    if width > 8 or at + width > len(data):
        raise ValueError(f"no element size at byte {at}")
    value = int.from_bytes(data[at : at + width], "big") & ((1 << (7 * width)) - 1)
    return (None if value == (1 << (7 * width)) - 1 else value), at + width, width


def elements(data, at: int, end: int) -> Iterator[tuple[int, int, int]]:
    """(id, first byte, byte after the last) of the elements in a range. One of unknown size reaches to the next element of its own level."""
    while at < end:
        e, at = _read_id(data, at)
        size, at, _ = _read_size(data, at)
        if size is None:
            if e not in (SEGMENT, CLUSTER):
                raise ValueError("only segments and clusters may have an unknown size")
            stop = end if e == SEGMENT else _unknown_end(data, at, end)
        else:
            stop = at + size
        if stop > end:
            raise ValueError(f"element {e:#x} runs past its parent")
        yield e, at, stop
        at = stop


def _unknown_end(data, at: int, end: int) -> int:
    while at < end:
        e, body = _read_id(data, at)
        if e in TOP_LEVEL:
            return at
        size, body, _ = _read_size(data, body)
        at = body + (size or 0)
    return end


def block_frames(data, at: int, end: int) -> tuple[int, int, int, list[tuple[int, int]]]:
    """Track, relative timestamp, flags, and (first byte, length) of the frames of one block."""
    track, at, _ = _read_size(data, at)
    relative = int.from_bytes(data[at : at + 2], "big", signed=True)
    flags = data[at + 2]
    at += 3
    kind = flags & 0x06
    if not kind:
        return track, relative, flags, [(at, end - at)]
    n = data[at] + 1
    at += 1
    if kind == LACING["fixed"]:
        size, odd = divmod(end - at, n)
        if odd:
            raise ValueError("fixed-size lacing of unequal frames")
        return track, relative, flags, [(at + i * size, size) for i in range(n)]
    sizes = []
    if kind == LACING["xiph"]:
        for _ in range(n - 1):
            size = 0
            while data[at] == 255:
                size += 255
                at += 1
            sizes.append(size + data[at])
            at += 1
    elif n > 1:
        size, at, _ = _read_size(data, at)
        sizes.append(size)
        for _ in range(n - 2):
            delta, at, width = _read_size(data, at)
            raw = (1 << (7 * width)) - 1 if delta is None else delta
            sizes.append(sizes[-1] + raw - ((1 << (7 * width - 1)) - 1))
    rest = end - at - sum(sizes)
    if rest < 0 or any(s < 0 for s in sizes):
        raise ValueError("laced frames run past their block")
    spans = []
    for size in [*sizes, rest]:
        spans.append((at, size))
        at += size
    return track, relative, flags, spans


def _number(data, at: int, end: int) -> int:
    return int.from_bytes(data[at:end], "big")


def parse(data) -> dict:
    """Tracks, packets and cues of a Matroska file; ValueError for all that is none.

    packets: (track, timestamp, keyframe, first byte, length) in file order, timestamps in units of the file's scale with the default
    duration of the track spread over laced frames. cues: (time, track, first byte of the cluster element).
    """
    try:
        return _parsed(memoryview(data))
    except (IndexError, KeyError, TypeError, OverflowError) as e:
        raise ValueError(f"broken file: {type(e).__name__} {e}") from e


def _parsed(data: memoryview) -> dict:
    scale, tracks, packets, cues, segment = 1_000_000, {}, [], [], None
    for e, at, end in elements(data, 0, len(data)):
        if e == EBML:
            kinds = [bytes(data[a:b]) for k, a, b in elements(data, at, end) if k == DOC_TYPE]
            if kinds and kinds[0].rstrip(b"\0") not in (b"matroska", b"webm"):
                raise ValueError(f"document type {kinds[0]!r}")
        if e != SEGMENT:
            continue
        segment, children = at, list(elements(data, at, end))
        for k, a, b in children:  # durations are in this scale, wherever it stands
            if k == INFO:
                scale = next((_number(data, x, y) for j, x, y in elements(data, a, b) if j == TIMESTAMP_SCALE), scale)
        if not scale:
            raise ValueError("a timestamp scale of 0")
        for k, a, b in children:
            if k == TRACKS:
                for j, x, y in elements(data, a, b):
                    if j == TRACK_ENTRY:
                        entry = {m: (u, v) for m, u, v in elements(data, x, y)}
                        number = _number(data, *entry[TRACK_NUMBER])
                        tracks[number] = {
                            "type": _number(data, *entry[TRACK_TYPE]) if TRACK_TYPE in entry else None,
                            "codec": bytes(data[slice(*entry[CODEC_ID])]).decode("ascii", "replace") if CODEC_ID in entry else None,
                            "frame": _number(data, *entry[DEFAULT_DURATION]) // scale if DEFAULT_DURATION in entry else 0,
                        }
            elif k == CLUSTER:
                base = 0
                for j, x, y in elements(data, a, b):
                    if j == CLUSTER_TIMESTAMP:
                        base = _number(data, x, y)
                        continue
                    if j == SIMPLE_BLOCK:
                        found, key = [(x, y)], None
                    elif j == BLOCK_GROUP:
                        inner = list(elements(data, x, y))
                        found, key = [(u, v) for m, u, v in inner if m == BLOCK], all(m != REFERENCE_BLOCK for m, _, _ in inner)
                    else:
                        continue
                    for u, v in found:
                        track, relative, flags, spans = block_frames(data, u, v)
                        step, t = tracks.get(track, {"frame": 0})["frame"], base + relative
                        shown = bool(flags & 0x80) if key is None else key
                        packets += [(track, t + i * step, shown, p, size) for i, (p, size) in enumerate(spans)]
            elif k == CUES:
                for j, x, y in elements(data, a, b):
                    if j == CUE_POINT:
                        when, places = None, []
                        for m, u, v in elements(data, x, y):
                            if m == CUE_TIME:
                                when = _number(data, u, v)
                            elif m == CUE_TRACK_POSITIONS:
                                entry = {q: _number(data, f, g) for q, f, g in elements(data, u, v)}
                                places.append((entry.get(CUE_TRACK), segment + entry[CUE_CLUSTER_POSITION]))
                        cues += [(when, track, place) for track, place in places]
    if segment is None:
        raise ValueError("no segment")
    return {"scale": scale, "tracks": tracks, "packets": packets, "cues": cues}


def read_payload(data, parsed: dict, track: int = 1) -> bytes:
    return b"".join(data[p : p + size] for t, _, _, p, size in parsed["packets"] if t == track)


PACKETS_DDL = "id long, track int, timestamp long, keyframe boolean, first_byte long, n_bytes long, error string"


def packet_table(files: DataFrame, id_col: str, data_col: str) -> DataFrame:
    """One row for each packet of each file; null files have none, a file that cannot be parsed has one with the error and no packet."""
    target = pa.schema([("id", pa.int64()), ("track", pa.int32()), ("timestamp", pa.int64()), ("keyframe", pa.bool_()), ("first_byte", pa.int64()), ("n_bytes", pa.int64()), ("error", pa.string())])

    def run(batches):
        for batch in batches:
            for key, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if data.is_valid:
                    try:
                        rows = [(key, *p, None) for p in parse(data.as_py())["packets"]]
                    except ValueError as e:
                        rows = [(key, None, None, None, None, None, str(e))]
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), target.types, strict=True)], schema=target)

    return files.select(files[id_col].cast("long").alias("id"), files[data_col].alias("data")).mapInArrow(run, PACKETS_DDL)


MEDIA_DDL = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def describe(text: bytes) -> tuple:
    padded = text + b" " * (-len(text) % FRAME if text else FRAME)
    stored = write_pcm(padded)
    parsed = parse(stored)
    payload = read_payload(stored, parsed)
    samples = np.frombuffer(payload, np.uint8)
    sums = np.bincount(samples, minlength=256)
    mean = float((sums * np.arange(256)).sum() / len(samples))
    packets = parsed["packets"]
    feature = f"packets={len(packets)};cues={len(parsed['cues'])};last_ms={packets[-1][1]};levels={int((sums > 0).sum())};mean={mean:.3f};zero_cross={int(np.count_nonzero(np.diff((samples >= 96).view(np.int8))))}"
    return len(text), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(stored), hashlib.sha256(stored).hexdigest(), feature


def media_features(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Stores each text as a PCM track, reads the file back and describes it."""
    target = pa.schema([("doc_id", pa.int64()), *[(n, pa.int64()) for n in ("n_bytes", "payload_bytes")], ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())])

    def run(batches):
        for batch in batches:
            for part in range(0, batch.num_rows, 500):
                piece = batch.slice(part, 500)
                rows = [describe(t.as_buffer().to_pybytes() if t.is_valid else b"") for t in piece.column(1)]
                yield pa.RecordBatch.from_arrays([piece.column(0), *(pa.array(c, t) for c, t in zip(zip(*rows, strict=True), target.types[1:], strict=True))], schema=target)

    return df.select(df[id_col].cast("long").alias("doc_id"), df[text_col].cast("binary").alias("text")).mapInArrow(run, MEDIA_DDL)


def op10_matroska_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_features(spark.read.parquet(f"{sf_dir}/documents.parquet"), "doc_id", "text")
