"""Vectorised byte-level text kernels shared by the operators of this subpackage.

A batch of texts is one byte buffer plus offsets.  Words are maximal runs of bytes outside
{0x20, 0x09..0x0D}; they are found, hashed and combined into shingles without a Python loop over words.
Null texts are empty texts.  Slices bound the scratch memory whatever an Arrow batch holds.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1 << 18

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def _mix_scalar(x: int) -> int:
    x = (x + 0x9E3779B97F4A7C15) & (2**64 - 1)
    x = ((x ^ (x >> 30)) * 0xBF58476D1CE4E5B9) & (2**64 - 1)
    x = ((x ^ (x >> 27)) * 0x94D049BB133111EB) & (2**64 - 1)
    return x ^ (x >> 31)


_BYTE_CODE = np.array([_mix_scalar(i + 1) for i in range(256)], dtype=np.uint64)
_BASE = 0xD6E8FEB86659FD93
_BASE_INVERSE = pow(_BASE, -1, 2**64)


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64."""
    out = np.full(n, np.uint64(base & (2**64 - 1)), dtype=np.uint64)
    if n:
        out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, elementwise (bijective)."""
    x = x + np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def run_hashes(codes: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each run of codes from 0 between n + 1 rising bounds."""
    sums = np.zeros(len(codes) + 1, dtype=np.uint64)
    if len(codes):
        np.cumsum(mix(np.arange(int(codes.max()) + 1, dtype=np.uint64))[codes] * _POWERS(len(codes)), out=sums[1:])
    raw = (sums[bounds[1:]] - sums[bounds[:-1]]) * _INVERSES(len(codes) + 1)[bounds[:-1]]
    return mix(raw ^ np.diff(bounds).astype(np.uint64))


class Words:
    """Word table of some texts: byte bounds of all words, word bounds of all texts."""

    __slots__ = ("buf", "ends", "first", "offsets", "starts")

    def __init__(self, buf: np.ndarray, offsets: np.ndarray):
        self.buf, self.offsets = buf, offsets
        n = len(buf)
        solid = ~_SPACE[buf]
        before = np.empty(n, dtype=bool)
        after = np.empty(n, dtype=bool)
        if n:
            before[0] = after[-1] = True
            np.logical_not(solid[:-1], out=before[1:])
            np.logical_not(solid[1:], out=after[:-1])
            cuts = offsets[1:-1]
            cuts = cuts[(cuts > 0) & (cuts < n)]
            before[cuts] = True
            after[cuts - 1] = True
        self.starts = np.flatnonzero(solid & before)
        self.ends = np.flatnonzero(solid & after) + 1
        self.first = np.searchsorted(self.starts, offsets)

    def hashes(self) -> np.ndarray:
        """A 64-bit content hash of each word."""
        n = len(self.buf)
        sums = np.zeros(n + 1, dtype=np.uint64)
        np.cumsum(_BYTE_CODE[self.buf] * _POWERS(n), out=sums[1:])
        raw = (sums[self.ends] - sums[self.starts]) * _INVERSES(n + 1)[self.starts]
        return mix(raw ^ (self.ends - self.starts).astype(np.uint64))

    def doc_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.offsets) - 1), np.diff(self.first))


_tables: dict[int, np.ndarray] = {}


def _grown(base: int, n: int) -> np.ndarray:
    got = _tables.get(base)
    if got is None or len(got) < n:
        got = powers(base, max(n, 2 * SLICE_BYTES))
        if len(got) <= 8 * SLICE_BYTES:
            _tables[base] = got
    return got[:n]


def _POWERS(n: int) -> np.ndarray:
    return _grown(_BASE, n)


def _INVERSES(n: int) -> np.ndarray:
    return _grown(_BASE_INVERSE, n)


def as_buffer(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and n + 1 offsets of an Arrow string or binary array; null counts as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = texts.cast(pa.large_binary() if pa.types.is_binary(texts.type) or pa.types.is_large_binary(texts.type) else pa.large_string())
    if texts.null_count:
        texts = texts.fill_null(b"" if pa.types.is_large_binary(texts.type) else "")
    if not len(texts):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(texts.buffers()[1], dtype=np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = texts.buffers()[2]
    buf = np.frombuffer(data, dtype=np.uint8)[offsets[0] : offsets[-1]] if data is not None else np.zeros(0, np.uint8)
    return buf, offsets - offsets[0]


def lowered(buf: np.ndarray) -> np.ndarray:
    """A-Z to a-z, all other bytes unchanged."""
    return _LOWER[buf]


def slices(texts: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of rows of about `limit` bytes: first row, row after the last, bytes, offsets. A longer text is a run by itself."""
    buf, offsets = as_buffer(texts)
    n, at = len(offsets) - 1, 0
    while at < n:
        to = int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1
        to = min(n, max(at + 1, to))
        yield at, to, buf[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def window_hashes(words: np.ndarray, first: np.ndarray, size: int, base: int) -> tuple[np.ndarray, np.ndarray]:
    """Rabin-Karp hashes of all `size`-word windows inside each text, and n + 1 window bounds of the texts."""
    n = len(words)
    counts = np.maximum(np.diff(first) - size + 1, 0)
    bounds = np.concatenate([[0], np.cumsum(counts)])
    if not bounds[-1]:
        return np.zeros(0, np.uint64), bounds
    sums = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(words * powers(base, n), out=sums[1:])
    starts = np.repeat(first[:-1], counts) + (np.arange(bounds[-1]) - np.repeat(bounds[:-1], counts))
    return mix((sums[starts + size] - sums[starts]) * powers(pow(base, -1, 2**64), n + 1)[starts]), bounds
