"""Data model: an encoded set, the schemas of the engine's tables, constants."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

BLOCK = 128
CHUNK_BITS = 16
CHUNK_ARRAY_MOST = 4096
SEGMENT_BITS = 20
HEADER_BYTES = 8  # n and n_bits, counted alike for every codec
SKIP_BYTES = 8

POSTINGS = "list_id string, rid bigint"
SEGMENTS = "list_id string, seg int, codec string, n int, lo int, hi int, n_bits int, payload binary, skips array<struct<off:int,start:int>>, bytes_payload int, bytes_skips int"
COST = "codec string, workload string, metric string, value double, config string"


def no_skips() -> np.ndarray:
    return np.zeros((0, 2), dtype=np.int64)


@dataclass
class Encoded:
    """One set in one layout. skips: (payload offset, first value) of each block, for the list codecs."""

    payload: bytes
    n: int
    n_bits: int
    skips: np.ndarray = field(default_factory=no_skips)

    def space(self) -> int:
        return len(self.payload) + SKIP_BYTES * len(self.skips) + HEADER_BYTES


def as_set(values) -> np.ndarray:
    """Sorted distinct non-negative integers below 2**31, as int64."""
    out = np.asarray(values, dtype=np.int64).ravel()
    if not (out[1:] > out[:-1]).all():
        out = np.sort(out)
        out = out[np.append(True, out[1:] > out[:-1])]
    if len(out) and (out[0] < 0 or out[-1] >= 2**31):
        raise ValueError("members must be in [0, 2**31)")
    return out
