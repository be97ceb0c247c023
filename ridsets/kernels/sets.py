"""Intersection and union of encoded sets of one segment, each family by its own way, with work counters."""

from __future__ import annotations

from collections import Counter
from functools import reduce

import numpy as np

from ridsets import codecs
from ridsets.codecs.base import RunCodec
from ridsets.codecs.bitmaps import Chunk16, members
from ridsets.codecs.lists import BlockCodec, PartitionedEliasFano
from ridsets.kernels import runs
from ridsets.model import CHUNK_BITS, Encoded

MERGE_RATIO = 8
_EMPTY = np.zeros(0, np.int64)


def merge_and(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Members of two sorted arrays: the shorter one is looked up in the longer."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return a
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    return a[b[at] == a]


def merge_or(parts: list[np.ndarray]) -> np.ndarray:
    """Union of sorted arrays: a stable sort of their concatenation is a merge, then equal neighbours fold."""
    parts = [p for p in parts if len(p)]
    if len(parts) < 2:
        return parts[0] if parts else _EMPTY
    both = np.sort(np.concatenate(parts), kind="stable")
    return both[np.diff(both, prepend=-1) != 0]


def probe(codec: BlockCodec, e: Encoded, candidates: np.ndarray, counters: Counter) -> np.ndarray:
    """Candidates that are members: skip pointers tell the blocks that may hold them, and only those are decoded."""
    if not len(candidates):
        return candidates
    if isinstance(codec, PartitionedEliasFano) and len(e.skips):
        return candidates[codec.seek(e, candidates)]
    block = np.searchsorted(e.skips[:, 1], candidates, side="right") - 1
    which = np.unique(block[block >= 0])
    counters["blocks_decoded"] += len(which)
    return merge_and(candidates, codec.decode_blocks(e, which)) if len(which) else _EMPTY


def narrow(codec, e: Encoded, candidates: np.ndarray, counters: Counter, merge_ratio: int = MERGE_RATIO) -> np.ndarray:
    """Sorted candidates that are members of e."""
    if not e.n or not len(candidates):
        return _EMPTY
    if isinstance(codec, BlockCodec):
        if len(e.skips) and e.n >= merge_ratio * len(candidates):
            return probe(codec, e, candidates, counters)
        counters["blocks_decoded"] += -(-e.n // 128)
        return merge_and(candidates, codec.decode(e))
    if codec.name == "bitset":
        inside = candidates[candidates < e.n_bits]
        bits = codec.bits(e)
        return inside[(bits[inside >> 3] >> (inside & 7).astype(np.uint8)) & 1 == 1]
    if isinstance(codec, Chunk16):
        return _narrow_chunks(codec, e, candidates, counters)
    if isinstance(codec, RunCodec):
        return codec.probe(e, candidates)
    return merge_and(candidates, codec.decode(e))


def _sorted(parts: list[np.ndarray]) -> np.ndarray:
    parts = [p for p in parts if len(p)]
    return np.sort(np.concatenate(parts), kind="stable") if len(parts) > 1 else parts[0] if parts else _EMPTY


def _in_maps(values: np.ndarray, maps: list[tuple[int, np.ndarray]]) -> list[np.ndarray]:
    """Sorted values that are set in bitmap chunks, chunk by chunk."""
    out = []
    for key, bits in maps:
        a, b = np.searchsorted(values, [key << CHUNK_BITS, (key + 1) << CHUNK_BITS])
        if a < b:
            local = values[a:b] & ((1 << CHUNK_BITS) - 1)
            out.append(values[a:b][(bits[local >> 3] >> (local & 7).astype(np.uint8)) & 1 == 1])
    return out


def _met(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Places of the wanted keys, sorted and distinct, among sorted keys, where they are there."""
    if not len(keys):
        return np.zeros(0, np.int64)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at[keys[at] == wanted]


def _narrow_chunks(codec: Chunk16, e: Encoded, candidates: np.ndarray, counters: Counter) -> np.ndarray:
    table = codec.table(e)
    wanted = candidates >> CHUNK_BITS
    pick = _met(table.keys, wanted[np.diff(wanted, prepend=-1) != 0])
    counters["chunks_read"] += len(pick)
    counters["chunks_skipped"] += len(table.keys) - len(pick)
    arrays, maps = codec.bodies(e, table, pick)
    return _sorted([merge_and(candidates, arrays), *_in_maps(candidates, maps)])


def _and_chunks(codec: Chunk16, x: Encoded, y: Encoded, counters: Counter) -> np.ndarray:
    """Chunks with equal keys meet, and only their bodies are read: arrays of all these chunks at once, array with bitmap by probing, bitmaps by AND."""
    tx, ty = codec.table(x), codec.table(y)
    small, large = (tx, ty) if len(tx.keys) <= len(ty.keys) else (ty, tx)
    at = _met(large.keys, small.keys)
    common = large.keys[at]
    px, py = _met(tx.keys, common), _met(ty.keys, common)
    counters["chunks_read"] += 2 * len(common)
    counters["chunks_skipped"] += len(tx.keys) + len(ty.keys) - 2 * len(common)
    (ax, mx), (ay, my) = codec.bodies(x, tx, px), codec.bodies(y, ty, py)
    of = dict(my)
    both = [members(bits & of[key]) + (key << CHUNK_BITS) for key, bits in mx if key in of]
    return _sorted([merge_and(ax, ay), *_in_maps(ax, my), *_in_maps(ay, mx), *both])


def _or_chunks(codec: Chunk16, sets: list[Encoded]) -> np.ndarray:
    """Bitmaps of a chunk are united, arrays that meet one are set in it, all other arrays merge."""
    arrays, maps = [], {}
    for e in sets:
        values, own = codec.bodies(e, codec.table(e))
        arrays.append(values)
        for key, bits in own:
            maps[key] = maps[key] | bits if key in maps else bits
    merged = merge_or(arrays)
    for key in sorted(maps):
        a, b = np.searchsorted(merged, [key << CHUNK_BITS, (key + 1) << CHUNK_BITS])
        if a < b:
            local, bits = merged[a:b] & ((1 << CHUNK_BITS) - 1), maps[key].copy()
            np.bitwise_or.at(bits, local >> 3, (1 << (local & 7)).astype(np.uint8))
            maps[key], merged = bits, np.concatenate([merged[:a], merged[b:]])
    return _sorted([merged, *(members(bits) + (key << CHUNK_BITS) for key, bits in maps.items())])


def _common_runs(codec: RunCodec, sets: list[Encoded]) -> list[runs.Runs]:
    """Run forms of one group width; bitmaps of variable segments are re-aligned to the shortest, which divides the others."""
    out = [codec.runs(e) for e in sets]
    width = min(x.width for x in out)
    return [runs.narrowed(x, width) for x in out]


def intersect(codec_name: str, sets: list[Encoded], counters: Counter | None = None, merge_ratio: int = MERGE_RATIO) -> np.ndarray:
    """Members of all sets, as plain integers."""
    counters = Counter() if counters is None else counters
    codec = codecs.get(codec_name)
    if not sets or any(not e.n for e in sets):
        return _EMPTY
    sets = sorted(sets, key=lambda e: e.n)
    if codec.name == "bitset":
        size = min(len(e.payload) for e in sets)
        return members(reduce(np.bitwise_and, (codec.bits(e)[:size] for e in sets)))
    if isinstance(codec, Chunk16):
        if len(sets) == 1:
            return codec.decode(sets[0])
        found = _and_chunks(codec, sets[0], sets[1], counters)
        return reduce(lambda f, e: _narrow_chunks(codec, e, f, counters), sets[2:], found)
    if isinstance(codec, RunCodec) and sets[-1].n < merge_ratio * sets[0].n:
        return runs.to_values(reduce(runs.and_runs, _common_runs(codec, sets)))
    found = codec.decode(sets[0])
    if isinstance(codec, BlockCodec):
        counters["blocks_decoded"] += -(-sets[0].n // 128)
    for e in sets[1:]:
        if not len(found):
            break
        found = narrow(codec, e, found, counters, merge_ratio)
    return found


def union(codec_name: str, sets: list[Encoded]) -> np.ndarray:
    """Members of any set, as plain integers."""
    codec = codecs.get(codec_name)
    sets = [e for e in sets if e.n]
    if not sets:
        return _EMPTY
    if codec.name == "bitset":
        out = np.zeros(max(len(e.payload) for e in sets), np.uint8)
        for e in sets:
            out[: len(e.payload)] |= codec.bits(e)
        return members(out)
    if isinstance(codec, Chunk16):
        return _or_chunks(codec, sets)
    if isinstance(codec, RunCodec):
        return runs.to_values(reduce(runs.or_runs, _common_runs(codec, sets)))
    return merge_or([codec.decode(e) for e in sets])
