"""Bitmap codecs whose words are fixed: plain bits, 31-bit groups and their odd-bit variants, marker words, chunks."""

from __future__ import annotations

from typing import NamedTuple

import numpy as np

from ridsets.codecs.base import LITERAL, ONES, ZEROS, Codec, RunCodec, as_words, split_runs, words
from ridsets.kernels.runs import chain, ramp
from ridsets.model import CHUNK_ARRAY_MOST, CHUNK_BITS, Encoded, as_set


class Bitset(Codec):
    """One bit for each id up to the largest."""

    name, family = "bitset", "bitmap"

    def encode(self, values, **opts) -> Encoded:
        v = as_set(values)
        if not len(v):
            return Encoded(b"", 0, 0)
        n_bits = int(v[-1]) + 1
        out = np.zeros(-(-n_bits // 8), np.uint8)
        np.bitwise_or.at(out, v >> 3, (1 << (v & 7)).astype(np.uint8))
        return Encoded(out.tobytes(), len(v), n_bits)

    def bits(self, e: Encoded) -> np.ndarray:
        return np.frombuffer(e.payload, np.uint8)

    def decode(self, e: Encoded) -> np.ndarray:
        return members(self.bits(e))


def members(bits: np.ndarray) -> np.ndarray:
    """Members of a bit array, looking only at non-zero bytes."""
    at = np.flatnonzero(bits)
    flat = np.flatnonzero(np.unpackbits(bits[at], bitorder="little"))
    return at[flat >> 3] * 8 + (flat & 7)


class Wah(RunCodec):
    """32-bit words: flag 0 and 31 literal bits, or flag 1, fill bit, 30-bit count of groups."""

    name, width, most = "wah", 31, 2**30 - 1

    def pack(self, kind, arg, n_bits):
        kind, arg = split_runs(kind, arg, self.most)
        return words(np.where(kind == LITERAL, arg, (1 << 31) | (kind << 30) | arg))

    def unpack(self, payload, n_bits):
        w = as_words(payload)
        fill = w >> 31 == 1
        return np.where(fill, (w >> 30) & 1, LITERAL), np.where(fill, w & self.most, w)

    def places(self, e):
        w = np.frombuffer(e.payload, "<u4")
        return np.cumsum(np.where(w >> np.uint32(31), w & np.uint32(self.most), np.uint32(1)), dtype=np.int64), w

    def look(self, held, at):
        return self.unpack(held[at].tobytes(), 0)


class OddBit(RunCodec):
    """Common part of the two variants that fold a nearly uniform literal into the neighbouring fill: 5 bits of position, 25 of count."""

    width = 31

    @staticmethod
    def _odd(bits: np.ndarray, fill: np.ndarray) -> np.ndarray:
        """1-based place from the right of the only bit in which a literal differs from a fill of the given type; 0 if there is no such."""
        x = bits ^ np.where(fill == ONES, 2**31 - 1, 0)
        single = (x != 0) & (x & (x - 1) == 0)
        return np.where(single, np.log2(np.maximum(x, 1)).astype(np.int64) + 1, 0)


class Concise(OddBit):
    """Literal flag 1, fill flag 0; the odd literal stands before the fill and is counted in it; the count is stored less one."""

    name, most = "concise", 2**25

    def pack(self, kind, arg, n_bits):
        nxt = np.append(kind[1:], LITERAL)
        whole = np.ones(len(kind), dtype=bool)
        whole[-1] = n_bits % self.width == 0
        place = np.where((kind == LITERAL) & (nxt != LITERAL) & whole, self._odd(arg, nxt), 0)
        odd = np.concatenate([[0], place[:-1]])
        keep = place == 0
        kind, arg, odd = kind[keep], arg[keep], odd[keep]
        count = arg + (odd > 0)
        pieces = np.where(kind == LITERAL, 1, -(-count // self.most))
        k, rest = np.repeat(kind, pieces), np.repeat(count, pieces) - self.most * ramp(pieces)
        first = ramp(pieces) == 0
        fill = (k << 30) | (np.where(first, np.repeat(odd, pieces), 0) << 25) | (np.minimum(rest, self.most) - 1)
        return words(np.where(k == LITERAL, (1 << 31) | np.repeat(arg, pieces), fill))

    def unpack(self, payload, n_bits):
        w = as_words(payload)
        lit = w >> 31 == 1
        kind, odd, count = np.where(lit, LITERAL, (w >> 30) & 1), np.where(lit, 0, (w >> 25) & 31), (w & (2**25 - 1)) + 1
        split = odd > 0
        at = np.arange(len(w)) + np.cumsum(split)
        k, a = np.full(len(w) + int(split.sum()), LITERAL), np.zeros(len(w) + int(split.sum()), np.int64)
        k[at], a[at] = kind, np.where(lit, w & (2**31 - 1), count - split)
        a[at[split] - 1] = np.where(kind[split] == ONES, 2**31 - 1, 0) ^ (np.int64(1) << (odd[split] - 1))
        return k, a


class TailOddBit(OddBit):
    """Literal flag 0, fill flag 1; the odd literal follows the fill and is not counted in it."""

    name, most = "tail_oddbit", 2**25 - 1

    def pack(self, kind, arg, n_bits):
        previous = np.concatenate([[LITERAL], kind[:-1]])
        whole = np.ones(len(kind), dtype=bool)
        whole[-1] = n_bits % self.width == 0
        place = np.where((kind == LITERAL) & (previous != LITERAL) & whole, self._odd(arg, previous), 0)
        odd = np.append(place[1:], 0)
        keep = place == 0
        kind, arg, odd = kind[keep], arg[keep], odd[keep]
        pieces = np.where(kind == LITERAL, 1, -(-arg // self.most))
        k, nth = np.repeat(kind, pieces), ramp(pieces)
        last = nth == np.repeat(pieces, pieces) - 1
        fill = (1 << 31) | (k << 30) | (np.where(last, np.repeat(odd, pieces), 0) << 25) | np.minimum(np.repeat(arg, pieces) - self.most * nth, self.most)
        return words(np.where(k == LITERAL, np.repeat(arg, pieces), fill))

    def unpack(self, payload, n_bits):
        w = as_words(payload)
        lit = w >> 31 == 0
        kind, odd = np.where(lit, LITERAL, (w >> 30) & 1), np.where(lit, 0, (w >> 25) & 31)
        split = odd > 0
        at = np.arange(len(w)) + np.cumsum(split) - split
        k, a = np.full(len(w) + int(split.sum()), LITERAL), np.zeros(len(w) + int(split.sum()), np.int64)
        k[at], a[at] = kind, np.where(lit, w, w & (2**25 - 1))
        a[at[split] + 1] = np.where(kind[split] == ONES, 2**31 - 1, 0) ^ (np.int64(1) << (odd[split] - 1))
        return k, a


class MarkerRle(RunCodec):
    """32-bit groups; a marker word (fill bit, 16 bits of fill groups, 15 bits of literals) and then that many raw literals."""

    name, width, most_fills, most_literals = "marker_rle", 32, 2**16 - 1, 2**15 - 1

    def pack(self, kind, arg, n_bits):
        """A unit is a fill, or nothing at the start, and the literals behind it; all units are placed at once."""
        lit = kind == LITERAL
        at = np.flatnonzero(~lit)
        fill, p = kind[at], arg[at]
        if not len(kind) or lit[0]:
            at, fill, p = np.append(-1, at), np.append(ZEROS, fill), np.append(0, p)
        q = np.diff(np.append(at, len(kind))) - 1
        lead, tail = np.maximum(0, -(-p // self.most_fills) - 1), np.maximum(1, -(-q // self.most_literals))
        size = lead + tail + q
        start = np.cumsum(size) - size
        out = np.zeros(size.sum(), np.int64)
        out[np.repeat(start, lead) + ramp(lead)] = np.repeat((fill << 31) | (self.most_fills << 15), lead)
        nth = ramp(tail)
        marker = np.repeat(start + lead, tail) + nth * (self.most_literals + 1)
        out[marker] = (np.repeat(fill, tail) << 31) | (np.where(nth == 0, np.repeat(p - lead * self.most_fills, tail), 0) << 15) | np.minimum(np.repeat(q, tail) - nth * self.most_literals, self.most_literals)
        nth = ramp(q)
        out[np.repeat(start + lead, q) + nth + nth // self.most_literals + 1] = arg[lit]
        return words(out)

    def unpack(self, payload, n_bits):
        """A marker tells where the next one is."""
        w = as_words(payload)
        markers = chain(np.arange(1, len(w) + 1) + (w & self.most_literals))
        kind, arg = np.full(len(w), LITERAL), w.copy()
        kind[markers], arg[markers] = w[markers] >> 31, (w[markers] >> 15) & self.most_fills
        keep = (kind == LITERAL) | (arg > 0)
        return kind[keep], arg[keep]


class ChunkTable(NamedTuple):
    """Directory of a chunked set: key, members, byte offset of the body, and whether that is a bitmap, of each chunk."""

    keys: np.ndarray
    counts: np.ndarray
    at: np.ndarray
    marked: np.ndarray


class Chunk16(Codec):
    """Chunks of 2**16 ids: a sorted array of 16-bit offsets, or a bitmap where a chunk has more than `threshold` members.

    Payload: number of chunks, then (key, members - 1, offset with a bit for bitmaps) of each, then the bodies.
    """

    name, family = "chunk16", "bitmap"

    def encode(self, values, threshold: int = CHUNK_ARRAY_MOST, **opts) -> Encoded:
        v = as_set(values)
        if not len(v):
            return Encoded(b"", 0, 0)
        return self.from_chunks(*chunks_of(v), int(v[-1]) + 1, threshold)

    def from_chunks(self, keys, parts, n_bits: int, threshold: int = CHUNK_ARRAY_MOST) -> Encoded:
        counts = np.array([len(p) for p in parts], np.int64)
        marked = counts > threshold
        sizes = np.where(marked, 1 << (CHUNK_BITS - 3), 2 * counts)
        directory = np.zeros(len(keys), dtype=_ENTRY)
        directory["key"], directory["less"] = keys, counts - 1
        directory["at"] = (4 + 8 * len(keys) + np.cumsum(sizes) - sizes) | np.where(marked, _MAP, 0)
        bodies = [np.concatenate(parts).astype("<u2").tobytes()] if not marked.any() else [self._body(p, m) for p, m in zip(parts, marked.tolist(), strict=True)]
        return Encoded(len(keys).to_bytes(4, "little") + directory.tobytes() + b"".join(bodies), int(counts.sum()), n_bits)

    @staticmethod
    def _body(part: np.ndarray, marked: bool) -> bytes:
        if not marked:
            return part.astype("<u2").tobytes()
        bits = np.zeros(1 << CHUNK_BITS, np.uint8)
        bits[part] = 1
        return np.packbits(bits, bitorder="little").tobytes()

    def table(self, e: Encoded) -> ChunkTable:
        entries = np.frombuffer(e.payload, _ENTRY, int.from_bytes(e.payload[:4], "little"), 4) if e.n else np.zeros(0, _ENTRY)
        return ChunkTable(entries["key"].astype(np.int64), entries["less"].astype(np.int64) + 1, (entries["at"] & np.uint32(_MAP - 1)).astype(np.int64), entries["at"] >= _MAP)

    def bodies(self, e: Encoded, table: ChunkTable, pick: np.ndarray | None = None) -> tuple[np.ndarray, list[tuple[int, np.ndarray]]]:
        """Of the picked chunks, or of all: the members of all array chunks at once, and (key, bits) of the bitmap chunks. Nothing else of the payload is read."""
        if not len(table.keys):
            return np.zeros(0, np.int64), []
        whole = pick is None and not table.marked.any()
        keys, counts, at, marked = table if pick is None else (x[pick] for x in table)
        half = np.frombuffer(e.payload, "<u2")  # every body begins at an even byte
        n = counts[~marked]
        low = half[table.at[0] // 2 :] if whole else half[np.repeat(at[~marked] // 2, n) + ramp(n)]
        maps = [(k, np.frombuffer(e.payload, np.uint8, 1 << (CHUNK_BITS - 3), a)) for k, a in zip(keys[marked].tolist(), at[marked].tolist(), strict=True)]
        return np.repeat(keys[~marked] << CHUNK_BITS, n) | low, maps

    def decode(self, e: Encoded) -> np.ndarray:
        arrays, maps = self.bodies(e, self.table(e))
        if not maps:
            return arrays
        out = [arrays, *(members(bits) + (key << CHUNK_BITS) for key, bits in maps)]
        return np.sort(np.concatenate(out), kind="stable")


_MAP = 2**31  # offset bit of a bitmap chunk
_ENTRY = np.dtype([("key", "<u2"), ("less", "<u2"), ("at", "<u4")])


def chunks_of(v: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    key = v >> CHUNK_BITS
    start = np.flatnonzero(np.diff(key, prepend=-1))
    return key[start], np.split(v & ((1 << CHUNK_BITS) - 1), start[1:])
