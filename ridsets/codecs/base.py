"""What every codec offers, and bit packing shared by several."""

from __future__ import annotations

import numpy as np

from ridsets.kernels import runs
from ridsets.model import BLOCK, Encoded, as_set


class Codec:
    """encode / decode of one set. `family` is 'bitmap' or 'list'."""

    name = ""
    family = ""

    def encode(self, values, **opts) -> Encoded:
        raise NotImplementedError

    def decode(self, e: Encoded) -> np.ndarray:
        raise NotImplementedError


class RunCodec(Codec):
    """Run-length encoded bitmaps: payload to and from the run form."""

    family = "bitmap"
    width = 31

    def encode(self, values, **opts) -> Encoded:
        v = as_set(values)
        if not len(v):
            return Encoded(b"", 0, 0)
        n_bits = int(v[-1]) + 1
        return Encoded(self.pack(*sequence(v, self.width, n_bits), n_bits), len(v), n_bits)

    def runs(self, e: Encoded) -> runs.Runs:
        return collect(*self.unpack(e.payload, e.n_bits), self.width, e.n_bits)

    def decode(self, e: Encoded) -> np.ndarray:
        return runs.to_values(self.runs(e)) if e.n else np.zeros(0, np.int64)

    def places(self, e: Encoded) -> tuple[np.ndarray, object]:
        """One past the last group of every run, and what `look` needs."""
        kind, arg = self.unpack(e.payload, e.n_bits)
        return np.cumsum(np.where(kind == LITERAL, 1, arg)), (kind, arg)

    def look(self, held, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Kinds and arguments of some runs."""
        kind, arg = held
        return kind[at], arg[at]

    def probe(self, e: Encoded, candidates: np.ndarray) -> np.ndarray:
        """Candidates that are members: only the runs that hold one are looked at, none is expanded."""
        ends, held = self.places(e)
        group = candidates // self.width
        at = np.searchsorted(ends, group, side="right")
        inside = at < len(ends)
        candidates, group = candidates[inside], group[inside]
        kind, arg = self.look(held, at[inside])
        place = self.width - 1 - candidates % self.width
        tail = e.n_bits % self.width
        if tail:  # an incomplete last group is right-aligned
            place = np.where(group == e.n_bits // self.width, place - (self.width - tail), place)
        return candidates[(kind == ONES) | ((kind == LITERAL) & (place >= 0) & ((arg >> np.maximum(place, 0)) & 1 == 1))]

    def pack(self, kind: np.ndarray, arg: np.ndarray, n_bits: int) -> bytes:
        raise NotImplementedError

    def unpack(self, payload: bytes, n_bits: int) -> tuple[np.ndarray, np.ndarray]:
        raise NotImplementedError


ZEROS, ONES, LITERAL = 0, 1, 2


def sequence(v: np.ndarray, width: int, n_bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Kind (zeros, ones, literal) and argument (count of groups, or bits) of the runs of a bitmap. An incomplete last group is a literal, right-aligned."""
    group = v // width
    start = np.flatnonzero(np.diff(group, prepend=-1))
    no = group[start]
    bits = np.bitwise_or.reduceat(np.int64(1) << (width - 1 - v % width), start)
    tail = n_bits % width
    full = bits == (1 << width) - 1
    if tail:
        bits[-1] >>= width - tail
        full[-1] = False
    joined = full & np.concatenate([[False], full[:-1] & (np.diff(no) == 1)])
    gap = np.diff(no, prepend=-1) - 1
    heads = np.flatnonzero(~joined)
    count = np.diff(np.append(heads, len(no)))
    kind = np.where(full[heads], ONES, LITERAL)
    arg = np.where(full[heads], count, bits[heads])
    before = gap[heads]
    at = np.arange(len(heads)) + np.cumsum(before > 0)
    out_kind = np.full(len(heads) + int((before > 0).sum()), ZEROS, dtype=np.int64)
    out_arg = np.zeros(len(out_kind), dtype=np.int64)
    out_kind[at], out_arg[at] = kind, arg
    out_arg[at[before > 0] - 1] = before[before > 0]
    return out_kind, out_arg


def collect(kind: np.ndarray, arg: np.ndarray, width: int, n_bits: int) -> runs.Runs:
    """Runs of a bitmap, in order, to the run form."""
    size = np.where(kind == LITERAL, 1, arg)
    at = np.cumsum(size) - size
    lit = kind == LITERAL
    bits = arg[lit].copy()
    tail = n_bits % width
    if tail and len(bits) and at[lit][-1] == n_bits // width:
        bits[-1] <<= width - tail
    ones = (kind == ONES) & (arg > 0)
    return runs.normal(width, at[lit], bits, at[ones], at[ones] + arg[ones])


def split_runs(kind: np.ndarray, arg: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Fills longer than a counter holds, cut into full pieces and a rest."""
    if not ((kind != LITERAL) & (arg > most)).any():
        return kind, arg
    pieces = np.where(kind == LITERAL, 1, -(-arg // most))
    k = np.repeat(kind, pieces)
    a = np.repeat(np.where(kind == LITERAL, arg, most), pieces)
    last = np.cumsum(pieces) - 1
    fills = kind != LITERAL
    a[last[fills]] = arg[fills] - most * (pieces[fills] - 1)
    return k, a


def words(values) -> bytes:
    return np.asarray(values, dtype=np.int64).astype("<u4").tobytes()


def as_words(payload: bytes) -> np.ndarray:
    return np.frombuffer(payload, dtype="<u4").astype(np.int64)


def widths_of(v: np.ndarray) -> np.ndarray:
    """Bits that each value needs."""
    return np.ceil(np.log2(v.astype(np.float64) + 1)).astype(np.int64)


def _into_words(slots: np.ndarray, b: int) -> np.ndarray:
    """(slot, stream) values of b bits to (word, stream) 32-bit words: slot s of every stream at once."""
    out = np.zeros((-(-len(slots) * b // 32), slots.shape[1]), np.uint32)
    slots = slots.astype(np.uint32)
    for s in range(len(slots)):
        word, shift = divmod(s * b, 32)
        out[word] |= slots[s] << np.uint32(shift)
        if shift + b > 32:
            out[word + 1] |= slots[s] >> np.uint32(32 - shift)
    return out


def _from_words(words: np.ndarray, count: int, b: int) -> np.ndarray:
    """The reverse of _into_words."""
    out = np.empty((count, words.shape[1]), np.uint32)
    mask = np.uint32((1 << b) - 1)
    for s in range(count):
        word, shift = divmod(s * b, 32)
        np.right_shift(words[word], np.uint32(shift), out=out[s])
        if shift + b > 32:
            out[s] |= words[word + 1] << np.uint32(32 - shift)
        out[s] &= mask
    return out


FEW_ROWS = 24


def pack_rows(rows: np.ndarray, b: int) -> np.ndarray:
    """Rows of values, b bits each, to rows of bytes; least significant bits first."""
    if b == 0:
        return np.zeros((len(rows), 0), np.uint8)
    if rows.shape[1] % 32 == 0 and len(rows) > FEW_ROWS:
        return np.ascontiguousarray(_into_words(np.ascontiguousarray(rows.T), b).T).view(np.uint8)
    bits = ((rows[:, :, None] >> np.arange(b)) & 1).astype(np.uint8)
    return np.packbits(bits.reshape(len(rows), -1), axis=1, bitorder="little")


def unpack_rows(data: np.ndarray, count: int, b: int) -> np.ndarray:
    """The reverse of pack_rows."""
    if b == 0:
        return np.zeros((len(data), count), np.int64)
    if count % 32 == 0 and len(data) > FEW_ROWS:
        words = np.ascontiguousarray(np.ascontiguousarray(data).view("<u4").T)
        return _from_words(words, count, b).T.astype(np.int64)
    bits = np.unpackbits(data, axis=1, bitorder="little")[:, : count * b].reshape(len(data), count, b)
    return (bits @ (np.int64(1) << np.arange(b))).astype(np.int64)


def lanes(rows: np.ndarray) -> np.ndarray:
    """Blocks of 128 values to their four lanes: value i to lane i mod 4, slot i div 4."""
    return rows.reshape(len(rows), BLOCK // 4, 4).transpose(0, 2, 1)


def pack_lanes(rows: np.ndarray, b: int) -> np.ndarray:
    """Blocks of 128 values to bytes: the 32-bit words of the four lanes interleaved."""
    if b == 0:
        return np.zeros((len(rows), 0), np.uint8)
    slots = np.ascontiguousarray(rows.reshape(len(rows), BLOCK // 4, 4).transpose(1, 0, 2)).reshape(BLOCK // 4, -1)
    words = _into_words(slots, b).reshape(b, len(rows), 4)
    return np.ascontiguousarray(words.transpose(1, 0, 2)).reshape(len(rows), -1).view(np.uint8)


def unpack_lanes(data: np.ndarray, b: int) -> np.ndarray:
    if b == 0:
        return np.zeros((len(data), BLOCK), np.int64)
    if 4 * len(data) <= FEW_ROWS:
        lane = np.ascontiguousarray(data.reshape(len(data), b, 4, 4).transpose(0, 2, 1, 3)).reshape(-1, 4 * b)
        return unpack_rows(lane, BLOCK // 4, b).reshape(len(data), 4, BLOCK // 4).transpose(0, 2, 1).reshape(len(data), BLOCK)
    words = np.ascontiguousarray(np.ascontiguousarray(data).view("<u4").reshape(len(data), b, 4).transpose(1, 0, 2)).reshape(b, -1)
    slots = _from_words(words, BLOCK // 4, b).reshape(BLOCK // 4, len(data), 4)
    return slots.transpose(1, 0, 2).reshape(len(data), BLOCK).astype(np.int64)
