"""Run-length bitmaps in bytes, and bitmaps of variable segments."""

from __future__ import annotations

import numpy as np

from ridsets.codecs.base import LITERAL, ONES, ZEROS, RunCodec, as_words, sequence, split_runs, words
from ridsets.kernels.runs import chain, contains, ramp
from ridsets.model import Encoded, as_set


class Byte7(RunCodec):
    """7-bit groups; literal byte: flag 0 and the bits; fill: flag 1, type, 6 bits of count, with a second byte of the same form for the higher bits if the count is over 63."""

    name, width, most, short = "byte7", 7, 4093, 63

    def pack(self, kind, arg, n_bits):
        kind, arg = split_runs(kind, arg, self.most)
        long = (kind != LITERAL) & (arg > self.short)
        head = np.where(kind == LITERAL, arg, 0x80 | (kind << 6) | (arg & 63))
        size = 1 + long
        out = np.repeat(head, size)
        at = np.cumsum(size) - 1
        out[at[long]] = 0x80 | (kind[long] << 6) | (arg[long] >> 6)
        return out.astype(np.uint8).tobytes()

    def unpack(self, payload, n_bits):
        """Two fill bytes of one type in a row are one fill: a run of full two-byte pieces comes before its rest, and different runs differ in type."""
        b = np.frombuffer(payload, np.uint8).astype(np.int64)
        fill = b >> 7 == 1
        same = np.zeros(len(b), dtype=bool)
        same[1:] = fill[1:] & fill[:-1] & (b[1:] >> 6 == b[:-1] >> 6)
        group = np.flatnonzero(~same)
        second = ramp(np.diff(np.append(group, len(b)))) % 2 == 1
        first = np.flatnonzero(~second)
        two = np.zeros(len(first), dtype=bool)
        two[:-1] = np.diff(first) == 2
        if len(first):
            two[-1] = first[-1] == len(b) - 2
        high = np.where(two, b[np.minimum(first + 1, len(b) - 1)] & 63, 0)
        kind = np.where(fill[first], (b[first] >> 6) & 1, LITERAL)
        return kind, np.where(kind == LITERAL, b[first], (b[first] & 63) | (high << 6))


def counter_sizes(n: np.ndarray) -> np.ndarray:
    """Bytes of the counters of some numbers, seven bits each."""
    return 1 + sum((n >> k > 0).astype(np.int64) for k in range(7, 35, 7))


def counter(n: int) -> bytes:
    """A byte counter."""
    size = int(counter_sizes(np.array(n)))
    return bytes((n >> (7 * k)) & 127 | (128 if k else 0) for k in reversed(range(size)))


class Bbc(RunCodec):
    """Bytes as groups and four patterns: few or many fill bytes, followed by up to 15 literal bytes or by one byte with a single odd bit.

    A byte counter has its most significant seven bits first; flag 1: more follow.
    """

    name, width = "bbc", 8
    few, most_literals = 3, 15

    def pack(self, kind, arg, n_bits):
        """A unit is a fill, or nothing at the start, and the literals behind it. Its first header holds the fill and the odd byte or the first literals, further ones 15 literals each."""
        lit = kind == LITERAL
        at = np.flatnonzero(~lit)
        fill, count = kind[at], arg[at]
        if len(kind) and lit[0]:
            at, fill, count = np.append(-1, at), np.append(ZEROS, fill), np.append(0, count)
        if not len(at):
            return b""
        q = np.diff(np.append(at, len(kind))) - 1
        tail = len(kind) - 1 if n_bits % 8 else len(kind)
        x = np.where(q > 0, arg[np.minimum(at + 1, len(arg) - 1)], 0) ^ np.where(fill == ONES, 255, 0)
        odd = (q > 0) & (count > 0) & (at + 1 != tail) & (x != 0) & (x & (x - 1) == 0)
        take = np.where(odd, 1, np.minimum(q, self.most_literals))
        rest = q - take
        more = -(-rest // self.most_literals)
        short = count <= self.few
        place = np.log2(np.maximum(x, 1)).astype(np.int64)
        head = np.where(odd, np.where(short, 0x40 | (fill << 5) | (count << 3) | place, 0x10 | (fill << 3) | place), np.where(short, 0x80 | (fill << 6) | (count << 4) | take, 0x20 | (fill << 4) | take))
        digits = np.where(short, 0, counter_sizes(count))
        own = np.where(odd, 0, take)
        size = 1 + digits + own + more + rest
        start = np.cumsum(size) - size
        out = np.zeros(size.sum(), np.int64)
        out[start] = head
        for k in range(digits.max()):
            has = digits > k
            left = digits[has] - 1 - k
            out[start[has] + 1 + k] = (count[has] >> (7 * left)) & 127 | np.where(left > 0, 128, 0)
        nth = ramp(own)
        out[np.repeat(start + 1 + digits, own) + nth] = arg[np.repeat(at + 1, own) + nth]
        nth, body = ramp(more), start + 1 + digits + own
        out[np.repeat(body, more) + nth * (self.most_literals + 1)] = 0x80 | np.minimum(np.repeat(rest, more) - nth * self.most_literals, self.most_literals)
        nth = ramp(rest)
        out[np.repeat(body, rest) + nth + nth // self.most_literals + 1] = arg[np.repeat(at + 1 + take, rest) + nth]
        return out.astype(np.uint8).tobytes()

    def unpack(self, payload, n_bits):
        """Where the next header would be is known for every byte, so the headers are a chain."""
        b = np.frombuffer(payload, np.uint8).astype(np.int64)
        n = len(b)
        if not n:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        stop = np.minimum.accumulate(np.where(b < 128, np.arange(n), n)[::-1])[::-1]
        stop = np.append(stop[1:], n)  # the last byte of a counter that begins at the next place
        plain, long = b >= 128, b < 64
        q = np.where(plain | (b & 0xE0 == 0x20), b & 15, 0)
        data = np.where(long, stop, np.arange(n)) + 1
        at = chain(data + q)
        h, q, data, plain, long = b[at], q[at], data[at], plain[at], long[at]
        fill = np.where(plain, h >> 6, np.where(long, np.where(h & 0x20 > 0, h >> 4, h >> 3), h >> 5)) & 1
        count = np.where(plain, (h >> 4) & 3, (h >> 3) & 3)
        if long.any():
            first, last = at[long] + 1, data[long]
            value = np.zeros(len(first), np.int64)
            for k in range(int((last - first).max())):
                here = first + k < last
                value[here] = (value[here] << 7) | (b[first[here] + k] & 127)
            count[long] = value
        odd = ~plain & (h & 0xE0 != 0x20)
        has = count > 0
        size = has.astype(np.int64) + odd + q
        start = np.cumsum(size) - size
        kind, arg = np.full(size.sum(), LITERAL), np.zeros(size.sum(), np.int64)
        kind[start[has]], arg[start[has]] = fill[has], count[has]
        arg[(start + has)[odd]] = np.where(fill[odd] == ONES, 255, 0) ^ (np.int64(1) << (h[odd] & 7))
        nth = ramp(q)
        arg[np.repeat(start + has, q) + nth] = b[np.repeat(data, q) + nth]
        return kind, arg


class VarSeg(RunCodec):
    """32-bit words of several segments; the segment length of 7 x 2**i bits is chosen for each bitmap.

    A word holds up to 4 segments: a flag for each in the top bits, then the segments. A literal segment has that many bits of the bitmap; a fill
    segment has its type and a count. The first payload byte tells the length. `slack`: the longest length whose size is within (1 + slack) of the least.
    """

    name, align = "varseg", 8
    lengths = (7, 14, 28)

    def encode(self, values, slack: float = 0.0, **opts) -> Encoded:
        v = as_set(values)
        if not len(v):
            return Encoded(b"", 0, 0)
        n_bits = int(v[-1]) + 1
        packed = {s: self._pack(*sequence(v, s, n_bits), s) for s in self.lengths}
        least = min(map(len, packed.values()))
        s = max(s for s in self.lengths if len(packed[s]) <= (1 + slack) * least)
        return Encoded(bytes([s]) + packed[s], len(v), n_bits)

    @staticmethod
    def _per_word(s: int) -> int:
        return 28 // s

    def _pack(self, kind, arg, s: int) -> bytes:
        kind, arg = split_runs(kind, arg, 2 ** (s - 1) - 1)
        segment = np.where(kind == LITERAL, arg, (kind << (s - 1)) | arg)
        flag = (kind != LITERAL).astype(np.int64)
        per = self._per_word(s)
        pad = -len(segment) % per
        segment = np.concatenate([segment, np.zeros(pad, np.int64)]).reshape(-1, per)
        flag = np.concatenate([flag, np.ones(pad, np.int64)]).reshape(-1, per)  # padding: fills of count 0
        place = np.arange(per)
        return words((flag << (31 - place)).sum(1) | (segment << (28 - s * (place + 1))).sum(1))

    def segment_length(self, e: Encoded) -> int:
        return e.payload[0]

    def probe(self, e, candidates):
        x = self.runs(e)
        return candidates[contains(x, candidates)]

    def runs(self, e: Encoded):
        from ridsets.codecs.base import collect

        s = e.payload[0]
        w = as_words(e.payload[1:])
        place = np.arange(self._per_word(s))
        flag = ((w[:, None] >> (31 - place)) & 1).ravel()
        segment = ((w[:, None] >> (28 - s * (place + 1))) & ((1 << s) - 1)).ravel()
        kind = np.where(flag == 1, segment >> (s - 1), LITERAL)
        return collect(kind, np.where(flag == 1, segment & ((1 << (s - 1)) - 1), segment), s, e.n_bits)
