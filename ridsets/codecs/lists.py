"""Inverted-list codecs: blocks of 128 members with a skip pointer each.

All but `pef` and `lane_bp128_fixed` code gaps. Gaps run over the whole list, and a block decodes by itself as the running sum from its skip
pointer's first value, so the payload is the same with and without skip pointers. The two that code offsets keep the first
value in the payload if there are no skip pointers.
"""

from __future__ import annotations

import numpy as np

from ridsets.codecs.base import Codec, pack_lanes, pack_rows, unpack_lanes, unpack_rows, widths_of
from ridsets.codecs.wordpack import FEW, LAYOUTS_16, pack_words, packed_words, spread, word_counts
from ridsets.kernels.runs import ramp
from ridsets.model import BLOCK, Encoded, as_set


class PlainList(Codec):
    """4-byte ids."""

    name, family = "plain_list", "list"

    def encode(self, values, **opts) -> Encoded:
        v = as_set(values)
        return Encoded(v.astype("<u4").tobytes(), len(v), int(v[-1]) + 1 if len(v) else 0)

    def decode(self, e: Encoded) -> np.ndarray:
        return np.frombuffer(e.payload, "<u4").astype(np.int64)


class BlockCodec(Codec):
    """Blocks, skip pointers, and decoding of chosen blocks."""

    family = "list"
    gaps = True
    pads = False

    def encode(self, values, skips: bool = True, **opts) -> Encoded:
        v = as_set(values)
        if not len(v):
            return Encoded(b"", 0, 0)
        source = np.diff(v, prepend=0) if self.gaps else v - np.repeat(v[::BLOCK], BLOCK)[: len(v)]
        blocks = self.pack(source, **opts)
        starts = v[::BLOCK]
        if not skips and not self.gaps:
            blocks = [int(s).to_bytes(4, "little") + b for s, b in zip(starts, blocks, strict=True)]
        sizes = np.array([len(b) for b in blocks])
        table = np.stack([np.cumsum(sizes) - sizes, starts], axis=1)
        return Encoded(b"".join(blocks), len(v), int(v[-1]) + 1, table if skips else table[:0])

    def pack(self, source: np.ndarray, **opts) -> list[bytes]:
        """One byte string for each block of gaps or offsets."""
        raise NotImplementedError

    def unpack(self, payload: np.ndarray, at: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """The gaps or offsets of the blocks at some payload offsets, concatenated."""
        raise NotImplementedError

    def size_at(self, payload: np.ndarray, at: int, count: int) -> int:
        """Bytes of the block at an offset, for payloads without skip pointers."""
        raise NotImplementedError

    def _layout(self, e: Encoded) -> tuple[np.ndarray, np.ndarray | None, np.ndarray]:
        n = -(-e.n // BLOCK)
        counts = np.full(n, BLOCK)
        counts[-1] = e.n - BLOCK * (n - 1)
        if len(e.skips):
            return e.skips[:, 0], e.skips[:, 1], counts
        payload, at, lead = np.frombuffer(e.payload, np.uint8), [0], 0 if self.gaps else 4
        for c in counts[:-1]:
            at.append(at[-1] + lead + self.size_at(payload, at[-1] + lead, int(c)))
        at = np.array(at)
        if self.gaps:
            return at, None, counts
        starts = (payload[at[:, None] + np.arange(4)].astype(np.int64) << (8 * np.arange(4))).sum(1)
        return at + 4, starts, counts

    def decode(self, e: Encoded) -> np.ndarray:
        if not e.n:
            return np.zeros(0, np.int64)
        at, starts, counts = self._layout(e)
        source = self.unpack(np.frombuffer(e.payload, np.uint8), at, counts)
        return np.cumsum(source) if self.gaps else source + np.repeat(starts, counts)

    def decode_blocks(self, e: Encoded, which: np.ndarray) -> np.ndarray:
        """The members of some blocks (ascending), by their skip pointers."""
        at, starts, counts = self._layout(e)
        if starts is None:
            raise ValueError("blocks need skip pointers")
        at, starts, counts = at[which], starts[which], counts[which]
        source = self.unpack(np.frombuffer(e.payload, np.uint8), at, counts)
        if not self.gaps:
            return source + np.repeat(starts, counts)
        first = np.cumsum(counts) - counts
        source[first] = 0
        sums = np.cumsum(source)
        return sums - np.repeat(sums[first], counts) + np.repeat(starts, counts)


def _blocks(source: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows of 128, the last filled with zeros, and how many of each are real."""
    n = -(-len(source) // BLOCK)
    rows = np.zeros(n * BLOCK, np.int64)
    rows[: len(source)] = source
    counts = np.full(n, BLOCK)
    counts[-1] = len(source) - BLOCK * (n - 1)
    return rows.reshape(n, BLOCK), counts


def _gather(payload: np.ndarray, at: np.ndarray, size: int) -> np.ndarray:
    return payload[at[:, None] + np.arange(size)]


class VByte(BlockCodec):
    """Seven bits a byte, most significant first; flag 1: more follow."""

    name = "vb"

    @staticmethod
    def lengths(gaps: np.ndarray) -> np.ndarray:
        return 1 + sum((gaps >= 1 << k).astype(np.int64) for k in (7, 14, 21, 28))

    def pack(self, source, **opts):
        size = self.lengths(source)
        ends = np.cumsum(size)
        nth = ramp(size)
        back = np.repeat(size, size) - 1 - nth
        data = ((np.repeat(source, size) >> (7 * back)) & 127 | np.where(back > 0, 128, 0)).astype(np.uint8).tobytes()
        cuts = np.append(ends[BLOCK - 1 : -1 : BLOCK] if len(ends) > BLOCK else ends[:0], ends[-1])
        return [data[a:b] for a, b in zip([0, *cuts[:-1]], cuts, strict=True)]

    def unpack(self, payload, at, counts):
        last = payload < 128
        ends = np.flatnonzero(last)
        first = np.searchsorted(ends, at)
        index = np.repeat(first, counts) + ramp(counts)
        begin = np.where(index > 0, ends[index - 1] + 1, 0)
        size = ends[index] + 1 - begin
        out = np.zeros(len(index), np.int64)
        for k in range(int(size.max())):
            more = size > k
            out[more] = (out[more] << 7) | (payload[begin[more] + k] & 127)
        return out

    def size_at(self, payload, at, count):
        return int(np.flatnonzero(payload[at : at + 5 * count] < 128)[count - 1]) + 1


class QuadBytes(BlockCodec):
    """Four gaps share a byte of four 2-bit lengths (less one); then one to four bytes each, least significant first."""

    name = "quad_bytes"

    def pack(self, source, **opts):
        # All blocks at once: only the last can end inside a quad.
        v = np.concatenate([source, np.zeros(-len(source) % 4, np.int64)])
        size = 1 + (v >= 1 << 8).astype(np.int64) + (v >= 1 << 16) + (v >= 1 << 24)
        size[len(source) :] = 0
        quads = size.reshape(-1, 4)
        per = quads.sum(1)
        where = np.cumsum(per + 1) - per - 1
        data = np.zeros(int(per.sum()) + len(per), np.uint8)
        data[where] = ((np.maximum(quads, 1) - 1) << np.arange(0, 8, 2)).sum(1)
        begin = (where[:, None] + 1 + np.cumsum(quads, axis=1) - quads).ravel()
        for k in range(4):
            more = size > k
            data[begin[more] + k] = (v[more] >> (8 * k)) & 255
        cuts = [*where[:: BLOCK // 4].tolist(), len(data)]
        data = data.tobytes()
        return [data[a:b] for a, b in zip(cuts[:-1], cuts[1:], strict=True)]

    def unpack(self, payload, at, counts):
        quads = -(-counts // 4)
        begin, size = np.empty(int(quads.sum()) * 4, np.int64), np.empty(int(quads.sum()) * 4, np.int64)
        # Headers tell where the next one is: one step for all blocks at once.
        here, row = at.copy(), np.cumsum(quads) - quads
        for q in range(int(quads.max())):
            live = np.flatnonzero(quads > q)
            head = payload[here[live]].astype(np.int64)
            four = ((head[:, None] >> np.arange(0, 8, 2)) & 3) + 1
            real = np.minimum(counts[live] - 4 * q, 4)
            four = np.where(np.arange(4) < real[:, None], four, 0)
            slot = (row[live] + q)[:, None] * 4 + np.arange(4)
            size[slot] = four
            begin[slot] = here[live][:, None] + 1 + np.cumsum(four, axis=1) - four
            here[live] += 1 + four.sum(1)
        keep = size > 0
        begin, size, out = begin[keep], size[keep], np.zeros(int(keep.sum()), np.int64)
        for k in range(4):
            more = size > k
            out[more] |= payload[begin[more] + k].astype(np.int64) << (8 * k)
        return out

    def size_at(self, payload, at, count):
        begin = at
        for q in range(-(-count // 4)):
            four = ((int(payload[at]) >> np.arange(0, 8, 2)) & 3) + 1
            at += 1 + int(four[: count - 4 * q].sum())
        return at - begin


class WidthCodec(BlockCodec):
    """Blocks of 128 slots of one width: a byte of width, then the slots. Blocks of one width are packed and unpacked together."""

    pads = True
    lane = False

    def _pack(self, rows, b):
        return pack_lanes(rows, b) if self.lane else pack_rows(rows, b)

    def _unpack(self, data, b):
        return unpack_lanes(data, b) if self.lane else unpack_rows(data, BLOCK, b)

    def pack(self, source, **opts):
        rows, _ = _blocks(source)
        width = widths_of(rows.max(1))
        out = [b""] * len(rows)
        for b in np.unique(width).tolist():
            at = np.flatnonzero(width == b)
            for i, data in zip(at.tolist(), self._pack(rows[at], b), strict=True):
                out[i] = bytes([b]) + data.tobytes()
        return out

    def unpack(self, payload, at, counts):
        return self._slots(payload, at + 1, payload[at].astype(np.int64), counts)

    def _slots(self, payload, at, width, counts):
        rows = np.zeros((len(at), BLOCK), np.int64)
        for b in np.unique(width).tolist():
            which = np.flatnonzero(width == b)
            rows[which] = self._unpack(_gather(payload, at[which], 16 * b), b)
        return rows[np.arange(BLOCK) < counts[:, None]]

    def size_at(self, payload, at, count):
        return 1 + 16 * int(payload[at])


class PatchedFull(WidthCodec):
    """Every gap fits the width."""

    name = "patched_full"


class LanePatchedFull(WidthCodec):
    """The same in four lanes."""

    name, lane = "lane_patched_full", True


class LaneBp128Fixed(WidthCodec):
    """Offsets from the block's first value, in lanes: no running sum, single members can be read."""

    name, lane, gaps = "lane_bp128_fixed", True, False


class LaneBp128(WidthCodec):
    """Gaps in lanes; the widths of 16 blocks stand together before them."""

    name, lane = "lane_bp128", True
    bucket = 16

    def pack(self, source, **opts):
        blocks = super().pack(source)
        out = []
        for i, block in enumerate(blocks):
            head = bytes(b[0] for b in blocks[i : i + self.bucket]).ljust(self.bucket, b"\0") if i % self.bucket == 0 else b""
            out.append(head + block[1:])
        return out

    def encode(self, values, skips: bool = True, **opts) -> Encoded:
        e = super().encode(values, skips=skips, **opts)
        if len(e.skips):  # a pointer leads to the slots, not to the header before them
            e.skips[:: self.bucket, 0] += self.bucket
        return e

    def _layout(self, e):
        n = -(-e.n // BLOCK)
        payload, at, here = np.frombuffer(e.payload, np.uint8), [], 0
        counts = np.full(n, BLOCK)
        counts[-1] = e.n - BLOCK * (n - 1)
        if len(e.skips):
            return e.skips[:, 0], e.skips[:, 1], counts
        for i in range(0, n, self.bucket):
            widths = payload[here : here + self.bucket].astype(np.int64)
            here += self.bucket
            for w in widths[: n - i].tolist():
                at.append(here)
                here += 16 * w
        return np.array(at), None, counts

    def _widths(self, e: Encoded) -> np.ndarray:
        n, payload, here, out = -(-e.n // BLOCK), np.frombuffer(e.payload, np.uint8), 0, []
        for i in range(0, n, self.bucket):
            widths = payload[here : here + self.bucket].astype(np.int64)[: n - i]
            here += self.bucket + 16 * int(widths.sum())
            out.append(widths)
        return np.concatenate(out)

    def decode(self, e: Encoded) -> np.ndarray:
        if not e.n:
            return np.zeros(0, np.int64)
        at, _, counts = self._layout(e)
        return np.cumsum(self._slots(np.frombuffer(e.payload, np.uint8), at, self._widths(e), counts))

    def decode_blocks(self, e: Encoded, which: np.ndarray) -> np.ndarray:
        at, starts, counts = (x[which] for x in self._layout(e))
        gaps = self._slots(np.frombuffer(e.payload, np.uint8), at, self._widths(e)[which], counts)
        first = np.cumsum(counts) - counts
        gaps[first] = 0
        sums = np.cumsum(gaps)
        return sums - np.repeat(sums[first], counts) + np.repeat(starts, counts)


class Patched(WidthCodec):
    """The least width that REGULAR of the gaps fit; an exception's slot has the distance to the next one, less one, and its value follows the slots in 4 bytes.

    Where two exceptions are further apart than the width can tell, slots between them are exceptions too. Header: width, count, first place, 0.
    """

    name, regular = "patched", 0.9

    def pack(self, source, **opts):
        rows, counts = _blocks(source)
        width = np.maximum(1, widths_of(np.partition(rows, _regular(self.regular) - 1, axis=1)[:, _regular(self.regular) - 1]))
        row, place = _exceptions(rows, width)
        last, ends = np.diff(row, append=-1) != 0, np.searchsorted(row, np.arange(len(rows) + 1)).tolist()
        tails, slots = rows[row, place].astype("<u4").tobytes(), rows.copy()
        slots[row, place] = np.where(last, 0, np.diff(place, append=0) - 1)
        places, out = place.tolist(), [b""] * len(rows)
        for b in np.unique(width).tolist():
            at = np.flatnonzero(width == b)
            for i, data in zip(at.tolist(), self._pack(slots[at], b), strict=True):
                x, y = ends[i], ends[i + 1]
                out[i] = bytes([b, y - x, places[x] if y > x else 0, 0]) + data.tobytes() + tails[4 * x : 4 * y]
        return out

    def unpack(self, payload, at, counts):
        width, exceptions, first = (payload[at + k].astype(np.int64) for k in range(3))
        rows = np.zeros((len(at), BLOCK), np.int64)
        for b in np.unique(width).tolist():
            which = np.flatnonzero(width == b)
            rows[which] = self._unpack(_gather(payload, at[which] + 4, 16 * b), b)
        # One exception of every block at a time along the chains.
        here, value = first.copy(), at + 4 + 16 * width
        for k in range(int(exceptions.max())):
            live = np.flatnonzero(exceptions > k)
            hop = rows[live, here[live]] + 1
            rows[live, here[live]] = (_gather(payload, value[live] + 4 * k, 4).astype(np.int64) << (8 * np.arange(4))).sum(1)
            here[live] = np.minimum(here[live] + hop, BLOCK - 1)
        return rows[np.arange(BLOCK) < counts[:, None]]

    def size_at(self, payload, at, count):
        return 4 + 16 * int(payload[at]) + 4 * int(payload[at + 1])


class LanePatched(Patched):
    """The same in four lanes."""

    name, lane = "lane_patched", True


def _regular(share: float) -> int:
    return int(np.ceil(share * BLOCK))


def exception_places(natural: np.ndarray, reach: int) -> np.ndarray:
    """Natural exceptions, and the forced ones that keep every hop within reach."""
    return _forced(np.zeros(len(natural), np.int64), natural, np.full(len(natural), reach))[1]


def _exceptions(rows: np.ndarray, width: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row and place of the exceptions of each row, forced ones too."""
    row, place = np.nonzero(rows >> width[:, None])
    return _forced(row, place, 1 << width[row])


def _forced(row: np.ndarray, place: np.ndarray, reach: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    each = 1 + np.where(np.diff(row, append=-1) == 0, (np.diff(place, append=0) - 1) // reach, 0)
    return np.repeat(row, each), np.repeat(place, each) + np.repeat(reach, each) * ramp(each)


class PatchedSplit(WidthCodec):
    """Slots keep the low bits of exceptions; their places (as gaps) and high bits go to two arrays, packed in 32-bit words. Header: width, count, words of either array."""

    name, regular = "patched_split", 0.9

    @staticmethod
    def _sides(rows: np.ndarray, width: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Exceptions of each row, and of all rows one behind the other, gaps between their places and their high bits."""
        row, place = np.nonzero(rows >> width[:, None])
        counts = np.bincount(row, minlength=len(rows))
        gap = np.diff(place, prepend=-1)
        first = np.flatnonzero(np.diff(row, prepend=-1))
        gap[first] = place[first] + 1
        return counts, gap, rows[row, place] >> width[row]

    def _packed(self, rows: np.ndarray, width: np.ndarray) -> list[tuple[bytes, bytes]]:
        """Header and side arrays of each row."""
        counts, gap, high = self._sides(rows, width)
        parts = []
        for v in (gap, high):
            if len(v) <= FEW:
                cuts = np.append(0, np.cumsum(counts)).tolist()
                parts.append([pack_words(v[a:b], LAYOUTS_16) for a, b in zip(cuts[:-1], cuts[1:], strict=True)])
            else:
                parts.append(packed_words(v, counts, LAYOUTS_16))
        return [(bytes([b, n, len(x) // 4, len(y) // 4]), x + y) for b, n, x, y in zip(width.tolist(), counts.tolist(), *parts, strict=True)]

    def _widths_of(self, rows: np.ndarray) -> np.ndarray:
        k = _regular(self.regular) - 1
        b = widths_of(np.partition(rows, k, axis=1)[:, k])
        return np.where(widths_of(rows.max(1)) - b > 28, widths_of(rows.max(1)) - 28, b)  # high bits fit a word

    def pack(self, source, **opts):
        rows, _ = _blocks(source)
        width = self._widths_of(rows)
        sides = self._packed(rows, width)
        out = [b""] * len(rows)
        for b in np.unique(width).tolist():
            at = np.flatnonzero(width == b)
            for i, data in zip(at.tolist(), self._pack(rows[at] & ((1 << b) - 1), b), strict=True):
                out[i] = sides[i][0] + data.tobytes() + sides[i][1]
        return out

    def unpack(self, payload, at, counts):
        width, exceptions = payload[at].astype(np.int64), payload[at + 1].astype(np.int64)
        rows = np.zeros((len(at), BLOCK), np.int64)
        for b in np.unique(width).tolist():
            which = np.flatnonzero(width == b)
            rows[which] = self._unpack(_gather(payload, at[which] + 4, 16 * b), b)
        live = np.flatnonzero(exceptions)
        if len(live):
            begin, first, second, n = at[live] + 4 + 16 * width[live], payload[at[live] + 2].astype(np.int64), payload[at[live] + 3].astype(np.int64), exceptions[live]
            places = _spread_blocks(payload, begin, first, n)
            ends = np.cumsum(n)
            sums = np.cumsum(places)
            places = sums - np.repeat(np.concatenate([[0], sums[ends[:-1] - 1]]), n) - 1
            rows[np.repeat(live, n), places] |= _spread_blocks(payload, begin + 4 * first, second, n) << np.repeat(width[live], n)
        return rows[np.arange(BLOCK) < counts[:, None]]

    def size_at(self, payload, at, count):
        return 4 + 16 * int(payload[at]) + 4 * (int(payload[at + 2]) + int(payload[at + 3]))


def _spread_blocks(payload: np.ndarray, at: np.ndarray, words: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Values of the packed words that begin at some offsets, block by block."""
    byte = (np.repeat(at, words) + 4 * ramp(words))[:, None] + np.arange(4)
    packed = np.ascontiguousarray(payload[byte]).view("<u4").ravel().astype(np.uint64)
    return spread(packed, counts, np.cumsum(words) - words, LAYOUTS_16, 32)


class PatchedOpt(PatchedSplit):
    """The same layout; each block has the width of least size, the larger of two that tie."""

    name = "patched_opt"

    def _widths_of(self, rows):
        """All blocks try one bit less at a time, as long as a bound on the size leaves it open."""
        most, need = widths_of(rows.max(1)), widths_of(rows)
        out, best = most.copy(), 16 * most
        for less in range(1, min(int(most.max()), 28) + 1):
            b = most - less
            over = np.maximum(need - b[:, None], 0)
            # Two arrays of words, 28 bits each at best; a gap between places has one bit at least.
            least = -(-over.sum(1) // 28) - (-(over > 0).sum(1) // 28)
            at = np.flatnonzero((b >= 0) & (16 * b + 4 * least < best))
            if not len(at):
                continue
            counts, gap, high = self._sides(rows[at], b[at])
            if len(gap) <= FEW:
                cuts = np.append(0, np.cumsum(counts)).tolist()
                words = np.array([sum(len(pack_words(v[x:y], LAYOUTS_16)) // 4 for v in (gap, high)) for x, y in zip(cuts[:-1], cuts[1:], strict=True)])
            else:
                words = word_counts(gap, counts, LAYOUTS_16) + word_counts(high, counts, LAYOUTS_16)
            size = 16 * b[at] + 4 * words
            better = size < best[at]
            best[at[better]], out[at[better]] = size[better], b[at[better]]
        return out


class PartitionedEliasFano(BlockCodec):
    """Members of a partition less its first, low bits packed and high bits as unary gaps. Header: members - 1, low width, bytes of high bits.

    This codec's partitions are its blocks; CutEliasFano has others.
    """

    name, gaps = "pef", False

    @staticmethod
    def low_width(reach: int, n: int) -> int:
        return max(0, (reach // n).bit_length() - 1)

    def pack(self, source, **opts):
        out = []
        for i in range(0, len(source), BLOCK):
            v = source[i : i + BLOCK]
            n, b = len(v), self.low_width(int(v[-1]), len(v))
            low = np.packbits(((v[:, None] >> np.arange(b)) & 1).astype(np.uint8).ravel(), bitorder="little").tobytes()
            high = np.zeros(int(v[-1] >> b) + n, np.uint8)
            high[(v >> b) + np.arange(n)] = 1
            packed = np.packbits(high, bitorder="little").tobytes()
            out.append(bytes([n - 1, b]) + len(packed).to_bytes(2, "little") + low + packed)
        return out

    @staticmethod
    def _heads(payload: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, ...]:
        """Members, low width, bytes of high bits, places of low and of high bits of the blocks at some offsets."""
        n, b = payload[at].astype(np.int64) + 1, payload[at + 1].astype(np.int64)
        high = payload[at + 2].astype(np.int64) | (payload[at + 3].astype(np.int64) << 8)
        return n, b, high, at + 4, at + 4 + (n * b + 7) // 8

    @staticmethod
    def _tops(payload: np.ndarray, at: np.ndarray, size: np.ndarray, n: np.ndarray) -> np.ndarray:
        """High parts of the members of all blocks: a block's i-th set bit less i."""
        bits = np.unpackbits(payload[np.repeat(at, size) + ramp(size)], bitorder="little")
        return np.flatnonzero(bits) - np.repeat(8 * (np.cumsum(size) - size), n) - ramp(n)

    @staticmethod
    def _lows(payload: np.ndarray, at: np.ndarray, b: np.ndarray, element: np.ndarray) -> np.ndarray:
        """Low parts of chosen members: eight bytes around each, shifted and masked."""
        bit = 8 * at + element * b
        padded = np.concatenate([payload, np.zeros(8, np.uint8)])
        word = np.ascontiguousarray(padded[(bit >> 3)[:, None] + np.arange(8)]).view("<u8").ravel().astype(np.uint64)
        return ((word >> (bit & 7).astype(np.uint64)) & ((np.uint64(1) << b.astype(np.uint64)) - np.uint64(1))).astype(np.int64)

    def unpack(self, payload, at, counts):
        n, b, size, low, high = self._heads(payload, at)
        tops = self._tops(payload, high, size, n)
        width = np.repeat(b, n)
        return (tops << width) | self._lows(payload, np.repeat(low, n), width, ramp(n))

    def size_at(self, payload, at, count):
        n, b, size, low, high = self._heads(payload, np.array([at]))
        return int(high[0] + size[0]) - at

    def seek(self, e: Encoded, candidates: np.ndarray) -> np.ndarray:
        """Which candidates are members: high bits of the blocks that may hold them are selected, low bits are read for the matching members only."""
        found = np.zeros(len(candidates), dtype=bool)
        at, starts, _ = self._layout(e)
        payload = np.frombuffer(e.payload, np.uint8)
        block = np.searchsorted(starts, candidates, side="right") - 1
        asked = np.flatnonzero(block >= 0)
        touched, own = np.unique(block[asked], return_inverse=True)
        n, b, size, low, high = self._heads(payload, at[touched])
        tops = self._tops(payload, high, size, n)
        want = candidates[asked] - starts[block[asked]]
        keys, key = (np.repeat(np.arange(len(touched)), n) << 32) | tops, (own << 32) | (want >> b[own])
        first = np.searchsorted(keys, key)
        counts = np.searchsorted(keys, key, side="right") - first
        row = np.repeat(np.arange(len(asked)), counts)
        mine = own[row]
        element = np.repeat(first, counts) + ramp(counts) - (np.cumsum(n) - n)[mine]
        hit = self._lows(payload, low[mine], b[mine], element) == (want[row] & ((np.int64(1) << b[mine]) - 1))
        found[asked[row[hit]]] = True
        return found


class CutEliasFano(PartitionedEliasFano):
    """Partitions of other lengths than blocks: see `partition_cuts`. Header: members (4 bytes), low width, bytes of high bits (4). Every partition has a skip pointer, which decoding needs."""

    def __init__(self, name: str, partition: str):
        self.name, self.partition = name, partition

    def encode(self, values, skips: bool = True, **opts) -> Encoded:
        v = as_set(values)
        if not len(v):
            return Encoded(b"", 0, 0)
        if not skips:
            raise ValueError(f"{self.name} needs skip pointers")
        cuts = partition_cuts(v, opts.get("partition", self.partition))
        blocks = [self._partition(v[a:b] - v[a]) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        sizes = np.array([len(b) for b in blocks])
        return Encoded(b"".join(blocks), len(v), int(v[-1]) + 1, np.stack([np.cumsum(sizes) - sizes, v[cuts[:-1]]], axis=1))

    def _partition(self, v: np.ndarray) -> bytes:
        n, b = len(v), self.low_width(int(v[-1]), len(v))
        low = np.packbits(((v[:, None] >> np.arange(b)) & 1).astype(np.uint8).ravel(), bitorder="little").tobytes()
        high = np.zeros(int(v[-1] >> b) + n, np.uint8)
        high[(v >> b) + np.arange(n)] = 1
        packed = np.packbits(high, bitorder="little").tobytes()
        return n.to_bytes(4, "little") + bytes([b]) + len(packed).to_bytes(4, "little") + low + packed

    @staticmethod
    def _heads(payload, at):
        four = lambda first: (payload[(at + first)[:, None] + np.arange(4)].astype(np.int64) << (8 * np.arange(4))).sum(1)
        n, b = four(0), payload[at + 4].astype(np.int64)
        return n, b, four(5), at + 9, at + 9 + (n * b + 7) // 8

    def _layout(self, e: Encoded):
        at = e.skips[:, 0]
        return at, e.skips[:, 1], self._heads(np.frombuffer(e.payload, np.uint8), at)[0]


def elias_fano_bits(reach: int, n: int) -> int:
    """Bits of one partition of n members, the last of which is `reach` above the first."""
    b = PartitionedEliasFano.low_width(reach, n)
    return n * b + n + (reach >> b) + 1


def partition_cuts(v: np.ndarray, partition: str = "block128", header_bits: int = 64, step: int = 32) -> list[int]:
    """Where a list is cut: every 128 members ('block128'), every k ('uniform:k'), nowhere ('whole'), or by the shortest path over cuts at multiples of `step` with doubling lengths ('opt')."""
    n = len(v)
    if partition == "whole":
        return [0, n]
    if partition != "opt":
        k = BLOCK if partition == "block128" else int(partition.split(":")[1])
        return [*range(0, n, k), n]
    at = [*range(0, n, step), n]
    cost, back = [0] + [1 << 62] * (len(at) - 1), [0] * len(at)
    for i in range(len(at) - 1):
        length = 1
        while True:
            j = min(i + length, len(at) - 1)
            c = cost[i] + header_bits + elias_fano_bits(int(v[at[j] - 1] - v[at[i]]), at[j] - at[i])
            if c < cost[j]:
                cost[j], back[j] = c, i
            if i + length >= len(at) - 1:
                break
            length *= 2
    cuts, j = [n], len(at) - 1
    while j:
        j = back[j]
        cuts.append(at[j])
    return cuts[::-1]


def partition_bits(v: np.ndarray, partition: str, header_bits: int = 64) -> int:
    """Size of a list in Elias-Fano partitions."""
    cuts = partition_cuts(v, partition, header_bits)
    return sum(header_bits + elias_fano_bits(int(v[b - 1] - v[a]), b - a) for a, b in zip(cuts[:-1], cuts[1:], strict=True))
