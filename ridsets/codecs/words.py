"""List codecs over packed words. A block with a gap too wide for a word is stored raw; the block's first byte tells."""

from __future__ import annotations

import numpy as np

from ridsets.codecs.base import widths_of
from ridsets.codecs.lists import BlockCodec
from ridsets.codecs.wordpack import LAYOUTS_9, LAYOUTS_16, LAYOUTS_64, greedy_words, spread, word_values
from ridsets.model import BLOCK


class WordCodec(BlockCodec):
    """Header byte: words of the block, 0 for a raw block."""

    layouts: list = []
    word_bits = 32

    def pack(self, source, **opts):
        n = -(-len(source) // BLOCK)
        size = self.word_bits // 8
        widest = np.maximum.reduceat(widths_of(source), np.arange(0, len(source), BLOCK))
        raw = widest > self.word_bits - 4
        v = np.where(np.repeat(raw, BLOCK)[: len(source)], 0, source)
        edge = np.minimum((np.arange(len(v)) // BLOCK + 1) * BLOCK, len(v))
        places, chosen = greedy_words(v, self.layouts, edge)
        words = word_values(v, places, chosen, self.layouts, edge, self.word_bits).astype(f"<u{size}")
        edges = np.searchsorted(places, np.arange(0, n * BLOCK + 1, BLOCK))
        edges[-1] = len(places)
        return [
            b"\0" + source[i * BLOCK : (i + 1) * BLOCK].astype("<u4").tobytes() if raw[i] else bytes([edges[i + 1] - edges[i]]) + words[edges[i] : edges[i + 1]].tobytes()
            for i in range(n)
        ]

    def unpack(self, payload, at, counts):
        size, heads = self.word_bits // 8, payload[at].astype(np.int64)
        out = np.zeros(int(counts.sum()), np.int64)
        first = np.cumsum(counts) - counts
        for i in np.flatnonzero(heads == 0).tolist():
            out[first[i] : first[i] + counts[i]] = np.frombuffer(payload[at[i] + 1 : at[i] + 1 + 4 * counts[i]].tobytes(), "<u4")
        packed = np.flatnonzero(heads)
        if len(packed):
            n = heads[packed]
            begin = np.cumsum(n) - n
            from ridsets.kernels.runs import ramp

            byte = (np.repeat(at[packed] + 1, n) + size * ramp(n))[:, None] + np.arange(size)
            words = np.ascontiguousarray(payload[byte]).view(f"<u{size}").ravel().astype(np.uint64)
            values = spread(words, counts[packed], begin, self.layouts, self.word_bits)
            out[np.repeat(first[packed], counts[packed]) + ramp(counts[packed])] = values
        return out

    def size_at(self, payload, at, count):
        return 1 + (self.word_bits // 8 * int(payload[at]) if payload[at] else 4 * count)


class Simple9(WordCodec):
    name, layouts = "simple9", LAYOUTS_9


class Simple16(WordCodec):
    name, layouts = "simple16", LAYOUTS_16


class Word64(WordCodec):
    name, layouts, word_bits = "word64", LAYOUTS_64, 64
