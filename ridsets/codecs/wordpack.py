"""Word packing: a selector of 4 bits and as many values as fit the rest of the word."""

from __future__ import annotations

import numpy as np

from ridsets.codecs.base import widths_of
from ridsets.kernels.runs import chain, ramp

# Fixed values: (count, bits) runs of the layouts, most values first.
LAYOUTS_9 = [[(28, 1)], [(14, 2)], [(9, 3)], [(7, 4)], [(5, 5)], [(4, 7)], [(3, 9)], [(2, 14)], [(1, 28)]]
LAYOUTS_16 = [
    [(28, 1)], [(7, 2), (14, 1)], [(7, 1), (7, 2), (7, 1)], [(14, 1), (7, 2)], [(14, 2)], [(1, 4), (8, 3)], [(1, 3), (4, 4), (3, 3)], [(7, 4)],
    [(4, 5), (2, 4)], [(2, 4), (4, 5)], [(3, 6), (2, 5)], [(2, 5), (3, 6)], [(4, 7)], [(1, 10), (2, 9)], [(2, 14)], [(1, 28)],
]
LAYOUTS_64 = [[(60, 1)], [(30, 2)], [(20, 3)], [(15, 4)], [(12, 5)], [(10, 6)], [(8, 7)], [(7, 8)], [(6, 10)], [(5, 12)], [(4, 15)], [(3, 20)], [(2, 30)], [(1, 60)]]


def _widths(layout: list[tuple[int, int]]) -> np.ndarray:
    return np.repeat([b for _, b in layout], [c for c, _ in layout])


def _choices(v: np.ndarray, layouts, edge: np.ndarray) -> np.ndarray:
    """For each place the first layout that the next values fit; `edge` is where the place's block ends. A layout may reach beyond it: its last slots stay empty."""
    n, longest = len(v), max(len(_widths(x)) for x in layouts)
    padded = np.concatenate([widths_of(v), np.zeros(longest, np.int64)]).astype(np.int8)  # widths and slots are below 64
    left = np.minimum(edge - np.arange(n), longest).astype(np.int8)
    best = np.full(n, -1)
    for k in range(len(layouts) - 1, -1, -1):
        ok = np.ones(n, dtype=bool)
        for j, b in enumerate(_widths(layouts[k]).tolist()):
            ok &= (padded[j : j + n] <= b) | (left <= j)
        best[ok] = k
    if (best < 0).any():
        raise ValueError("a value is too wide for a word")
    return best


FEW = 48


def _few(need: list[int], layouts) -> tuple[np.ndarray, np.ndarray]:
    """The same choice value by value, which is quicker for short arrays."""
    slots = [(_widths(x).tolist(), sum(c for c, _ in x)) for x in layouts]
    places, chosen, at = [], [], 0
    while at < len(need):
        for k, (widths, count) in enumerate(slots):
            if all(a <= b for a, b in zip(need[at : at + count], widths, strict=False)):
                places.append(at)
                chosen.append(k)
                at += count
                break
        else:
            raise ValueError("a value is too wide for a word")
    return np.array(places, dtype=np.int64), np.array(chosen, dtype=np.int64)


def greedy_words(v: np.ndarray, layouts, edge: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Place and layout of each word. Words do not cross the ends of blocks, which `edge` tells for every place."""
    n = len(v)
    if n <= FEW and edge is None:
        return _few(widths_of(v).tolist(), layouts)
    edge = np.full(n, n) if edge is None else edge
    best = _choices(v, layouts, edge)
    places = chain(np.minimum(np.array([len(_widths(x)) for x in layouts])[best] + np.arange(n), edge))
    return places, best[places]


def edges_of(counts: np.ndarray) -> np.ndarray:
    """For every place the end of its block, from the lengths of the blocks."""
    return np.repeat(np.cumsum(counts), counts)


def word_counts(v: np.ndarray, counts: np.ndarray, layouts) -> np.ndarray:
    """Words that each of some arrays, one behind the other, needs."""
    places = greedy_words(v, layouts, edges_of(counts))[0] if len(v) else np.zeros(0, np.int64)
    return np.diff(np.searchsorted(places, np.append(0, np.cumsum(counts))))


def packed_words(v: np.ndarray, counts: np.ndarray, layouts) -> list[bytes]:
    """The 32-bit words of each of some arrays, one behind the other."""
    if not len(v):
        return [b""] * len(counts)
    edge = edges_of(counts)
    places, chosen = greedy_words(v, layouts, edge)
    data = word_values(v, places, chosen, layouts, edge).astype("<u4").tobytes()
    cuts = (4 * np.searchsorted(places, np.append(0, np.cumsum(counts)))).tolist()
    return [data[a:b] for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def word_values(v: np.ndarray, places: np.ndarray, chosen: np.ndarray, layouts, edge: np.ndarray | None = None, word_bits: int = 32) -> np.ndarray:
    n = len(v)
    edge = np.full(len(places), n) if edge is None else edge[places]
    data = word_bits - 4
    out = np.zeros(len(places), np.uint64)
    for k, layout in enumerate(layouts):
        which = np.flatnonzero(chosen == k)
        if not len(which):
            continue
        shift = data
        for j, b in enumerate(_widths(layout).tolist()):
            shift -= b
            at = places[which] + j
            value = np.where(at < edge[which], v[np.minimum(at, n - 1)], 0).astype(np.uint64)
            out[which] |= value << np.uint64(shift)
        out[which] |= np.uint64(k) << np.uint64(data)
    return out


def pack_words(v: np.ndarray, layouts, word_bits: int = 32) -> bytes:
    if not len(v):
        return b""
    places, chosen = greedy_words(v, layouts)
    return word_values(v, places, chosen, layouts, None, word_bits).astype(f"<u{word_bits // 8}").tobytes()


def unpack_words(payload: bytes, n: int, layouts, word_bits: int = 32) -> np.ndarray:
    """The first n values of some words."""
    return spread(np.frombuffer(payload, f"<u{word_bits // 8}").astype(np.uint64), np.array([n]), np.array([0]), layouts, word_bits)


def spread(w: np.ndarray, counts: np.ndarray, first_word: np.ndarray, layouts, word_bits: int) -> np.ndarray:
    """Values of blocks with the given counts, each from its first word on."""
    data = word_bits - 4
    chosen = (w >> np.uint64(data)).astype(np.int64)
    capacity = np.array([len(_widths(x)) for x in layouts])[chosen]
    ends = np.cumsum(capacity)
    if len(counts) == 1:
        left = counts[0] - (ends - capacity)
    else:
        block = np.searchsorted(first_word, np.arange(len(w)), side="right") - 1
        left = counts[block] - (ends - capacity - (ends - capacity)[first_word][block])
    real = np.clip(np.minimum(capacity, left), 0, None)
    at = np.cumsum(real) - real
    out = np.zeros(int(real.sum()), np.int64)
    for k in np.unique(chosen).tolist():
        which = np.flatnonzero(chosen == k)
        widths = _widths(layouts[k])
        shifts = (data - np.cumsum(widths)).astype(np.uint64)
        masks = (np.uint64(1) << widths.astype(np.uint64)) - np.uint64(1)
        values = ((w[which][:, None] >> shifts) & masks).astype(np.int64)
        use = real[which]
        out[np.repeat(at[which], use) + ramp(use)] = values[np.arange(len(widths)) < use[:, None]]
    return out
