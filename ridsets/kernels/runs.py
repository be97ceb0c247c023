"""Run form of a bitmap: literal groups and ranges of full groups; empty groups are not stored.

AND and OR work on this form without expanding a fill. Bits of a group are most significant first.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

_NONE = np.zeros(0, dtype=np.int64)


@dataclass
class Runs:
    width: int
    no: np.ndarray  # group numbers of literals, ascending
    bits: np.ndarray  # their bits
    first: np.ndarray  # ranges of full groups, disjoint and ascending
    last: np.ndarray  # one past the end of each

    @property
    def full(self) -> int:
        return (1 << self.width) - 1


def ramp(counts: np.ndarray) -> np.ndarray:
    """0..c-1 for every c, concatenated."""
    ends = np.cumsum(counts)
    return np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - counts, counts)


def from_values(values: np.ndarray, width: int) -> Runs:
    if not len(values):
        return Runs(width, _NONE, _NONE, _NONE, _NONE)
    group = values // width
    start = np.flatnonzero(np.diff(group, prepend=-1))
    bits = np.bitwise_or.reduceat(np.int64(1) << (width - 1 - values % width), start)
    return normal(width, group[start], bits, _NONE, _NONE)


def normal(width: int, no: np.ndarray, bits: np.ndarray, first: np.ndarray, last: np.ndarray) -> Runs:
    """Full literals become ranges, empty ones go, touching ranges join. Literals must not lie in ranges."""
    full = bits == (1 << width) - 1
    if full.any():
        first, last = np.concatenate([first, no[full]]), np.concatenate([last, no[full] + 1])
        order = np.argsort(first, kind="stable")
        first, last = first[order], last[order]
    keep = ~full & (bits != 0)
    if len(first) > 1:
        first, last = _joined(first, last)
    return Runs(width, no[keep], bits[keep], first, last)


def _joined(first: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union of ranges sorted by their start."""
    reach = np.maximum.accumulate(last)
    new = np.ones(len(first), dtype=bool)
    new[1:] = first[1:] > reach[:-1]
    at = np.flatnonzero(new)
    return first[at], reach[np.append(at[1:], len(first)) - 1]


LEVELS = 6


def chain(step: np.ndarray) -> np.ndarray:
    """Places 0, step[0], step[step[0]], ... below len(step), where step[i] > i. Every 64th is found one by one, by jumps of 64 steps, and those between by shorter jumps all at once."""
    n = len(step)
    jumps = [np.minimum(np.append(step, n), n).astype(np.int32)]
    for _ in range(LEVELS):
        jumps.append(jumps[-1][jumps[-1]])
    far, at, found = jumps.pop(), 0, []
    while at < n:
        found.append(at)
        at = int(far[at])
    found = np.array(found, dtype=np.int64)
    for jump in reversed(jumps):
        found = np.stack([found, jump[found]], axis=1).ravel()
        found = found[found < n]
    return found


def narrowed(x: Runs, width: int) -> Runs:
    """The same bitmap in groups of a width that divides its own: literals are cut, ranges stretched."""
    parts = x.width // width
    if parts == 1:
        return x
    place = np.arange(parts)
    no = (x.no[:, None] * parts + place).ravel()
    bits = ((x.bits[:, None] >> (width * (parts - 1 - place))) & ((1 << width) - 1)).ravel()
    return normal(width, no, bits, x.first * parts, x.last * parts)


def _inside(no: np.ndarray, x: Runs) -> np.ndarray:
    if not len(x.first) or not len(no):
        return np.zeros(len(no), dtype=bool)
    at = np.searchsorted(x.first, no, side="right") - 1
    return (at >= 0) & (no < x.last[np.maximum(at, 0)])


def contains(x: Runs, values: np.ndarray) -> np.ndarray:
    """Which of some ascending values are members."""
    group = values // x.width
    out = _inside(group, x)
    if len(x.no):
        at = np.minimum(np.searchsorted(x.no, group), len(x.no) - 1)
        out |= (x.no[at] == group) & ((x.bits[at] >> (x.width - 1 - values % x.width)) & 1 == 1)
    return out


def _shared(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the common numbers of two ascending arrays: the shorter is looked up in the longer."""
    if len(a) > len(b):
        return _shared(b, a)[::-1]
    if not len(a):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    met = np.flatnonzero(b[at] == a)
    return met, at[met]


def and_runs(x: Runs, y: Runs) -> Runs:
    i, j = _shared(x.no, y.no)
    both = x.no[i]
    in_y, in_x = _inside(x.no, y), _inside(y.no, x)
    no = np.concatenate([both, x.no[in_y], y.no[in_x]])
    bits = np.concatenate([x.bits[i] & y.bits[j], x.bits[in_y], y.bits[in_x]])
    order = np.argsort(no, kind="stable")
    low, high = np.searchsorted(y.last, x.first, side="right"), np.searchsorted(y.first, x.last, side="left")
    counts = np.maximum(high - low, 0)
    xi, yi = np.repeat(np.arange(len(counts)), counts), np.repeat(low, counts) + ramp(counts)
    return normal(x.width, no[order], bits[order], np.maximum(x.first[xi], y.first[yi]), np.minimum(x.last[xi], y.last[yi]))


def or_runs(x: Runs, y: Runs) -> Runs:
    first, last = np.concatenate([x.first, y.first]), np.concatenate([x.last, y.last])
    order = np.argsort(first, kind="stable")
    first, last = first[order], last[order]
    if len(first) > 1:
        first, last = _joined(first, last)
    no, bits = np.concatenate([x.no, y.no]), np.concatenate([x.bits, y.bits])
    order = np.argsort(no, kind="stable")
    no, bits = no[order], bits[order]
    if len(no):
        start = np.flatnonzero(np.diff(no, prepend=-1))
        no, bits = no[start], np.bitwise_or.reduceat(bits, start)
    covered = _inside(no, Runs(x.width, _NONE, _NONE, first, last))
    return normal(x.width, no[~covered], bits[~covered], first, last)


def to_values(x: Runs) -> np.ndarray:
    """The members, ascending."""
    w = x.width
    out = []
    if len(x.no):
        size = 8 if w <= 8 else 32
        aligned = (x.bits << (size - w)).astype(np.uint8 if size == 8 else ">u4")
        flat = np.flatnonzero(np.unpackbits(aligned.view(np.uint8)))
        row = flat // size
        out.append(x.no[row] * w + flat - row * size)
    if len(x.first):
        counts = (x.last - x.first) * w
        out.append(np.repeat(x.first * w, counts) + ramp(counts))
    if len(out) == 2:
        return np.sort(np.concatenate(out), kind="stable")
    return out[0] if out else _NONE
