"""Expressions over lists: leaves, And, Or; parsing, normal form, evaluation on one segment."""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass

import numpy as np

from ridsets import codecs
from ridsets.kernels import sets
from ridsets.model import Encoded


@dataclass(frozen=True)
class Leaf:
    list_id: str


@dataclass(frozen=True)
class And:
    parts: tuple

    def __init__(self, *parts):
        object.__setattr__(self, "parts", parts)


@dataclass(frozen=True)
class Or:
    parts: tuple

    def __init__(self, *parts):
        object.__setattr__(self, "parts", parts)


def leaves(x) -> list[str]:
    """Distinct list ids in order of appearance."""
    if isinstance(x, Leaf):
        return [x.list_id]
    return list(dict.fromkeys(i for p in x.parts for i in leaves(p)))


def normalise(x):
    """Nested operators of one kind flattened, repeated operands and single operands dropped."""
    if isinstance(x, Leaf):
        return x
    kind, parts = type(x), []
    for p in map(normalise, x.parts):
        parts += p.parts if isinstance(p, kind) else [p]
    parts = list(dict.fromkeys(parts))
    return parts[0] if len(parts) == 1 else kind(*parts)


_TOKEN = re.compile(r"\s*([&|()]|[^&|()]+)")


def parse(text: str):
    """'(a|b)&c': & binds closer than |; a name runs to the next operator, blanks around it dropped."""
    tokens = [t.strip() for t in _TOKEN.findall(text) if t.strip()]

    def either():
        parts = [both()]
        while tokens and tokens[0] == "|":
            tokens.pop(0)
            parts.append(both())
        return Or(*parts) if len(parts) > 1 else parts[0]

    def both():
        parts = [one()]
        while tokens and tokens[0] == "&":
            tokens.pop(0)
            parts.append(one())
        return And(*parts) if len(parts) > 1 else parts[0]

    def one():
        if not tokens:
            raise ValueError(f"{text!r} ends too early")
        t = tokens.pop(0)
        if t == "(":
            x = either()
            if not tokens or tokens.pop(0) != ")":
                raise ValueError(f"{text!r}: a bracket is not closed")
            return x
        if t in "&|)":
            raise ValueError(f"{text!r}: unexpected {t!r}")
        return Leaf(t)

    x = either()
    if tokens:
        raise ValueError(f"{text!r}: unexpected {tokens[0]!r}")
    return normalise(x)


def order_operands(sizes: dict[str, int]) -> list[str]:
    """Smallest first."""
    return sorted(sizes, key=lambda k: (sizes[k], k))


_EMPTY = np.zeros(0, np.int64)


def evaluate(x, of: dict[str, tuple[str, Encoded]], counters: Counter | None = None) -> np.ndarray:
    """Members of an expression in one segment, whose lists are (codec, set). Inner unions come first; the smallest operand drives an And."""
    counters = Counter() if counters is None else counters
    if isinstance(x, Leaf):
        if x.list_id not in of:
            return _EMPTY
        codec, e = of[x.list_id]
        return codecs.get(codec).decode(e)
    plain = [p.list_id for p in x.parts if isinstance(p, Leaf)]
    if isinstance(x, And):
        if any(i not in of for i in plain):
            return _EMPTY
        inner = sorted((evaluate(p, of, counters) for p in x.parts if not isinstance(p, Leaf)), key=len)
        names = {of[i][0] for i in plain}
        if not inner and len(names) == 1:
            return sets.intersect(names.pop(), [of[i][1] for i in plain], counters)
        order = order_operands({i: of[i][1].n for i in plain})
        if inner and (not order or len(inner[0]) <= of[order[0]][1].n):
            found = inner.pop(0)
        else:
            found = codecs.get(of[order[0]][0]).decode(of[order[0]][1])
            order = order[1:]
        for other in inner:
            found = sets.merge_and(found, other)
        for i in order:
            found = sets.narrow(codecs.get(of[i][0]), of[i][1], found, counters)
        return found
    by_codec: dict[str, list[Encoded]] = {}
    for i in plain:
        if i in of:
            by_codec.setdefault(of[i][0], []).append(of[i][1])
    parts = [sets.union(c, es) for c, es in by_codec.items()]
    return sets.merge_or([*parts, *(evaluate(p, of, counters) for p in x.parts if not isinstance(p, Leaf))])
