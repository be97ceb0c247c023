"""The twenty-four layouts by name."""

from __future__ import annotations

from ridsets.codecs.base import Codec
from ridsets.codecs.bitmaps import Bitset, Chunk16, Concise, MarkerRle, TailOddBit, Wah
from ridsets.codecs.bytewise import Bbc, Byte7, VarSeg
from ridsets.codecs.lists import (
    CutEliasFano,
    LaneBp128,
    LaneBp128Fixed,
    LanePatched,
    LanePatchedFull,
    PartitionedEliasFano,
    Patched,
    PatchedFull,
    PatchedOpt,
    PatchedSplit,
    PlainList,
    QuadBytes,
    VByte,
)
from ridsets.codecs.words import Simple9, Simple16, Word64

_ALL = [
    Bitset(), Bbc(), Wah(), MarkerRle(), Concise(), TailOddBit(), VarSeg(), Byte7(), Chunk16(), PlainList(), VByte(), QuadBytes(), Patched(), PatchedSplit(), PatchedOpt(),
    Simple9(), Simple16(), Word64(), PartitionedEliasFano(), LanePatched(), LaneBp128(), PatchedFull(), LanePatchedFull(), LaneBp128Fixed(),
]
CODECS: dict[str, Codec] = {c.name: c for c in _ALL}
BITMAPS = [c.name for c in _ALL if c.family == "bitmap"]
LISTS = [c.name for c in _ALL if c.family == "list"]
#: Further partitions of `pef`: shortest path over cuts, equal lengths, one partition for a whole list.
VARIANTS: dict[str, Codec] = {c.name: c for c in (CutEliasFano("pef_opt", "opt"), CutEliasFano("pef_uniform", "uniform:64"), CutEliasFano("pef_whole", "whole"))}


def get(name: str) -> Codec:
    found = CODECS.get(name) or VARIANTS.get(name)
    if not found:
        raise ValueError(f"unknown codec {name!r}; there are {', '.join([*CODECS, *VARIANTS])}")
    return found
