"""Golden words, round trips over edge sets, size relations."""

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st

from ridsets.codecs import CODECS, LISTS, get
from ridsets.codecs.base import as_words, lanes
from ridsets.codecs.bytewise import counter
from ridsets.codecs.lists import PartitionedEliasFano, exception_places, partition_bits, partition_cuts
from ridsets.codecs.wordpack import LAYOUTS_9, LAYOUTS_16, LAYOUTS_64, pack_words, unpack_words


def bits(text: str) -> list[int]:
    """Members of a bitmap written as '1 0^20 1^3'."""
    out = ""
    for part in text.split():
        b, _, n = part.partition("^")
        out += b * int(n or 1)
    return [i for i, c in enumerate(out) if c == "1"]


def word(text: str) -> int:
    out = ""
    for part in text.split():
        b, _, n = part.partition("^")
        out += b * int(n or 1)
    return int(out, 2)


EXAMPLE = bits("1 0^20 1^3 0^111 1^25")
G1 = word("1 0^20 1^3 0^7")
TAIL = [word("0^11 1^20"), word("0^26 1^5")]


def test_wah_words():
    assert as_words(get("wah").encode(EXAMPLE).payload).tolist() == [G1, (1 << 31) | 3, *TAIL]


def test_marker_words():
    w = as_words(get("marker_rle").encode(EXAMPLE).payload).tolist()
    assert w == [1, word("1 0^20 1^3 0^8"), (3 << 15) | 1, word("0^7 1^25")]


def test_concise_words():
    e = get("concise").encode(bits("0^23 1 0^111 1^25"))
    assert as_words(e.payload).tolist() == [(8 << 25) | 3, *((1 << 31) | t for t in TAIL)]


def test_tail_oddbit_words():
    assert as_words(get("tail_oddbit").encode(EXAMPLE).payload).tolist() == [G1, (1 << 31) | 3, *TAIL]
    odd = get("tail_oddbit").encode(bits("0^62 0^23 1 0^7 0^31 1"))
    assert as_words(odd.payload).tolist()[0] == (1 << 31) | (8 << 25) | 2


def test_byte7_bytes():
    e = get("byte7").encode(bits("1 0^20 1^3 0^511 1^25"))
    want = ["01000000", "10000010", "01110000", "10001000", "10000001", "00001111", "11000011"]
    assert [f"{b:08b}" for b in e.payload][: len(want)] == want


def test_bbc_patterns():
    lit = bits("0^16 1 0^3 1 0^3 1^2 0^6")
    assert get("bbc").encode(lit).payload[0] == 0b10100010
    assert get("bbc").encode([22, 31]).payload[0] == 0b01010001
    assert get("bbc").encode([38, 47]).payload[:2] == bytes([0b00010001, 4])
    assert counter(4) == bytes([4]) and counter(16385) == bytes([0b10000001, 0b10000000, 0b00000001])


def test_gap_codecs_golden():
    assert np.diff([10, 16, 19, 28, 39, 48, 60], prepend=0).tolist() == [10, 6, 3, 9, 11, 9, 12]
    assert get("vb").encode([16385]).payload == bytes([0b10000001, 0b10000000, 0b00000001])
    quad = get("quad_bytes").encode(np.cumsum([1, 256, 65536, 16777216]))
    assert quad.payload[0] == 0b11100100 and len(quad.payload) == 1 + 1 + 2 + 3 + 4


def test_word_packing_golden():
    assert len(pack_words(np.full(14, 3), LAYOUTS_9)) == 4
    assert len(pack_words(np.array([33, 34, 35, 17, 18]), LAYOUTS_16)) == 4
    five = np.full(12, 31)
    assert len(pack_words(five, LAYOUTS_64, 64)) == 8 and len(pack_words(five, LAYOUTS_9)) == 12
    for layouts, total in ((LAYOUTS_9, 28), (LAYOUTS_16, 28), (LAYOUTS_64, 60)):
        assert all(sum(c * b for c, b in x) <= total for x in layouts)
    v = np.array([1, 2, 3, 200, 5, 6, 7, 1 << 20, 1, 1])
    assert unpack_words(pack_words(v, LAYOUTS_16), len(v), LAYOUTS_16).tolist() == v.tolist()


def test_patched_golden():
    gaps = np.ones(128, np.int64)
    gaps[77] = 1000
    e = get("patched").encode(np.cumsum(gaps))
    assert e.payload[0] == 1 and e.payload[1] == 1 and len(e.payload) == 4 + 16 + 4
    full = get("patched_full").encode(np.cumsum(gaps))
    assert full.payload[0] == 10 and len(full.payload) == 1 + 160
    assert len(exception_places(np.array([0, 50, 100]), 2)) == 51


def test_lanes_and_skips():
    assert lanes(np.arange(128)[None])[0, 1].tolist() == list(range(1, 128, 4))
    assert len(get("vb").encode(range(0, 900, 3)).skips) == 3


def test_chunk16_threshold():
    c = get("chunk16")
    array, bitmap = c.encode(range(0, 8192, 2)), c.encode(range(0, 8194, 2))
    assert c.table(array).marked.tolist() == [False] and c.table(bitmap).marked.tolist() == [True]
    assert len(array.payload) == 4 + 8 + 2 * 4096 and len(bitmap.payload) == 4 + 8 + 8192


def edge_sets() -> dict:
    rng = np.random.default_rng(0)
    out = {
        "empty": [], "zero": [0], "top": [2**20 - 1], "all": range(1000), "evens": range(0, 3000, 2), "seven": range(62), "thirty-one": range(63),
        **{f"length {n}": np.cumsum(rng.integers(1, 60, n)) for n in (127, 128, 129, 2047, 2048, 2049)},
        "array chunk": range(0, 8192, 2), "map chunk": range(0, 8194, 2), "whole chunk": range(65536), "28-bit gap": [5, 5 + 2**28 - 1], "29-bit gap": [5, 5 + 2**28], "31-bit gap": [3, 2**30 + 3],
        "runs": [x for k in range(20) for x in range(k * 5000, k * 5000 + k * 97 + 1)], "dense": np.flatnonzero(rng.random(40000) < 0.47), "forced": np.cumsum(np.where(np.arange(128) % 50 == 0, 1000, 1)),
        "markers": [32 * 65535 + 1], "two markers": [32 * 65536 + 1], "literals": range(0, 32 * 32769, 32),
    }
    for w in (7, 8, 31, 32):
        for k in (3, 4, 15, 16, 63, 64, 4093, 4094):
            out[f"fill {w} {k}"] = [w * k + 3]
            out[f"ones {w} {k}"] = range(w * k)
        for k in range(w):
            out[f"odd {w} {k}"] = [w * 5 + k, w * 40]
            out[f"hole {w} {k}"] = [x for x in range(w * 6) if x != w * 3 + k] + [w * 20]
    return out


EDGES = edge_sets()


@pytest.mark.parametrize("name", list(CODECS))
def test_round_trip(name):
    c = CODECS[name]
    for label, v in EDGES.items():
        v = np.unique(np.array(list(v), dtype=np.int64))
        if name == "bitset" and len(v) and v[-1] > 2**24:
            continue
        for skips in (True, False):
            e = c.encode(v, skips=skips)
            assert c.decode(e).tolist() == v.tolist(), (label, skips)
            if skips and len(e.skips) > 1:
                which = np.arange(0, len(e.skips), 2)
                assert c.decode_blocks(e, which).tolist() == np.concatenate([v[i * 128 : (i + 1) * 128] for i in which]).tolist(), label


@settings(max_examples=40, deadline=None)
@given(st.sets(st.integers(0, 200_000), max_size=400), st.sampled_from(sorted(CODECS)))
def test_round_trip_property(values, name):
    c = CODECS[name]
    assert c.decode(c.encode(sorted(values))).tolist() == sorted(values)


def test_size_relations():
    rng = np.random.default_rng(3)
    for v in (np.unique(rng.integers(0, 2**20, 20000)), np.cumsum(np.where(rng.random(5000) < 0.05, 3000, 2)), np.flatnonzero(rng.random(60000) < 0.3)):
        size = {n: len(c.encode(v).payload) for n, c in CODECS.items()}
        assert size["patched_opt"] <= size["patched_split"]
        assert size["lane_patched"] == size["patched"] and size["lane_patched_full"] == size["patched_full"]
        assert size["concise"] <= size["wah"] and size["tail_oddbit"] <= size["wah"]
        assert all(size[n] <= size["plain_list"] * 1.1 for n in LISTS)
        skipless = get("vb").encode(v, skips=False)
        assert skipless.payload == get("vb").encode(v).payload and skipless.space() + 8 * -(-len(v) // 128) == get("vb").encode(v).space()


def test_partitions():
    v = np.cumsum(np.random.default_rng(1).integers(1, 40, 3000))
    v[1500:] += 10**6
    for p in ("whole", "block128", "uniform:64", "opt"):
        cuts = partition_cuts(v, p)
        assert cuts[0] == 0 and cuts[-1] == len(v) and cuts == sorted(set(cuts))
    assert partition_bits(v, "opt") <= min(partition_bits(v, p) for p in ("whole", "uniform:64", "block128"))
    pef = PartitionedEliasFano()
    e = pef.encode(v)
    asked = np.arange(0, int(v[-1]) + 50, 3)
    assert asked[pef.seek(e, asked)].tolist() == sorted(set(asked.tolist()) & set(v.tolist()))


def test_partitions_as_layouts():
    from ridsets.codecs import VARIANTS

    for label, v in EDGES.items():
        v = np.unique(np.array(list(v), dtype=np.int64))
        for c in VARIANTS.values():
            e = c.encode(v)
            assert c.decode(e).tolist() == v.tolist(), (label, c.name)
    v = np.cumsum(np.random.default_rng(1).integers(1, 40, 3000))
    v[1500:] += 10**6
    size = {n: len(get(n).encode(v).payload) + 8 * len(get(n).encode(v).skips) for n in VARIANTS}
    assert size["pef_opt"] <= min(size.values())
    for c in VARIANTS.values():
        e, asked = c.encode(v), np.arange(0, int(v[-1]) + 50, 3)
        assert asked[c.seek(e, asked)].tolist() == sorted(set(asked.tolist()) & set(v.tolist()))
        assert len(e.skips) == len(partition_cuts(v, c.partition)) - 1


def test_bad_input():
    with pytest.raises(ValueError):
        get("vb").encode([-1])
    with pytest.raises(ValueError):
        get("no such codec")


def test_sorted_members_are_not_sorted_again(monkeypatch):
    from ridsets import model

    def refuse(*_, **__):
        raise AssertionError("sorted members were sorted again")

    v = np.arange(0, 5000, 3)
    with monkeypatch.context() as m:
        m.setattr(np, "unique", refuse)
        m.setattr(np, "sort", refuse)
        assert model.as_set(v).tolist() == v.tolist()
    assert model.as_set([7, 3, 3, 5]).tolist() == [3, 5, 7]
    assert model.as_set([4, 4]).tolist() == [4] and len(model.as_set([])) == 0


def test_blocks_are_packed_together(monkeypatch):
    """quad_bytes and patched make their bytes for all blocks at once: the number of NumPy calls does not grow with the blocks."""
    calls = []
    real = np.cumsum
    monkeypatch.setattr(np, "cumsum", lambda *a, **k: calls.append(1) or real(*a, **k))
    v = np.cumsum(np.where(np.arange(128 * 40) % 13 == 0, 9000, 2))
    for name in ("quad_bytes", "patched"):
        seen = []
        for n in (256, len(v)):
            calls.clear()
            get(name).encode(v[:n])
            seen.append(len(calls))
        assert seen[0] == seen[1], name
