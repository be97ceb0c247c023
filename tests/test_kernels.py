"""Intersections, unions and expressions against Python sets."""

from collections import Counter

import numpy as np
import pytest

from ridsets.codecs import CODECS, VARIANTS, get
from ridsets.kernels import sets
from ridsets.plans.advisor import recommend
from ridsets.plans.algebra import And, Leaf, Or, evaluate, normalise, parse

_rng = np.random.default_rng(1)
SETS = {
    "random": np.unique(_rng.integers(0, 200000, 3000)), "dense": np.flatnonzero(_rng.random(60000) < 0.4), "sparse": np.unique(_rng.integers(0, 2**19, 200)),
    "runs": np.concatenate([np.arange(k * 3000, k * 3000 + 900) for k in range(30)]), "full": np.flatnonzero(_rng.random(50000) < 0.97), "none": np.zeros(0, np.int64),
}


@pytest.mark.parametrize("name", [*CODECS, *VARIANTS])
def test_and_or(name):
    encoded = {k: get(name).encode(v) for k, v in SETS.items()}
    for a in SETS:
        for b in SETS:
            for more in ((), ("runs",)):
                picked = (a, b, *more)
                truth = [set(SETS[k].tolist()) for k in picked]
                e = [encoded[k] for k in picked]
                assert sets.intersect(name, e).tolist() == sorted(set.intersection(*truth))
                assert sets.union(name, e).tolist() == sorted(set.union(*truth))


@pytest.mark.parametrize("name", ["vb", "pef", "lane_bp128_fixed", "chunk16", "wah", "bitset", "varseg"])
def test_expression(name):
    of = {k: (name, CODECS[name].encode(v)) for k, v in SETS.items()}
    truth = {k: set(v.tolist()) for k, v in SETS.items()}
    x = parse("(random | sparse) & (runs | dense) & full")
    assert evaluate(x, of).tolist() == sorted((truth["random"] | truth["sparse"]) & (truth["runs"] | truth["dense"]) & truth["full"])
    assert evaluate(And(Leaf("random"), Leaf("absent")), of).tolist() == []
    assert evaluate(Or(Leaf("random"), Leaf("absent")), of).tolist() == SETS["random"].tolist()


def test_mixed_codecs():
    of = {"a": ("wah", CODECS["wah"].encode(SETS["random"])), "b": ("vb", CODECS["vb"].encode(SETS["dense"]))}
    assert evaluate(And(Leaf("a"), Leaf("b")), of).tolist() == sorted(set(SETS["random"].tolist()) & set(SETS["dense"].tolist()))


def test_skips_save_blocks():
    few, many = np.arange(0, 60000, 20000), np.arange(0, 60000, 2)
    on, off = Counter(), Counter()
    c = CODECS["vb"]
    a = sets.intersect("vb", [c.encode(few), c.encode(many)], on)
    b = sets.intersect("vb", [c.encode(few, skips=False), c.encode(many, skips=False)], off)
    assert a.tolist() == b.tolist() and on["blocks_decoded"] < off["blocks_decoded"] / 10


def test_chunk_counters():
    """Only bodies of common chunks are read, counted as brute force counts them."""
    rng, c = np.random.default_rng(2), CODECS["chunk16"]
    for k in (3, 200, 40_000):
        a, b = np.unique(rng.integers(0, 2**26, k)), np.unique(rng.integers(0, 2**26, 60_000))
        seen: Counter = Counter()
        assert sets.intersect("chunk16", [c.encode(a), c.encode(b)], seen).tolist() == sorted(set(a.tolist()) & set(b.tolist()))
        x, y = {v >> 16 for v in a.tolist()}, {v >> 16 for v in b.tolist()}
        assert seen["chunks_read"] == 2 * len(x & y) and seen["chunks_skipped"] == len(x) + len(y) - 2 * len(x & y)


def test_far_chunks_cost_less_than_decoding():
    """At a size ratio of 1000 an intersection of chunks is quicker than decoding the longer list."""
    from ridsets import measure

    cost = measure.kernel_costs(measure.draw("uniform", 1000, 2**31 - 1, 7), measure.draw("uniform", 1_000_000, 2**31 - 1), "chunk16", 7)
    assert cost["and_ms"] < cost["decompress_ms"]


def test_realignment_keeps_runs(monkeypatch):
    """Bitmaps of different segment lengths meet on the run form: no list is expanded before the answer."""
    from ridsets.kernels import runs

    c = CODECS["varseg"]
    sparse, dense = np.arange(0, 2**20, 4096), np.flatnonzero(np.random.default_rng(3).random(2**16) < 0.4)
    a, b = c.encode(sparse), c.encode(dense)
    assert c.segment_length(a) != c.segment_length(b)
    for width in (28, 14, 7):
        x = runs.from_values(dense, 28)
        assert runs.to_values(runs.narrowed(x, width)).tolist() == dense.tolist()
    monkeypatch.setattr(runs, "from_values", None)
    assert sets.intersect("varseg", [a, b], merge_ratio=10**9).tolist() == sorted(set(sparse.tolist()) & set(dense.tolist()))
    assert sets.union("varseg", [a, b]).tolist() == sorted(set(sparse.tolist()) | set(dense.tolist()))


@pytest.mark.parametrize("name", ["bbc", "wah", "marker_rle", "concise", "tail_oddbit", "varseg", "byte7"])
def test_runs_are_probed(name):
    """A short list against long ones with fills of both kinds and an incomplete last group: as on the run form, and as sets."""
    rng, c = np.random.default_rng(8), CODECS[name]
    for long in (np.concatenate([np.arange(1000, 9000), rng.integers(20_000, 300_000, 20_000), np.arange(400_000, 400_100)]), np.arange(5, 50_000), rng.integers(0, 10**6, 30_000)):
        long = np.unique(long)
        short = np.unique(np.concatenate([rng.integers(0, 10**6, 300), rng.choice(long, 100), long[-3:], [long[-1] + 1, long[-1] + 40]]))
        a, b = c.encode(short), c.encode(long)
        want = sorted(set(short.tolist()) & set(long.tolist()))
        assert sets.intersect(name, [a, b]).tolist() == want == sets.intersect(name, [a, b], merge_ratio=10**9).tolist()
        assert c.probe(b, short).tolist() == want


def test_chain():
    from ridsets.kernels.runs import chain

    rng = np.random.default_rng(6)
    for n in (0, 1, 2, 77, 1000):
        step = np.arange(n) + rng.integers(1, 9, n)
        want, at = [], 0
        while at < n:
            want.append(at)
            at = int(step[at])
        assert chain(step).tolist() == want


def test_algebra():
    assert normalise(And(Leaf("a"), And(Leaf("b"), Leaf("a")))) == And(Leaf("a"), Leaf("b"))
    assert parse("a & (b)") == And(Leaf("a"), Leaf("b")) and parse("k=1 | k=2") == Or(Leaf("k=1"), Leaf("k=2"))
    for bad in ("a &", "(a", "a b)", "&a"):
        with pytest.raises(ValueError):
            parse(bad)


def test_advice_from_a_published_table():
    from ridsets.plans.advisor import from_tables, published

    text = "# Figures\n\nUnion\n\n| codec | uniform 1M | uniform 1B |\n|---|---|---|\n| `chunk16` | 4.5 | 1,300.0 |\n| `lane_bp128_fixed` | 1.5 | 1,400 |\n| `wah` | 1.0 | - |\n\nOther\n\n| a | b |\n|---|---|\n| x | 1 |\n"
    rows = published(text)
    assert rows[0] == ("Union", "uniform", 10**6, "chunk16", 4.5) and len(rows) == 5
    assert from_tables(rows, "Union", "uniform", 2 * 10**6) == "lane_bp128_fixed" and from_tables(rows, "Union", "uniform", 10**8) == "chunk16"
    with pytest.raises(ValueError):
        from_tables(rows, "Union", "zipf", 10)


def test_advice():
    assert recommend(10, 1000) == "lane_patched_full" and recommend(500, 1000) == "chunk16"
    assert recommend(500, 1000, "zipf") == "lane_patched_full" and recommend(1, 9, workload="union") == "lane_bp128_fixed" and recommend(1, 9, workload="star") == "chunk16"
    assert recommend(500, 1000, rule="runs", mean_run=100) == "wah" and recommend(1, 2, rule="measured", measured={"vb": 2.0, "pef": 1.0}) == "pef"
