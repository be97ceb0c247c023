"""Sizes of layouts against SQL over gaps and islands, and against plain loops where SQL is no match."""

import numpy as np
import pytest

from ridsets.codecs import CODECS
from ridsets.size_sql import size_sql
from test_codecs import EDGES

LOOPS = ("patched", "patched_split", "patched_opt", "lane_patched", "simple9", "simple16", "word64")


def bytes_of(codec: str, v: np.ndarray) -> int:
    e = CODECS[codec].encode(v)
    return len(e.payload) + 8 * len(e.skips)


@pytest.fixture(scope="module")
def members():
    import duckdb

    rng = np.random.default_rng(11)
    sets = {k: np.unique(np.array(list(v), dtype=np.int64)) for k, v in EDGES.items()}
    sets |= {f"random {d}": np.flatnonzero(rng.random(30000) < d) for d in (0.001, 0.02, 0.3, 0.9, 0.995)}
    sets = {k: v for k, v in sets.items() if len(v) and v[-1] < 2**22}
    con = duckdb.connect()
    rows = [(k, x) for k, v in sets.items() for x in v.tolist()]
    con.register("frame", __import__("pandas").DataFrame(rows, columns=["list_id", "rid"]))
    con.execute("create table members as select * from frame")
    return con, sets


@pytest.mark.parametrize("codec", [c for c in CODECS if c not in LOOPS])
def test_size_by_sql(members, codec):
    con, sets = members
    got = dict(con.execute(f"select list_id, bytes from ({size_sql(codec, 'p AS (SELECT * FROM members)')})").fetchall())
    want = {k: bytes_of(codec, v) for k, v in sets.items()}
    assert {k: (int(got[k]), want[k]) for k in want if int(got[k]) != want[k]} == {}


# How many values of how many bits a word holds, in order of preference.
WORDS = {
    "simple9": (28, [[(28, 1)], [(14, 2)], [(9, 3)], [(7, 4)], [(5, 5)], [(4, 7)], [(3, 9)], [(2, 14)], [(1, 28)]]),
    "simple16": (
        28,
        [
            [(28, 1)], [(7, 2), (14, 1)], [(7, 1), (7, 2), (7, 1)], [(14, 1), (7, 2)], [(14, 2)], [(1, 4), (8, 3)], [(1, 3), (4, 4), (3, 3)], [(7, 4)], [(4, 5), (2, 4)], [(2, 4), (4, 5)], [(3, 6), (2, 5)],
            [(2, 5), (3, 6)], [(4, 7)], [(1, 10), (2, 9)], [(2, 14)], [(1, 28)],
        ],
    ),
    "word64": (60, [[(60, 1)], [(30, 2)], [(20, 3)], [(15, 4)], [(12, 5)], [(10, 6)], [(8, 7)], [(7, 8)], [(6, 10)], [(5, 12)], [(4, 15)], [(3, 20)], [(2, 30)], [(1, 60)]]),
}


def words_for(values: list[int], name: str) -> int:
    """Each word takes the layout that holds the most of what comes, a rest shorter than the layout included."""
    layouts = [[b for n, b in layout for _ in range(n)] for layout in WORDS[name][1]]
    used = at = 0
    while at < len(values):
        rest = values[at : at + 60]
        at += max(min(len(layout), len(rest)) for layout in layouts if all(x >> b == 0 for x, b in zip(rest, layout, strict=False)))
        used += 1
    return used


def block_bytes(codec: str, gaps: list[int]) -> int:
    """One block, with its skip pointer."""
    if codec in WORDS:
        if max(gaps).bit_length() > WORDS[codec][0]:
            return 8 + 1 + 4 * len(gaps)
        return 8 + 1 + (8 if codec == "word64" else 4) * words_for(gaps, codec)
    row = gaps + [0] * (128 - len(gaps))
    regular = sorted(row)[115].bit_length()  # nine tenths of 128, rounded up, fit
    if codec in ("patched", "lane_patched"):
        b, count, last = max(1, regular), 0, None
        for i, x in enumerate(row):
            if x >> b or (last is not None and i - last == 1 << b and any(y >> b for y in row[i:])):
                count, last = count + 1, i
        return 8 + 4 + 16 * b + 4 * count
    sizes = []
    most = max(row).bit_length()
    for b in range(most, -1, -1):
        over = [i for i, x in enumerate(row) if x >> b]
        if most - b <= 28:
            sizes.append((16 * b + 4 * words_for([i - j for i, j in zip(over, [-1, *over], strict=False)], "simple16") + 4 * words_for([row[i] >> b for i in over], "simple16"), b))
    if codec == "patched_opt":
        return 8 + 4 + min(sizes)[0]
    b = max(regular, most - 28)
    return 8 + 4 + next(s for s, c in sizes if c == b)


@pytest.mark.parametrize("codec", LOOPS)
def test_size_by_loops(members, codec):
    _, sets = members
    for label, v in sets.items():
        gaps = np.diff(v[:40_000], prepend=0).tolist()
        want = sum(block_bytes(codec, gaps[i : i + 128]) for i in range(0, len(gaps), 128))
        assert bytes_of(codec, v[:40_000]) == want, label
