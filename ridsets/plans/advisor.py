"""Which layout for which list and work."""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

COMPETITIVE = ("chunk16", "lane_patched_full", "lane_bp128_fixed")
DENSE = 0.2
_BY_WORK = {
    "decompression": "lane_bp128_fixed", "union": "lane_bp128_fixed", "range": "lane_bp128_fixed", "disjunctive": "lane_bp128_fixed",
    "intersection": "chunk16", "conjunctive": "chunk16", "star": "chunk16", "topk": "chunk16",
}


def recommend(n: int, d: int, distribution: str = "uniform", workload: str = "space", rule: str = "printed", mean_run: float | None = None, measured: dict[str, float] | None = None) -> str:
    """A layout by the published decision rules. Space: lists, but bitmaps at a density of DENSE or more unless the values are skewed.

    rule 'measured': the layout of least cost in `measured` (codec to cost), which must be given. A long mean run on a sorted column makes a run-length
    layout the smallest whatever the density, a case the published laws do not cover: with rule 'runs' it is recommended from 31 on.
    """
    if rule == "measured":
        if not measured:
            raise ValueError("the rule 'measured' needs costs")
        return min(measured, key=lambda k: (measured[k], k))
    if rule == "runs" and workload == "space" and mean_run is not None and mean_run >= 31:
        return "wah"
    if workload == "space":
        return "chunk16" if distribution in ("uniform", "markov") and n >= DENSE * d else "lane_patched_full"
    return _BY_WORK[workload]


def published(text: str) -> list[tuple[str, str, int, str, float]]:
    """(table, law, members, layout, value) of the tables of milliseconds in a Markdown document whose columns are 'law size' and whose rows are layouts; a size is a number with M or B behind it,
    and a table is known by the last line of text before it."""
    out, table, heads = [], "", []
    for line in text.splitlines():
        if not line.startswith("|"):
            table, heads = line.strip("# ") or table, []
        cells = [c.strip(" `") for c in line.strip().strip("|").split("|")] if line.startswith("|") else []
        if cells and not heads:
            heads = cells
        elif cells and _SIZE.search(" ".join(heads)):
            for head, cell in zip(heads[1:], cells[1:], strict=False):
                at = _SIZE.search(head)
                if at and re.fullmatch(r"[\d.,]+", cell):
                    out.append((table, at.group(1).lower(), int(at.group(2)) * {"M": 10**6, "B": 10**9}[at.group(3)], cells[0], float(cell.replace(",", ""))))
    return out


_SIZE = re.compile(r"([a-z]+) (\d+)([MB])\b", re.IGNORECASE)


def from_tables(rows: list[tuple[str, str, int, str, float]], table: str, law: str, n: int, layouts: tuple[str, ...] = COMPETITIVE) -> str:
    """The quickest of some layouts by a published table (see `published`), at the size nearest to n in proportion."""
    mine = [r for r in rows if table in r[0] and r[1] == law and r[3] in layouts]
    if not mine:
        raise ValueError(f"no figures for {law} in {table!r}")
    size = min({r[2] for r in mine}, key=lambda x: abs(np.log(x / n)))
    return min((r[4], r[3]) for r in mine if r[2] == size)[1]


def recommend_column(n: Column, d: Column, distribution: str = "uniform", workload: str = "space") -> Column:
    """The printed rules as an expression over a catalog."""
    if workload != "space" or distribution not in ("uniform", "markov"):
        return F.lit(recommend(1, 1, distribution, workload) if workload != "space" else "lane_patched_full")
    return F.when(n >= F.lit(DENSE) * d, F.lit("chunk16")).otherwise(F.lit("lane_patched_full"))


def pick_segment(local: np.ndarray, tiny: int = 128) -> str:
    """A layout for one (list, segment): tiny lists plain, long runs run-length coded, else by density."""
    n = len(local)
    if n <= tiny:
        return "plain_list"
    mean_run = n / (1 + np.count_nonzero(np.diff(local) != 1))
    return recommend(n, int(local[-1]) + 1, rule="runs", mean_run=mean_run)
