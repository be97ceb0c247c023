"""DuckDB SQL for the sizes of layouts: payload and skip pointers of each list, from gaps or from islands of groups, without an encoder.

`p` is a common table expression named p with (list_id, rid), rid below 2**31 and once in a list. The layouts that fill words greedily, and patching with its forced exceptions, are no expressions; tests
hold them to plain loops.
"""

from __future__ import annotations


def bit_length(x: str) -> str:
    return f"CASE WHEN {x} <= 0 THEN 0 ELSE floor(log2({x}))::BIGINT + 1 END"


def gaps(p: str) -> str:
    """CTEs p and g: members with position, gap and block."""
    return f"{p}, g AS (SELECT list_id, rid, pos, rid - coalesce(prev, 0) AS gap, pos // 128 AS block FROM (SELECT list_id, rid, row_number() OVER w - 1 AS pos, lag(rid) OVER w AS prev FROM p WINDOW w AS (PARTITION BY list_id ORDER BY rid)))"


def islands(p: str, width: int, tag: str = "") -> str:
    """CTEs p and c: non-empty groups with the empty groups before them, whether they are full, and whether they go on with a full one."""
    return (
        f"{p}, a{tag} AS (SELECT list_id, rid // {width} AS grp, count(*) AS m, max(rid) AS hi, bit_or(1::BIGINT << ({width - 1} - rid % {width})::INT) AS bits FROM p GROUP BY ALL), "
        f"b{tag} AS (SELECT list_id, grp, m, hi, bits, grp - coalesce(lag(grp) OVER w, -1) - 1 AS gap, coalesce(lag(m) OVER w, 0) AS pm FROM a{tag} WINDOW w AS (PARTITION BY list_id ORDER BY grp)), "
        f"c{tag} AS (SELECT *, (m = {width}) AS ones, (m = {width} AND pm = {width} AND gap = 0) AS joined FROM b{tag})"
    )


def _odd(p: str, merged: str) -> str:
    """31-bit groups, where one literal goes into a fill beside it."""
    return (
        f"WITH {islands(p, 31)}, d AS (SELECT *, lead(gap) OVER w AS ngap, lead(ones) OVER w AS nones, grp = max(grp) OVER (PARTITION BY list_id) AS final FROM c WINDOW w AS (PARTITION BY list_id ORDER BY grp)) "
        f"SELECT list_id, 4 * (count(*) FILTER (NOT joined) + count(*) FILTER (gap > 0) - count(*) FILTER (NOT ones AND ({merged}))) AS bytes FROM d GROUP BY list_id"
    )


def _fills(width: int, tag: str = "") -> str:
    """Lengths of all fills."""
    return (
        f"SELECT list_id, gap AS k FROM c{tag} WHERE gap > 0 UNION ALL "
        f"SELECT list_id, count(*) AS k FROM (SELECT list_id, ones, sum(CASE WHEN joined THEN 0 ELSE 1 END) OVER (PARTITION BY list_id ORDER BY grp) AS run FROM c{tag}) WHERE ones GROUP BY list_id, run"
    )


def _varseg(p: str) -> str:
    parts, sizes = p, []
    for s, per in ((7, 4), (14, 2), (28, 1)):
        parts = islands(parts, s, f"_{s}")
        parts += f", f_{s} AS (SELECT list_id, sum(ceil(k / {2 ** (s - 1) - 1}.0))::BIGINT AS fills FROM ({_fills(s, f'_{s}')}) GROUP BY list_id)"
        sizes.append(f"SELECT list_id, 1 + 4 * ceil((count(*) FILTER (NOT ones) + coalesce(any_value(fills), 0)) / {per}.0)::BIGINT AS bytes FROM c_{s} LEFT JOIN f_{s} USING (list_id) GROUP BY list_id")
    return f"WITH {parts} SELECT list_id, min(bytes) AS bytes FROM ({' UNION ALL '.join(sizes)}) GROUP BY list_id"


def _units(p: str, width: int) -> str:
    """CTEs up to v: a unit is a fill of k groups of a kind, or nothing at the start (k = 0), and the q literals behind it, of which the first is x at group `place`."""
    return (
        f"WITH {islands(p, width)}, o AS (SELECT *, sum(CASE WHEN gap > 0 OR (ones AND NOT joined) OR first THEN 1 ELSE 0 END) OVER (PARTITION BY list_id ORDER BY grp) AS unit "
        "FROM (SELECT *, row_number() OVER (PARTITION BY list_id ORDER BY grp) = 1 AS first FROM c)), "
        "u AS (SELECT list_id, unit, max(gap) AS zeros, count(*) FILTER (ones) AS ones, count(*) FILTER (NOT ones) AS q, arg_min(bits, grp) FILTER (NOT ones) AS x, min(grp) FILTER (NOT ones) AS place FROM o GROUP BY ALL), "
        # Zeros before a run of ones are a unit without literals.
        "v AS (SELECT list_id, zeros AS k, 0 AS kind, 0 AS q, NULL AS x, NULL AS place FROM u WHERE zeros > 0 AND ones > 0 UNION ALL "
        "SELECT list_id, CASE WHEN ones > 0 THEN ones ELSE zeros END AS k, (ones > 0)::INT AS kind, q, x, place FROM u)"
    )


def _bbc(p: str) -> str:
    head = "CASE WHEN k <= 3 THEN 1 ELSE 1 + ceil((floor(log2(k)) + 1) / 7)::BIGINT END"
    return (
        f"{_units(p, 8)}, n AS (SELECT list_id, max(rid) + 1 AS len FROM p GROUP BY list_id), "
        "w AS (SELECT v.*, coalesce(q > 0 AND k > 0 AND NOT (place = n.len // 8 AND n.len % 8 <> 0) AND bit_count(x) = (CASE WHEN kind = 1 THEN 7 ELSE 1 END), false) AS odd FROM v JOIN n USING (list_id)) "
        f"SELECT list_id, sum({head} + CASE WHEN odd THEN (q - 1) + ceil((q - 1) / 15.0)::BIGINT ELSE q + ceil(greatest(q - 15, 0) / 15.0)::BIGINT END)::BIGINT AS bytes FROM w GROUP BY list_id"
    )


def size_sql(codec: str, p: str) -> str | None:
    """(list_id, bytes), or nothing for a layout that is no expression."""
    blocks = f"WITH {gaps(p)}, b AS (SELECT list_id, block, max(gap) AS gap, max(rid) - min(rid) AS reach, count(*) AS n FROM g GROUP BY ALL)"
    if codec == "plain_list":
        return f"WITH {p} SELECT list_id, 4 * count(*) AS bytes FROM p GROUP BY list_id"
    if codec == "bitset":
        return f"WITH {p} SELECT list_id, (max(rid) + 8) // 8 AS bytes FROM p GROUP BY list_id"
    if codec == "wah":
        return f"WITH {islands(p, 31)} SELECT list_id, 4 * (count(*) FILTER (NOT joined) + count(*) FILTER (gap > 0)) AS bytes FROM c GROUP BY list_id"
    if codec == "concise":
        return _odd(p, "ngap > 0 AND m = 1 OR ngap = 0 AND nones AND m = 30")
    if codec == "tail_oddbit":
        return _odd(p, "(NOT final OR (hi + 1) % 31 = 0) AND (gap > 0 AND m = 1 OR gap = 0 AND pm = 31 AND m = 30)")
    if codec == "marker_rle":
        return f"{_units(p, 32)} SELECT list_id, sum(4 * (greatest(0, ceil(k / 65535.0) - 1) + greatest(1, ceil(q / 32767.0)) + q))::BIGINT AS bytes FROM v GROUP BY list_id"
    if codec == "byte7":
        return (
            f"WITH {islands(p, 7)}, f AS (SELECT list_id, sum(2 * (k // 4093) + CASE WHEN k % 4093 = 0 THEN 0 WHEN k % 4093 <= 63 THEN 1 ELSE 2 END) AS fill FROM ({_fills(7)}) GROUP BY list_id) "
            "SELECT list_id, (count(*) FILTER (NOT ones) + coalesce(any_value(fill), 0))::BIGINT AS bytes FROM c LEFT JOIN f USING (list_id) GROUP BY list_id"
        )
    if codec == "bbc":
        return _bbc(p)
    if codec == "varseg":
        return _varseg(p)
    if codec == "chunk16":
        return f"WITH {p}, c AS (SELECT list_id, rid // 65536 AS k, count(*) AS n FROM p GROUP BY ALL) SELECT list_id, (4 + sum(8 + CASE WHEN n > 4096 THEN 8192 ELSE 2 * n END))::BIGINT AS bytes FROM c GROUP BY list_id"
    if codec == "vb":
        return f"WITH {gaps(p)} SELECT list_id, (sum(1 + (gap >= 128)::INT + (gap >= 16384)::INT + (gap >= 2097152)::INT + (gap >= 268435456)::INT) + 8 * count(DISTINCT block))::BIGINT AS bytes FROM g GROUP BY list_id"
    if codec == "quad_bytes":
        return f"WITH {gaps(p)}, b AS (SELECT list_id, block, sum(1 + (gap >= 256)::INT + (gap >= 65536)::INT + (gap >= 16777216)::INT) + (count(*) + 3) // 4 + 8 AS x FROM g GROUP BY ALL) SELECT list_id, sum(x)::BIGINT AS bytes FROM b GROUP BY list_id"
    if codec in ("patched_full", "lane_patched_full"):
        return f"{blocks} SELECT list_id, sum(9 + 16 * ({bit_length('gap')}))::BIGINT AS bytes FROM b GROUP BY list_id"
    if codec == "lane_bp128":
        return f"{blocks} SELECT list_id, (sum(8 + 16 * ({bit_length('gap')})) + 16 * ceil(count(*) / 16.0))::BIGINT AS bytes FROM b GROUP BY list_id"
    if codec == "lane_bp128_fixed":
        return f"{blocks} SELECT list_id, sum(9 + 16 * ({bit_length('reach')}))::BIGINT AS bytes FROM b GROUP BY list_id"
    if codec == "pef":
        return f"{blocks}, e AS (SELECT *, greatest(0, ({bit_length('(reach // n)')}) - 1)::INT AS low FROM b) SELECT list_id, sum(12 + (n * low + 7) // 8 + (n + (reach >> low) + 7) // 8)::BIGINT AS bytes FROM e GROUP BY list_id"
    return None
