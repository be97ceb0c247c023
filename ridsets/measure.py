"""Cost measures: space, decompression, intersection and union times, skip overhead, work counters."""

from __future__ import annotations

import functools
import time
from collections import Counter
from statistics import median
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets import codecs
from ridsets.kernels import sets
from ridsets.kernels.runs import ramp
from ridsets.model import COST, HEADER_BYTES


def space(segments: DataFrame) -> DataFrame:
    """(codec, list_id, n, bytes): payload and skip pointers, without the fixed header."""
    return segments.groupBy("codec", "list_id").agg(F.sum(F.col("n").cast("long")).alias("n"), F.sum((F.col("bytes_payload") + F.col("bytes_skips")).cast("long")).alias("bytes"))


def space_ratios(segments: DataFrame) -> DataFrame:
    """Bits per member and size against 4-byte ids, headers included, for each codec."""
    x = segments.groupBy("codec").agg(F.sum(F.col("n").cast("long")).alias("n"), F.sum((F.col("bytes_payload") + F.col("bytes_skips") + HEADER_BYTES).cast("long")).alias("bytes"))
    return x.select("codec", "n", "bytes", (8 * F.col("bytes") / F.col("n")).alias("bits_per_int"), (F.col("bytes") / (4 * F.col("n"))).alias("ratio_to_list"))


def skip_overhead(segments: DataFrame) -> DataFrame:
    """Bytes with skip pointers over bytes without, for each codec that has them."""
    x = segments.groupBy("codec").agg(F.sum(F.col("bytes_skips").cast("long")).alias("skips"), F.sum(F.col("bytes_payload").cast("long")).alias("payload"))
    return x.where("skips > 0").select("codec", (1 + F.col("skips") / F.col("payload")).alias("overhead"))


def _timed(f, repeats: int) -> float:
    out = []
    for _ in range(repeats):
        began = time.perf_counter_ns()
        f()
        out.append(time.perf_counter_ns() - began)
    return median(out) / 1e6


def kernel_costs(short: np.ndarray, long: np.ndarray, codec: str, repeats: int = 3, **opts) -> dict[str, float]:
    """Bytes and kernel milliseconds of one codec on a pair of lists, in memory, the load excluded; without repeats, bytes only."""
    c, counters = codecs.get(codec), Counter()
    x, y = c.encode(short, **opts), c.encode(long, **opts)
    if not repeats:
        return {"space_bytes": float(x.space() + y.space())}
    sets.intersect(codec, [x, y], counters)
    return {
        "space_bytes": float(x.space() + y.space()), "decompress_ms": _timed(lambda: c.decode(y), repeats), "and_ms": _timed(lambda: sets.intersect(codec, [x, y]), repeats),
        "or_ms": _timed(lambda: sets.union(codec, [x, y]), repeats), **{k: float(v) for k, v in counters.items()},
    }


def synthetic_costs(spark: SparkSession, grid: list[dict], names: list[str] | None = None, repeats: int = 3) -> DataFrame:
    """Cost rows (see model.COST) over a grid of {law, density, d, ratio, seed, skips}: one task for each point and codec, lists drawn in the task by NumPy. The ratio in config is that of the lists drawn."""
    points = [(c, g["law"], float(g["density"]), int(g["d"]), int(g.get("ratio", 1000)), int(g.get("seed", 42)), bool(g.get("skips", True))) for g in grid for c in names or list(codecs.CODECS)]
    df = spark.createDataFrame(points, "codec string, law string, density double, d long, ratio int, seed int, skips boolean").repartitionByRange(max(1, min(len(points), 64)), "law", "density", "ratio", "skips", "codec")

    def run(batches):
        for batch in batches:
            for p in batch.to_pylist():
                long, short = pair(p["law"], max(1, round(p["density"] * p["d"])), p["d"], p["ratio"], p["seed"])
                cost = kernel_costs(short, long, p["codec"], repeats, skips=p["skips"])
                config = f"d={p['d']};ratio={len(long) / len(short):g};density={p['density']:g};skips={p['skips']}"
                yield pa.RecordBatch.from_pylist([{"codec": p["codec"], "workload": p["law"], "metric": k, "value": v, "config": config} for k, v in cost.items()], schema=_SCHEMA)

    return df.mapInArrow(run, COST)


_SCHEMA = pa.schema([("codec", pa.string()), ("workload", pa.string()), ("metric", pa.string()), ("value", pa.float64()), ("config", pa.string())])


@functools.lru_cache(1)
def pair(law: str, n: int, d: int, ratio: int, seed: int = 42) -> tuple[np.ndarray, np.ndarray]:
    """A list of about n members, and one that is exactly `ratio` times shorter; if n is below half the ratio, n members and one."""
    k = max(1, round(n / ratio))
    return exactly(law, k * ratio if 2 * n >= ratio else n, d, seed), exactly(law, k, d, seed + 7)


def exactly(law: str, n: int, d: int, seed: int) -> np.ndarray:
    """n members: a law with a random count is drawn again until it has them, and cut after them."""
    while len(out := draw(law, n, d, seed)) < n:
        seed += 1000
    return out[:n]


def draw(law: str, n: int, d: int, seed: int = 42, f: float = 8.0) -> np.ndarray:
    """The members that sources.synth generates, on one machine. Uniform members of a domain of more than HASHED_D ids, which are not all hashed here, follow the same law but are others."""
    if law == "uniform":
        if d > HASHED_D:
            rng = np.random.default_rng(seed)
            return _grow(lambda k: rng.integers(0, d, k), n)
        return np.sort(np.argpartition(_unit(seed, np.arange(d)), n - 1)[:n])
    if law == "zipf":
        ids = np.arange(d)
        keys = -np.log(_unit(seed, ids)) * (ids + 1.0)
        return np.sort(np.argpartition(keys, n - 1)[:n])
    return _markov(n / d, d, f, seed)


HASHED_D = 1 << 26


def _markov(density: float, d: int, f: float, seed: int, stretch_bits: int = 20) -> np.ndarray:
    """Alternate runs, stretch by stretch; see synth.markov_list."""
    size, gap = 1 << stretch_bits, f * (1 - density) / density
    runs, out = int(2 * size / (f + gap) * 1.5 + 60), []
    lengths = lambda mean, u: np.maximum(1, np.ceil(np.log(u) / np.log1p(-1.0 / mean))).astype(np.int64) if mean > 1 else np.ones(len(u), np.int64)
    for stretch in range(-(-d // size)):
        first = int(_unit(seed, np.array([stretch]))[0] <= density)
        u = _unit(seed + 1, np.full(runs, stretch), np.arange(runs, dtype=np.int32))
        on = (np.arange(runs) + first) % 2 == 1
        length = np.where(on, lengths(f, u), lengths(gap, u))
        start = np.cumsum(length) - length
        on &= start < size
        count = np.minimum(length[on], size - start[on])
        out.append(np.repeat(start[on] + stretch * size, count) + ramp(count))
    found = np.concatenate(out)
    return found[found < d]


# Primes of the public 64-bit xxHash.
_P1, _P2, _P3, _P4, _P5 = (np.uint64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turned(x: np.ndarray, k: int) -> np.ndarray:
    return (x << np.uint64(k)) | (x >> np.uint64(64 - k))


def _hash64(x: np.ndarray, seed: np.ndarray) -> np.ndarray:
    """xxHash of 4-byte or 8-byte integers, as Spark's xxhash64 has it."""
    v = x.astype(np.int64).view(np.uint64)
    if x.dtype.itemsize == 4:
        h = (seed + _P5 + np.uint64(4)) ^ ((v & np.uint64(2**32 - 1)) * _P1)
        h = _turned(h, 23) * _P2 + _P3
    else:
        h = (seed + _P5 + np.uint64(8)) ^ (_turned(v * _P2, 31) * _P1)
        h = _turned(h, 27) * _P1 + _P4
    h = (h ^ (h >> np.uint64(33))) * _P2
    h = (h ^ (h >> np.uint64(29))) * _P3
    return h ^ (h >> np.uint64(32))


def _unit(seed: int, *columns: np.ndarray) -> np.ndarray:
    """synth's hash in (0, 1] of a seed and some columns."""
    h = _hash64(np.array([seed], np.int32), np.array([42], np.uint64))
    for c in columns:
        h = _hash64(c, h)
    return ((h >> np.uint64(11)).astype(np.float64) + 1) / float(2**53)


def _grow(more, n: int) -> np.ndarray:
    out = np.unique(more(n))
    while len(out) < n:
        out = np.unique(np.concatenate([out, more(n - len(out))]))
    return out


def ranks(cost: DataFrame, metric: str) -> DataFrame:
    """Rank of each codec on a metric in each workload and configuration."""
    from pyspark.sql import Window

    w = Window.partitionBy("workload", "config").orderBy("value", "codec")
    return cost.where(F.col("metric") == metric).select("workload", "config", "codec", "value", F.rank().over(w).alias("rank"))


_LISTS = [c for c in codecs.LISTS if c != "plain_list"]
_RUNS = ["bbc", "wah", "marker_rle", "concise", "tail_oddbit", "varseg", "byte7"]
_SPARSE, _MIDDLE, _DENSE = (0.000466, 0.00466), (0.000466, 0.00466, 0.0466), (0.466,)
_ALL = (*_MIDDLE, *_DENSE)
_ANY = ("uniform", "zipf", "markov")


class Claim(NamedTuple):
    """A published finding: at each point of some laws and densities, the least of the left layouts is at most `factor` times the least of the right ones. `usual`: it is claimed for most points only."""

    text: str
    metric: str
    laws: tuple
    densities: tuple
    left: list
    right: list
    factor: float = 1.0
    usual: bool = False


CLAIMS = [
    # decompression and space
    Claim("lists take less space than bitmaps where these are sparse", "space_bytes", ("uniform",), _MIDDLE, _LISTS, codecs.BITMAPS),
    Claim("lists take less space than bitmaps on runs", "space_bytes", ("markov",), _MIDDLE, _LISTS, codecs.BITMAPS, usual=True),
    Claim("bitmaps take less space than lists where they are dense", "space_bytes", ("uniform",), _DENSE, codecs.BITMAPS, _LISTS),
    Claim("lists take less space on skewed members", "space_bytes", ("zipf",), _ALL, _LISTS, codecs.BITMAPS, usual=True),
    Claim("lists decode faster than bitmaps", "decompress_ms", _ANY, _ALL, _LISTS, codecs.BITMAPS, usual=True),
    Claim("chunk16 is the smallest bitmap", "space_bytes", _ANY, _ALL, ["chunk16"], [c for c in codecs.BITMAPS if c != "chunk16"], usual=True),
    Claim("chunk16 is the quickest bitmap to decode", "decompress_ms", _ANY, _ALL, ["chunk16"], [c for c in codecs.BITMAPS if c != "chunk16"], usual=True),
    Claim("lane_bp128_fixed decodes faster than lane_patched_full", "decompress_ms", _ANY, _ALL, ["lane_bp128_fixed"], ["lane_patched_full"]),
    Claim("lane_bp128_fixed decodes fastest of the lists", "decompress_ms", _ANY, _ALL, ["lane_bp128_fixed"], [c for c in _LISTS if c not in ("lane_bp128_fixed", "lane_patched_full")]),
    Claim("lane_patched_full decodes faster than the other lists but one", "decompress_ms", _ANY, _ALL, ["lane_patched_full"], [c for c in _LISTS if c not in ("lane_bp128_fixed", "lane_patched_full")]),
    Claim("lane_patched_full is smaller than lane_bp128_fixed", "space_bytes", _ANY, _ALL, ["lane_patched_full"], ["lane_bp128_fixed"]),
    Claim("run-length bitmaps exceed plain lists where sparse", "space_bytes", ("uniform",), _SPARSE, ["plain_list"], ["wah"]),
    Claim("chunk16 takes no more space than bitset", "space_bytes", _ANY, _ALL, ["chunk16"], ["bitset"], 1.05),
    Claim("chunk16 decodes faster than bitset where sparse", "decompress_ms", ("uniform",), _SPARSE, ["chunk16"], ["bitset"]),
    Claim("bbc is nearly the smallest run-length bitmap", "space_bytes", _ANY, _ALL, ["bbc"], _RUNS, 1.1, usual=True),
    Claim("byte7 takes more space than bbc", "space_bytes", _ANY, _ALL, ["bbc"], ["byte7"], usual=True),
    Claim("byte7 decodes slower than bbc", "decompress_ms", _ANY, _ALL, ["bbc"], ["byte7"], usual=True),
    Claim("vb decodes faster than patched on skewed members", "decompress_ms", ("zipf",), _ALL, ["vb"], ["patched"]),
    Claim("vb takes more space than patched where dense", "space_bytes", ("uniform",), _DENSE, ["patched"], ["vb"]),
    Claim("patched takes less space than wah", "space_bytes", ("uniform",), _MIDDLE, ["patched"], ["wah"]),
    Claim("patched decodes faster than wah", "decompress_ms", ("uniform",), _ALL, ["patched"], ["wah"], usual=True),
    Claim("word64 is smaller than patched on skewed members", "space_bytes", ("zipf",), _ALL, ["word64"], ["patched"]),
    Claim("word64 decodes faster than patched on skewed members", "decompress_ms", ("zipf",), _ALL, ["word64"], ["patched"]),
    Claim("simple9 decodes slower than patched", "decompress_ms", ("uniform", "markov"), _ALL, ["patched"], ["simple9"], usual=True),
    Claim("simple16 decodes slower than patched", "decompress_ms", ("uniform", "markov"), _ALL, ["patched"], ["simple16"], usual=True),
    Claim("quad_bytes decodes faster than patched", "decompress_ms", ("uniform",), _ALL, ["quad_bytes"], ["patched"]),
    Claim("quad_bytes is larger than patched", "space_bytes", ("uniform",), _ALL, ["patched"], ["quad_bytes"]),
    Claim("pef decodes slower than patched", "decompress_ms", _ANY, _ALL, ["patched"], ["pef"]),
    Claim("lane_patched takes the space of patched", "space_bytes", _ANY, _ALL, ["lane_patched"], ["patched"]),
    Claim("patched takes the space of lane_patched", "space_bytes", _ANY, _ALL, ["patched"], ["lane_patched"]),
    Claim("lane_patched decodes faster than patched", "decompress_ms", _ANY, _ALL, ["lane_patched"], ["patched"]),
    Claim("patched_opt is no larger than patched_split", "space_bytes", _ANY, _ALL, ["patched_opt"], ["patched_split"]),
    # intersection
    Claim("chunk16 intersects fastest of the bitmaps", "and_ms", _ANY, _ALL, ["chunk16"], [c for c in codecs.BITMAPS if c not in ("chunk16", "bitset")]),
    Claim("chunk16 intersects faster than any list layout", "and_ms", _ANY, _ALL, ["chunk16"], _LISTS, usual=True),
    Claim("pef or lane_bp128_fixed intersects fastest of the lists", "and_ms", _ANY, _ALL, ["pef", "lane_bp128_fixed"], [c for c in _LISTS if c not in ("pef", "lane_bp128_fixed")]),
    Claim("pef intersects faster than lane_bp128_fixed unless skewed", "and_ms", ("uniform", "markov"), _ALL, ["pef"], ["lane_bp128_fixed"]),
    Claim("lane_bp128_fixed intersects faster than pef where skewed", "and_ms", ("zipf",), _ALL, ["lane_bp128_fixed"], ["pef"]),
    Claim("wah intersects faster than varseg", "and_ms", _ANY, _ALL, ["wah"], ["varseg"]),
    Claim("varseg is smaller than wah", "space_bytes", _ANY, _ALL, ["varseg"], ["wah"], usual=True),
    Claim("bbc intersects faster than byte7", "and_ms", _ANY, _ALL, ["bbc"], ["byte7"], usual=True),
    Claim("vb intersects faster than patched at some points", "and_ms", _ANY, _ALL, ["vb"], ["patched"], usual=True),
    Claim("lane_patched intersects faster than patched", "and_ms", ("uniform",), _ALL, ["lane_patched"], ["patched"]),
    # union
    Claim("lists unite faster than bitmaps", "or_ms", _ANY, _ALL, _LISTS, codecs.BITMAPS, usual=True),
    Claim("chunk16 unites fastest of the bitmaps", "or_ms", _ANY, _ALL, ["chunk16"], [c for c in codecs.BITMAPS if c != "chunk16"], usual=True),
    Claim("lane_bp128_fixed or lane_patched_full unites fastest of the lists", "or_ms", _ANY, _ALL, ["lane_bp128_fixed", "lane_patched_full"], [c for c in _LISTS if c not in ("lane_bp128_fixed", "lane_patched_full")]),
    Claim("these unite faster than chunk16", "or_ms", _ANY, _ALL, ["lane_bp128_fixed", "lane_patched_full"], ["chunk16"], usual=True),
    *(Claim(f"{name} does not exceed the plain list", "space_bytes", _ANY, _ALL, [name], ["plain_list"]) for name in _LISTS),
]

#: The same on workloads: text, measure, workload, left and right layouts.
_OTHERS = [c for c in codecs.CODECS if c not in ("bitset", "plain_list", "chunk16")]
WORKLOAD_CLAIMS = [
    *((f"chunk16 or bitset answers {w} fastest", "query_ms", w, ["chunk16", "bitset"], [*_OTHERS, "plain_list"]) for w in ("ssb_q11", "ssb_q21", "ssb_q41")),
    ("lane_bp128_fixed or lane_patched_full answers the sparse query faster than chunk16", "query_ms", "ssb_q34", ["lane_bp128_fixed", "lane_patched_full"], ["chunk16"]),
    ("chunk16 answers the dense conjunction faster than all, the plain list too", "query_ms", "tpch_q6", ["chunk16"], [*_OTHERS, "plain_list"]),
    ("chunk16 answers the sparse tree faster than other compressed layouts", "query_ms", "tpch_q12", ["chunk16"], _OTHERS),
    ("chunk16 takes more space than lists on the sparse tree", "bytes", "tpch_q12", _LISTS, ["chunk16"]),
    *((f"lane_patched_full is the smallest of the quick layouts on {w}", "bytes", w, ["lane_patched_full"], ["lane_bp128_fixed", "chunk16", "bitset"]) for w in ("ssb_q21", "ssb_q34", "tpch_q12", "web")),
    *((f"lists take less space on {w}", "bytes", w, _LISTS, codecs.BITMAPS) for w in ("ssb_q34", "tpch_q12", "web", "pages")),
    *((f"chunk16 intersects the query log fastest on {w}", "query_ms", w, ["chunk16"], [*_OTHERS, "plain_list"]) for w in ("web", "pages")),
    *((f"lane_bp128_fixed or lane_patched_full intersects the log fastest of the lists on {w}", "query_ms", w, ["lane_bp128_fixed", "lane_patched_full"], [c for c in _LISTS if c not in ("lane_bp128_fixed", "lane_patched_full")]) for w in ("web", "pages")),
    *((f"lists unite the query log faster than bitmaps on {w}", "union_ms", w, _LISTS, codecs.BITMAPS) for w in ("web", "pages")),
    *((f"lane_bp128_fixed or lane_patched_full unites the log fastest of the lists on {w}", "union_ms", w, ["lane_bp128_fixed", "lane_patched_full"], [c for c in _LISTS if c not in ("lane_bp128_fixed", "lane_patched_full")]) for w in ("web", "pages")),
]


def _compared(specs: DataFrame, cost: DataFrame, on: list[str]) -> DataFrame:
    """The least value of the left and of the right layouts of each spec (with arrays left and right), and whether the claim holds."""
    sides = None
    for side in ("left", "right"):
        x = specs.select("claim", *on, F.explode(side).alias("codec")).join(cost, [*on, "codec"]).groupBy("claim", *on).agg(F.min_by("codec", F.struct("value", "codec")).alias(f"{side}_codec"), F.min("value").alias(f"{side}_value"))
        sides = x if sides is None else sides.join(x, ["claim", *on])
    both = specs.drop("left", "right").join(sides, ["claim", *on])
    return both.withColumn("holds", F.col("left_value") <= F.col("factor") * F.col("right_value"))


def claims(spark: SparkSession, d: int = 1 << 20, repeats: int = 3) -> DataFrame:
    """(claim, metric, workload, density, usual, factor, left_codec, left_value, right_codec, right_value, holds) at every point of every claim, measured here over lists of domain d. Space claims are exact; times are of this machine and these kernels."""
    points = [(c.text, c.metric, law, p, c.usual, c.factor, c.left, c.right) for c in CLAIMS for law in c.laws for p in c.densities]
    specs = spark.createDataFrame(points, "claim string, metric string, workload string, density double, usual boolean, factor double, left array<string>, right array<string>")
    cost = synthetic_costs(spark, [{"law": law, "density": p, "d": d} for law in _ANY for p in _ALL], None, repeats)
    cost = cost.select("codec", "workload", "metric", "value", F.regexp_extract("config", "density=([^;]+)", 1).cast("double").alias("density")).persist()
    return _compared(specs if repeats else specs.where("metric = 'space_bytes'"), cost, ["metric", "workload", "density"])


def workload_claims(spark: SparkSession, cost: DataFrame) -> DataFrame:
    """The same for a table of costs by workload: codec, workload, metric, value."""
    specs = spark.createDataFrame([(t, m, w, 1.0, a, b) for t, m, w, a, b in WORKLOAD_CLAIMS], "claim string, metric string, workload string, factor double, left array<string>, right array<string>")
    return _compared(specs, cost.select("codec", "workload", "metric", "value"), ["metric", "workload"])
