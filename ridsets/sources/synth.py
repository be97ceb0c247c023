"""Generated sets: uniform, zipf and markov members of a domain. The same seed gives the same set under any partitioning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

DENSITIES = (4.66e-4, 4.66e-3, 4.66e-2, 0.466)
LAWS = ("uniform", "zipf", "markov")


def _unit(*parts) -> Column:
    """A hash in (0, 1]."""
    return (F.shiftrightunsigned(F.xxhash64(*parts), 11) + 1) / F.lit(float(2**53))


def uniform_list(spark: SparkSession, n: int, d: int, seed: int = 42) -> DataFrame:
    """n distinct members of [0, d): the n least hashes, found behind a threshold that leaves a few more."""
    loose = min(1.0, n / d + 8 * (n**0.5 + 1) / d)
    x = spark.range(d).select(F.col("id").alias("rid"), _unit(F.lit(seed), F.col("id")).alias("u")).where(F.col("u") <= loose)
    return x.orderBy("u", "rid").limit(n).select("rid")


def zipf_list(spark: SparkSession, n: int, d: int, f: float = 1.0, seed: int = 42) -> DataFrame:
    """n members of [0, d) drawn without replacement with weights rank**-f: the n least exponential keys. Member k has rank k + 1."""
    key = -F.log(_unit(F.lit(seed), F.col("id"))) * F.pow(F.col("id") + 1.0, F.lit(float(f)))
    return spark.range(d).select(F.col("id").alias("rid"), key.alias("key")).orderBy("key", "rid").limit(n).select("rid")


def _stretches(x: DataFrame, density: float, f: float, seed: int, size: int) -> DataFrame:
    """rid of the members in some stretches."""
    gap = f * (1 - density) / density
    runs = int(2 * size / (f + gap) * 1.5 + 60)
    geometric = lambda mean, u: F.greatest(F.lit(1), F.ceil(F.log(u) / F.lit(_log1p(-1.0 / max(mean, 1.0 + 1e-9))))) if mean > 1 else F.lit(1).cast("long")
    x = x.select("stretch", (_unit(F.lit(seed), F.col("stretch")) <= density).cast("int").alias("first"))
    x = x.select("stretch", "first", F.explode(F.sequence(F.lit(0), F.lit(runs - 1))).alias("nth"))
    u = _unit(F.lit(seed + 1), F.col("stretch"), F.col("nth"))
    on = (F.col("nth") + F.col("first")) % 2 == 1
    x = x.select("stretch", "nth", on.alias("on"), F.when(on, geometric(f, u)).otherwise(geometric(gap, u)).alias("length"))
    w = Window.partitionBy("stretch").orderBy("nth").rowsBetween(Window.unboundedPreceding, -1)
    x = x.withColumn("start", F.coalesce(F.sum("length").over(w), F.lit(0))).where(F.col("on") & (F.col("start") < size))
    end = F.least(F.col("start") + F.col("length"), F.lit(size))
    x = x.select("stretch", F.explode(F.sequence(F.col("start"), end - 1)).alias("local"))
    return x.select((F.col("stretch") * size + F.col("local")).alias("rid"))


def markov_list(spark: SparkSession, density: float, d: int, f: float = 8.0, seed: int = 42, stretch_bits: int = 20) -> DataFrame:
    """Two-state chain: runs of members of mean length f, of gaps of mean length f (1 - density) / density.

    Every stretch of 2**stretch_bits ids starts anew, in a state drawn by the density; run lengths are geometric draws, and a running sum inside the stretch places
    them, so stretches are independent tasks.
    """
    size = 1 << stretch_bits
    return _stretches(spark.range(-(-d // size)).withColumnRenamed("id", "stretch"), density, f, seed, size).where(F.col("rid") < d)


def _log1p(x: float) -> float:
    import math

    return math.log1p(x)


def generate(spark: SparkSession, law: str, n: int, d: int, seed: int = 42) -> DataFrame:
    if law == "uniform":
        return uniform_list(spark, n, d, seed)
    if law == "zipf":
        return zipf_list(spark, n, d, seed=seed)
    if law == "markov":
        return markov_list(spark, n / d, d, seed=seed)
    raise ValueError(f"unknown law {law!r}")


def drawn(ids: DataFrame, law: str, density: float, seed: int = 42, f: float = 8.0, stretch_bits: int = 20) -> DataFrame:
    """rid of the members that a law draws from the distinct non-negative ids (column id) of a table; over ids 0 to d - 1 they are those of `generate`. Zipf ranks ids by their size where they are dense."""
    ids = ids.where("id >= 0").distinct()
    if law == "markov":
        stretches = ids.select(F.shiftright("id", stretch_bits).alias("stretch")).distinct()
        return _stretches(stretches, density, f, seed, 1 << stretch_bits).join(ids.withColumnRenamed("id", "rid"), "rid", "left_semi")
    if law not in LAWS:
        raise ValueError(f"unknown law {law!r}")
    u = _unit(F.lit(seed), F.col("id"))
    x = ids.select(F.col("id").alias("rid"), (u if law == "uniform" else -F.log(u) * (F.col("id") + 1.0)).alias("key"))
    rows = ids.count()
    n = round(density * rows)
    if not n:
        return x.select("rid").limit(0)
    # Keys below a bound that is surely too low are in; only those around the n-th least are sorted.
    low, high = x.approxQuantile("key", [max(0.0, n / rows - 2e-3), min(1.0, n / rows + 2e-3)], 1e-3)
    sure = x.where(F.col("key") < low)
    return sure.unionByName(x.where(F.col("key").between(low, high)).orderBy("key", "rid").limit(n - sure.count())).select("rid")


def pair(spark: SparkSession, law: str, density: float, d: int, ratio: int = 1000, seed: int = 42) -> DataFrame:
    """postings of lists 'short' and 'long', the long one `ratio` times the size."""
    n = max(1, round(density * d))
    long = generate(spark, law, n, d, seed).select(F.lit("long").alias("list_id"), "rid")
    return long.unionByName(generate(spark, law, max(1, n // ratio), d, seed + 7).select(F.lit("short").alias("list_id"), "rid"))
