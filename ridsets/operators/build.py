"""Builders of lists: (list_id, rid) from columns, predicates, dimensions, terms, edges and bins. All native expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

NULL = "∅"


def label(attr: str, value: Column) -> Column:
    """attr=value; nulls form a list of their own."""
    return F.concat(F.lit(f"{attr}="), F.coalesce(value.cast("string"), F.lit(NULL)))


def lists_from_column(df: DataFrame, col: str, rid: str = "rid") -> DataFrame:
    """One list for each value of a column."""
    return df.select(label(col, F.col(col)).alias("list_id"), F.col(rid).cast("bigint").alias("rid"))


def lists_from_predicates(df: DataFrame, predicates: dict[str, Column], rid: str = "rid") -> DataFrame:
    """One list for each named predicate, all in one scan. Null predicates do not hold."""
    names = F.array_compact(F.array(*[F.when(p, F.lit(n)) for n, p in predicates.items()]))
    return df.select(F.explode(names).alias("list_id"), F.col(rid).cast("bigint").alias("rid"))


BROADCAST_ROWS = 2_000_000


def lists_from_dimension(fact: DataFrame, dim: DataFrame, fk: str, pk: str, predicates: dict[str, Column], rid: str = "rid", broadcast_rows: int = BROADCAST_ROWS, how: str = "measured") -> DataFrame:
    """Fact rows whose dimension row meets a predicate, one list for each.

    `how` tells who chooses the join: 'measured' broadcasts the filtered keys if a count finds few of them, and shuffles both sides beyond; 'adaptive' leaves it to the planner, whose
    threshold is checked against the size that the filtered keys turn out to have; 'shuffle_hash' and 'merge' are hints.
    """
    names = F.array_compact(F.array(*[F.when(p, F.lit(n)) for n, p in predicates.items()]))
    keys = dim.select(F.col(pk).alias(fk), F.explode(names).alias("list_id")).distinct()
    if how == "measured" and keys.limit(broadcast_rows + 1).count() <= broadcast_rows:
        keys = F.broadcast(keys)
    elif how in ("shuffle_hash", "merge"):
        keys = keys.hint(how)
    return fact.select(fk, F.col(rid).cast("bigint").alias("rid")).join(keys, fk).select("list_id", "rid")


def terms(text: Column) -> Column:
    """Lower-case terms of letters a-z and digits."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit("[a-z0-9]+"), F.lit(0))


def lists_from_terms(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """One list for each term: the documents that have it. Distinct per document before the explode, so no shuffle is needed."""
    return docs.select(F.explode(F.array_distinct(terms(F.col(text)))).alias("list_id"), F.col(doc_id).cast("bigint").alias("rid"))


def page_text(html: Column) -> Column:
    """Text of a page: scripts, styles, tags and entities removed."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)\b[^>]*>.*?</\1\s*>", " ")
    return F.regexp_replace(F.regexp_replace(bare, r"(?s)<[^>]*>", " "), r"&[#a-zA-Z0-9]+;", " ")


def lists_from_edges(df: DataFrame, src: str, dst: str) -> DataFrame:
    """Adjacency lists."""
    return df.select(F.col(src).cast("string").alias("list_id"), F.col(dst).cast("bigint").alias("rid")).distinct()


def lists_from_bins(df: DataFrame, col: str, low: float, high: float, bins: int, rid: str = "rid") -> DataFrame:
    """One list for each of equally wide bins over [low, high); values outside fall into bins 0 and bins + 1."""
    return df.select(label(col, F.width_bucket(F.col(col), F.lit(float(low)), F.lit(float(high)), F.lit(bins))).alias("list_id"), F.col(rid).cast("bigint").alias("rid"))


def catalog(postings: DataFrame, segment_bits: int = 20) -> DataFrame:
    """One row for each list: attribute, value, members, segments, domain, density, mean run."""
    from pyspark.sql import Window

    w = Window.partitionBy("list_id", "seg").orderBy("rid")
    x = postings.withColumn("seg", F.shiftright("rid", segment_bits))
    x = x.withColumn("head", (F.col("rid") != F.coalesce(F.lag("rid").over(w) + 1, F.lit(-1))).cast("int"))
    one = x.groupBy("list_id", "seg").agg(F.count("*").alias("n"), F.sum("head").alias("runs"), F.max("rid").alias("hi"))
    out = one.groupBy("list_id").agg(F.sum("n").alias("n"), F.count("*").cast("int").alias("n_segs"), (F.max("hi") + 1).alias("domain"), F.sum("runs").alias("runs"))
    name = F.split("list_id", "=", 2)
    return out.select(
        "list_id", name[0].alias("attr"), F.get(name, F.lit(1)).alias("val"), "n", "n_segs", "domain", (F.col("n") / F.col("domain")).alias("density"), (F.col("n") / F.col("runs")).alias("mean_run"),
    )
