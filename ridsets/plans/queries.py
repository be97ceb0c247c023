"""Query-level methods: conjunctive, disjunctive, range, star join, top-k."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ridsets.operators import build
from ridsets.operators.ops import encode_lists, evaluate_postings, union
from ridsets.plans.algebra import And, Leaf, Or
from ridsets.sources.shared import written

AND_CODEC, OR_CODEC = "chunk16", "lane_bp128_fixed"


def conjunctive(df: DataFrame, predicates: dict[str, Column], codec: str = AND_CODEC) -> DataFrame:
    """Row ids that meet all predicates."""
    return evaluate_postings(build.lists_from_predicates(df, predicates), And(*map(Leaf, predicates)), codec)


def disjunctive(df: DataFrame, predicates: dict[str, Column], codec: str = OR_CODEC) -> DataFrame:
    """Row ids that meet any predicate."""
    return evaluate_postings(build.lists_from_predicates(df, predicates), Or(*map(Leaf, predicates)), codec)


def range_query(segments: DataFrame, lists: DataFrame, attr: str, low, high) -> DataFrame:
    """Row ids whose value of an integer attribute is in [low, high]: the union of its value lists, which the catalog names, however many there are."""
    return union(segments, lists.where((F.col("attr") == attr) & F.col("val").try_cast("long").between(low, high)).select("list_id"))


def binned_range(df: DataFrame, col: str, low: float, high: float, edges: tuple[float, float, int], codec: str = OR_CODEC, rid: str = "rid") -> DataFrame:
    """Row ids with low <= value < high: bins that lie inside are taken whole, the rows of the two outer bins are tested."""
    start, stop, n = edges
    width = (stop - start) / n
    number = lambda v: min(n + 1, max(0, int((v - start) // width) + 1))
    a, b = number(low), number(high)
    segments = encode_lists(build.lists_from_bins(df, col, start, stop, n, rid), codec)
    whole = union(segments, [f"{col}={k}" for k in range(a + 1, b)]) if b - a > 1 else None
    edge = F.width_bucket(F.col(col), F.lit(float(start)), F.lit(float(stop)), F.lit(n)).isin([a, b])
    rest = df.where(edge & (F.col(col) >= low) & (F.col(col) < high)).select(F.col(rid).cast("long").alias("rid"))
    return rest if whole is None else whole.unionByName(rest)


def star_join(fact: DataFrame, dimensions: list[tuple[DataFrame, str, str, dict[str, Column]]], expr, codec: str = AND_CODEC) -> DataFrame:
    """Fact row ids that meet an expression over dimension predicates. dimensions: (table, fact key, dimension key, named predicates)."""
    postings = None
    for dim, fk, pk, predicates in dimensions:
        part = build.lists_from_dimension(fact, dim, fk, pk, predicates)
        postings = part if postings is None else postings.unionByName(part)
    return evaluate_postings(postings, expr, codec)


def topk_docs(docs: DataFrame, doc_id: str, text: str, wanted: list[str], k: int, codec: str = AND_CODEC) -> DataFrame:
    """The k documents that have all terms, by the sum of term frequency times log(documents / document frequency); ties by id."""
    words = docs.select(F.col(doc_id).cast("long").alias("rid"), F.filter(build.terms(F.col(text)), lambda t: t.isin(wanted)).alias("hits")).where(F.size("hits") > 0)
    words = written(words, "hits")  # read three times below
    lists = words.select(F.explode(F.array_distinct("hits")).alias("list_id"), "rid")
    found = evaluate_postings(lists, And(*map(Leaf, wanted)), codec)
    total = docs.agg(F.greatest(F.count("*"), F.lit(1)).alias("total"))  # one row
    often = lists.groupBy("list_id").agg(F.count("*").alias("df")).agg(F.map_from_entries(F.collect_list(F.struct("list_id", "df"))).alias("df"))  # as many as terms asked for
    weights = F.broadcast(total.join(often).select(F.transform_values("df", lambda _, n: F.log(F.col("total") / n)).alias("weight")))
    score = F.aggregate("hits", F.lit(0.0), lambda s, t: s + F.element_at("weight", t))
    ranked = words.join(found, "rid").join(weights).select(F.col("rid").alias("doc_id"), F.round(score, 6).alias("score"))
    return ranked.orderBy(F.desc("score"), "doc_id").limit(k)
