"""The experiment workloads on the given tables: lists and expression of each, and the query log."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.operators import build
from ridsets.operators.ops import encode_lists, evaluate_postings, lists_of
from ridsets.plans.algebra import And, Leaf, Or, evaluate as evaluate_segment
from ridsets.sources import tables


def year(y: int) -> Column:
    return F.year("l_shipdate") == y


def discount(low: int, high: int | None = None) -> Column:
    """In whole per cent, so that no double is compared."""
    return F.round(F.col("l_discount") * 100).cast("int").between(low, low if high is None else high)


def week() -> Column:
    return F.to_date("l_shipdate").between(F.lit("1997-12-01").cast("date"), F.lit("1997-12-07").cast("date"))


def brands(low: int, high: int) -> Column:
    return F.regexp_extract("p_brand", "#([0-9]+)$", 1).cast("int").between(low, high)


def _and(*ids: str) -> And:
    return And(*map(Leaf, ids))


def ssb_q11(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, object]:
    fact = tables.lineitem(spark, sf_dir)
    return build.lists_from_predicates(fact, {"year": year(1996), "quantity": F.col("l_quantity") < 25, "discount": discount(5, 7)}), _and("year", "quantity", "discount")


def ssb_q21(spark, sf_dir):
    fact = tables.lineitem(spark, sf_dir)
    by_part = build.lists_from_dimension(fact, tables.load(spark, sf_dir, "part"), "l_partkey", "p_partkey", {"brand": F.col("p_brand") == "Brand#12"})
    by_supplier = build.lists_from_dimension(fact, tables.suppliers(spark, sf_dir), "l_suppkey", "s_suppkey", {"supplier": F.col("r_name") == "AMERICA"})
    return by_part.unionByName(by_supplier), _and("brand", "supplier")


_FIVE = And(Or(Leaf("c1"), Leaf("c2")), Or(Leaf("p1"), Leaf("p2")), Leaf("time"))


def ssb_q34(spark, sf_dir):
    fact, part = tables.lineitem(spark, sf_dir), tables.load(spark, sf_dir, "part")
    city = lambda k: (F.col("c_nationkey") == 6) & (F.col("c_custkey") % 10 == k)
    by_customer = build.lists_from_dimension(fact, tables.order_customers(spark, sf_dir), "l_orderkey", "o_orderkey", {"c1": city(1), "c2": city(5)})
    brand = F.col("p_brand") == "Brand#12"
    by_part = build.lists_from_dimension(fact, part, "l_partkey", "p_partkey", {"p1": brand & F.col("p_size").between(1, 5), "p2": brand & F.col("p_size").between(6, 10)})
    return by_customer.unionByName(by_part).unionByName(build.lists_from_predicates(fact, {"time": week()})), _FIVE


def ssb_q34_wide(spark, sf_dir):
    fact, part = tables.lineitem(spark, sf_dir), tables.load(spark, sf_dir, "part")
    by_customer = build.lists_from_dimension(fact, tables.order_customers(spark, sf_dir), "l_orderkey", "o_orderkey", {"c1": F.col("c_nationkey") == 6, "c2": F.col("c_nationkey") == 7})
    by_part = build.lists_from_dimension(fact, part, "l_partkey", "p_partkey", {"p1": F.col("p_brand") == "Brand#12", "p2": F.col("p_brand") == "Brand#13"})
    return by_customer.unionByName(by_part).unionByName(build.lists_from_predicates(fact, {"time": F.month("l_shipdate") == 12})), _FIVE


def ssb_q41(spark, sf_dir):
    fact = tables.lineitem(spark, sf_dir)
    by_customer = build.lists_from_dimension(fact, tables.order_customers(spark, sf_dir), "l_orderkey", "o_orderkey", {"customer": F.col("r_name") == "AMERICA"})
    by_supplier = build.lists_from_dimension(fact, tables.suppliers(spark, sf_dir), "l_suppkey", "s_suppkey", {"supplier": F.col("r_name") == "AMERICA"})
    by_part = build.lists_from_dimension(fact, tables.load(spark, sf_dir, "part"), "l_partkey", "p_partkey", {"m1": brands(1, 5), "m2": brands(6, 10)})
    return by_customer.unionByName(by_supplier).unionByName(by_part), And(Leaf("customer"), Leaf("supplier"), Or(Leaf("m1"), Leaf("m2")))


def tpch_q6(spark, sf_dir):
    fact = tables.lineitem(spark, sf_dir)
    return build.lists_from_predicates(fact, {"year": year(1996), "discount": discount(5, 7), "quantity": F.col("l_quantity") == 24}), _and("year", "discount", "quantity")


def tpch_q12(spark, sf_dir):
    fact = tables.lineitem(spark, sf_dir)
    return build.lists_from_predicates(fact, {"m1": discount(3), "m2": discount(4), "week": week()}), And(Or(Leaf("m1"), Leaf("m2")), Leaf("week"))


FACT = {f.__name__: f for f in (ssb_q11, ssb_q21, ssb_q34, ssb_q34_wide, ssb_q41, tpch_q6, tpch_q12)}


def run(spark: SparkSession, sf_dir: str, name: str, codec: str = "chunk16", **opts) -> DataFrame:
    """The row ids a fact workload finds."""
    postings, expr = FACT[name](spark, sf_dir)
    return evaluate_postings(postings, expr, codec, **opts)


WINDOWS = 5


def query_log(items: DataFrame, item_id: str = "item_id", text: str = "text") -> DataFrame:
    """(query_id, term_pos, list_id): five windows of two to five of the sorted distinct terms of each item."""
    x = items.select(F.col(item_id).alias("item"), F.array_sort(F.array_distinct(build.terms(F.col(text)))).alias("terms"))
    x = x.select("item", "terms", F.explode(F.sequence(F.lit(0), F.lit(WINDOWS - 1))).alias("w"))
    length = (F.lit(2) + (F.col("item") + F.col("w")) % 4).cast("int")
    start = ((F.col("item") + 7 * F.col("w")) % F.greatest(F.size("terms") - length + 1, F.lit(1))).cast("int")
    x = x.select((F.col("item") * WINDOWS + F.col("w")).cast("int").alias("query_id"), F.slice("terms", start + 1, length).alias("terms"))
    return x.select("query_id", F.posexplode("terms").alias("term_pos", "list_id"))


LOG_BLOCK, LOG_BITS = 64, 16


def log_uses(log: DataFrame, block: int = LOG_BLOCK) -> DataFrame:
    """(list_id, block, uses): for each block of queries and each list they name, the queries that use it with their numbers of lists. A row is as short as a block."""
    terms = log.select("query_id", "list_id").distinct()
    sizes = terms.groupBy("query_id").agg(F.count("*").cast("int").alias("k"))
    return terms.join(sizes, "query_id").groupBy("list_id", F.floor(F.col("query_id") / block).cast("int").alias("block")).agg(F.collect_list(F.struct("query_id", "k")).alias("uses"))


def queries_of(uses: dict[str, list[dict]], how: str) -> dict[int, object]:
    """The expressions that can hold in a segment, from the uses of its lists: And only where all lists of a query are there."""
    named: dict[int, list[str]] = {}
    size: dict[int, int] = {}
    for list_id in sorted(uses):
        for u in uses[list_id]:
            named.setdefault(u["query_id"], []).append(list_id)
            size[u["query_id"]] = u["k"]
    kind = And if how == "and" else Or
    return {q: kind(*map(Leaf, ids)) if len(ids) > 1 else Leaf(ids[0]) for q, ids in sorted(named.items()) if how == "or" or len(ids) == size[q]}


def run_log(postings: DataFrame, log: DataFrame, how: str, codec: str = "chunk16", counts: bool = False, segment_bits: int = LOG_BITS, with_cost: bool = False) -> DataFrame:
    """All queries of a log: the lists it names are encoded and joined with the blocks of queries that use them; one task answers a block in a segment. `how`: 'and' or 'or'.

    Rows are (query_id, rid), or with `counts` (query_id, n), or with `with_cost` (query_id, n, kernel_ns).
    """
    uses = log_uses(log)
    wanted = uses.select("list_id").distinct()
    segments = encode_lists(postings.join(wanted, "list_id", "left_semi"), codec, segment_bits)
    return answer_log(segments, uses, how, counts, segment_bits, with_cost)


def answer_log(segments: DataFrame, uses: DataFrame, how: str, counts: bool = False, segment_bits: int = LOG_BITS, with_cost: bool = False) -> DataFrame:
    """The same over encoded lists."""

    def answer(key, table):
        import time

        import numpy as np
        import pyarrow as pa

        rows = table.combine_chunks()
        of, ids, found, spent = lists_of(rows), [], [], []
        for q, expr in queries_of(dict(zip(rows.column("list_id").to_pylist(), rows.column("uses").to_pylist(), strict=True)), how).items():
            began = time.perf_counter_ns()
            r = evaluate_segment(expr, of)
            spent.append(time.perf_counter_ns() - began)
            ids.append(np.full(1 if counts or with_cost else len(r), q))
            found.append(np.array([len(r)]) if counts or with_cost else r + (key[1].as_py() << segment_bits))
        both = [np.concatenate(x).astype(np.int64) if x else np.zeros(0, np.int64) for x in (ids, found)]
        out = {"query_id": pa.array(both[0].astype(np.int32), pa.int32()), "rid": pa.array(both[1], pa.int64())}
        return pa.table(out | {"kernel_ns": pa.array(spent, pa.int64())} if with_cost else out)

    picked = segments.select("list_id", "seg", "codec", "n", "n_bits", "payload", "skips").join(uses, "list_id")
    out = picked.groupBy("block", "seg").applyInArrow(answer, "query_id int, rid long, kernel_ns long" if with_cost else "query_id int, rid long")
    if with_cost:
        return out.groupBy("query_id").agg(F.sum("rid").alias("n"), F.sum("kernel_ns").alias("kernel_ns"))
    return out.groupBy("query_id").agg(F.sum("rid").alias("n")).where("n > 0") if counts else out


def document_terms(spark, sf_dir) -> DataFrame:
    return build.lists_from_terms(tables.load(spark, sf_dir, "documents"), "doc_id", "text")


def page_terms(spark, sf_dir) -> DataFrame:
    pages = tables.load(spark, sf_dir, "pages").select("page_id", build.page_text(F.col("html")).alias("text"))
    return build.lists_from_terms(pages, "page_id", "text")


def benchmark_log(spark, sf_dir) -> DataFrame:
    return query_log(tables.load(spark, sf_dir, "benchmark"))
