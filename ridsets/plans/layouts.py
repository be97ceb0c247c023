"""All layouts on all workloads: the lists and queries of each workload, and what each layout costs on them.

A query is a conjunction of groups, a group the union of its lists. The lists of a workload are stored once as plain segments; one task for each (workload, block of queries, segment) then
encodes its lists in every layout asked for and runs the queries, so that layouts meet the same lists in the same place and loading is not timed.
"""

from __future__ import annotations

import time
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets import codecs
from ridsets.model import SEGMENT_BITS
from ridsets.operators import build
from ridsets.operators.ops import encode_lists, lists_of
from ridsets.plans import workloads as w
from ridsets.plans.algebra import And, Leaf, Or, evaluate as evaluate_segment, leaves, normalise
from ridsets.sources import tables
from ridsets.sources.shared import written

Query = tuple[tuple[str, ...], ...]


@dataclass(frozen=True)
class Workload:
    """`postings` makes the lists; `queries` are fixed, or `log` makes a table of conjunctive ones."""

    postings: object
    queries: tuple[Query, ...] = ()
    log: object = None


def expression(query: Query):
    return normalise(And(*(Or(*map(Leaf, g)) for g in query)))


def _fact(name: str):
    return lambda spark, sf_dir: w.FACT[name](spark, sf_dir)[0]


def supplier_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build.lists_from_edges(tables.load(spark, sf_dir, "lineitem"), "l_suppkey", "l_partkey")


def customer_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = tables.load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = tables.load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return build.lists_from_edges(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")), "o_custkey", "l_partkey")


def netlog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lists of a log's columns: type, key, user."""
    e = tables.load(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k"))
    parts = [build.lists_from_column(e, c, "event_id") for c in ("event_type", "k", "user_id")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def climate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Readings in order of time: hours of the day, days of the month, which are runs, and bins of the value."""
    e = tables.load(spark, sf_dir, "events").withColumn("hour", F.hour("ts")).withColumn("day", F.dayofmonth("ts"))
    parts = [build.lists_from_column(e, "hour", "event_id"), build.lists_from_column(e, "day", "event_id"), build.lists_from_bins(e, "value", 0, 100, 10, "event_id")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


DIMENSIONS = 64
TASKS_EACH = 64  # tasks for each shuffle partition at most, if there are as many groups


def physics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bins of every dimension of the vectors: ten of width 0.1 around 0, and the two outer ones. All lists come from one scan."""
    e = tables.load(spark, sf_dir, "embeddings")
    x = e.select(F.col("vec_id").alias("rid"), F.posexplode("embedding").alias("k", "x"))
    bin_no = F.least(F.lit(11), F.greatest(F.lit(0), F.floor((F.col("x").cast("double") + 0.5) / 0.1) + 1)).cast("int")
    return x.select(F.concat(F.lit("d"), F.col("k"), F.lit("="), F.coalesce(bin_no.cast("string"), F.lit(build.NULL))).alias("list_id"), "rid")


def gene(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, y = tables.load(spark, sf_dir, "documents"), tables.load(spark, sf_dir, "labels")
    parts = [build.lists_from_column(d, "lang", "doc_id"), build.lists_from_column(d, "source", "doc_id"), build.lists_from_column(y, "quality", "doc_id"), build.lists_from_column(y, "toxic", "doc_id")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).unionByName(parts[3])


def _range(attr: str, low: int, high: int) -> tuple[str, ...]:
    return tuple(f"{attr}={k}" for k in range(low, high))


def _each(*ids: str) -> Query:
    return tuple((i,) for i in ids)


WORKLOADS: dict[str, Workload] = {
    "ssb_q11": Workload(_fact("ssb_q11"), (_each("year", "quantity", "discount"),)),
    "ssb_q21": Workload(_fact("ssb_q21"), (_each("brand", "supplier"),)),
    "ssb_q34": Workload(_fact("ssb_q34"), ((("c1", "c2"), ("p1", "p2"), ("time",)),)),
    "ssb_q34_wide": Workload(_fact("ssb_q34_wide"), ((("c1", "c2"), ("p1", "p2"), ("time",)),)),
    "ssb_q41": Workload(_fact("ssb_q41"), ((("customer",), ("supplier",), ("m1", "m2")),)),
    "tpch_q6": Workload(_fact("tpch_q6"), (_each("year", "discount", "quantity"),)),
    "tpch_q12": Workload(_fact("tpch_q12"), ((("m1", "m2"), ("week",)),)),
    "web": Workload(w.document_terms, log=w.benchmark_log),
    "pages": Workload(w.page_terms, log=w.benchmark_log),
    "graph_suppliers": Workload(supplier_parts, (_each("0", "1"), _each("2", "3", "4"), (tuple(map(str, range(10))),))),
    "graph_customers": Workload(customer_parts, (_each("1", "2"), (tuple(map(str, range(10))), tuple(map(str, range(10, 20)))))),
    "netlog": Workload(netlog, ((("event_type=click",), _range("k", 10, 40)), (_range("user_id", 3, 10), ("event_type=click",)))),
    "climate": Workload(climate, ((_range("hour", 6, 12), ("value=3", "value=4")), (("day=15",), _range("value", 1, 6)))),
    "physics": Workload(physics, ((("d0=5",), ("d1=5", "d1=6")), tuple(_range(f"d{k}", 4, 8) for k in range(DIMENSIONS)))),
    "gene": Workload(gene, (_each("lang=en", "quality=1", "toxic=0"), (("lang=en", "lang=de"), ("toxic=1",)))),
}


def named_lists(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The postings of the lists that a workload's queries name."""
    x = WORKLOADS[name]
    postings = x.postings(spark, sf_dir)
    if x.log:
        return postings.join(x.log(spark, sf_dir).select("list_id").distinct(), "list_id", "left_semi")
    return postings.where(F.col("list_id").isin(sorted({i for q in x.queries for g in q for i in g})))


def stored_lists(spark: SparkSession, sf_dir: str, names: list[str] | None = None, segment_bits: int = SEGMENT_BITS) -> DataFrame:
    """Plain segments of the named lists of some workloads, written to shared storage; list ids are 'workload/list'."""
    out = None
    for name in names or WORKLOADS:
        part = named_lists(spark, sf_dir, name).select(F.concat(F.lit(f"{name}/"), F.col("list_id")).alias("list_id"), "rid")
        out = part if out is None else out.unionByName(part)
    return written(encode_lists(out, "plain_list", segment_bits), "workload_lists")


def _uses(spark: SparkSession, sf_dir: str, names) -> DataFrame:
    """(list_id, block, uses) of all queries of some workloads. Fixed queries are block 0."""
    rows = [(f"{n}/{i}", 0, [(k, 0)]) for n in names for k, q in enumerate(WORKLOADS[n].queries) for i in sorted({i for g in q for i in g})]
    out = spark.createDataFrame(rows, "list_id string, block int, uses array<struct<query_id:int,k:int>>")
    for n in names:
        if WORKLOADS[n].log:
            logged = w.log_uses(WORKLOADS[n].log(spark, sf_dir))
            out = out.unionByName(logged.select(F.concat(F.lit(f"{n}/"), F.col("list_id")).alias("list_id"), "block", "uses"))
    return out.groupBy("list_id", "block").agg(F.flatten(F.collect_list("uses")).alias("uses"))


def layout_costs(spark: SparkSession, sf_dir: str, names: list[str] | None = None, layouts: list[str] | None = None, repeats: int = 1, segment_bits: int = SEGMENT_BITS, timed: bool = True) -> DataFrame:
    """(workload, codec, metric, value): lists, members, bytes (payload and skip pointers), answers and union_answers over all queries, work counters, and with `timed` nanoseconds of
    decoding every list, of all queries, and of the unions of their lists. Queries with an empty answer in a segment count with the time it takes to see that."""
    names, layouts = list(names or WORKLOADS), list(layouts or codecs.CODECS)
    uses = _uses(spark, sf_dir, names)
    homes = uses.groupBy("list_id").agg(F.min("block").alias("home"))
    rows = stored_lists(spark, sf_dir, names, segment_bits).join(uses, "list_id").join(homes, "list_id")
    rows = rows.select(F.split("list_id", "/", 2)[0].alias("workload"), "block", "seg", "list_id", "codec", "n", "n_bits", "payload", "skips", "uses", (F.col("block") == F.col("home")).alias("home"))

    def run(key, table):
        name, rows = key[0].as_py(), table.combine_chunks()
        prefix = len(name) + 1
        members = {i[prefix:]: codecs.get(c).decode(e) for i, (c, e) in lists_of(rows).items()}
        ids = [i[prefix:] for i in rows.column("list_id").to_pylist()]
        home = {i for i, h in zip(ids, rows.column("home").to_pylist(), strict=True) if h}
        if WORKLOADS[name].log:
            used = dict(zip(ids, rows.column("uses").to_pylist(), strict=True))
            either = list(w.queries_of(used, "or").values())
            both = list(w.queries_of(used, "and").values())
        else:
            both = [expression(q) for q in WORKLOADS[name].queries]
            either = [Or(*map(Leaf, leaves(q))) for q in both]
        out = []
        for codec in layouts:
            c, counters = codecs.get(codec), Counter()
            of = {i: (codec, c.encode(v)) for i, v in members.items()}
            mine = [of[i][1] for i in home]
            found = {
                "lists": len(mine), "members": sum(e.n for e in mine), "bytes": sum(len(e.payload) + 8 * len(e.skips) for e in mine), "answers": sum(len(evaluate_segment(q, of, counters)) for q in both),
                "union_answers": sum(len(evaluate_segment(q, of)) for q in either), **counters,
            }
            if timed:
                found["decode_ns"] = _spent(lambda: [c.decode(e) for e in mine], repeats)  # noqa: B023
                found["query_ns"] = _spent(lambda: [evaluate_segment(q, of) for q in both], repeats)  # noqa: B023
                found["union_ns"] = _spent(lambda: [evaluate_segment(q, of) for q in either], repeats)  # noqa: B023
            out += [(name, codec, k, int(v)) for k, v in found.items()]
        columns = list(zip(*out, strict=True))
        return pa.table([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.string(), pa.string(), pa.int64()), strict=True)], names=["workload", "codec", "metric", "value"])

    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))  # given, as the work of a group is far more than its bytes tell
    groups = rows.select("workload", "block", "seg").distinct().count()
    # By range, so that tasks have few groups each and a core that is done takes the next: by hash some have several heavy ones.
    part = rows.repartitionByRange(max(tasks, min(groups, TASKS_EACH * tasks)), "workload", "block", "seg").groupBy("workload", "block", "seg").applyInArrow(run, "workload string, codec string, metric string, value long")
    return part.groupBy("workload", "codec", "metric").agg(F.sum("value").alias("value"))


def _spent(f, repeats: int) -> int:
    out = []
    for _ in range(repeats):
        began = time.perf_counter_ns()
        f()
        out.append(time.perf_counter_ns() - began)
    return sorted(out)[len(out) // 2]


def wide(cost: DataFrame, metrics: list[str]) -> DataFrame:
    """One row for each workload and codec, one column for each metric (0 where there is none)."""
    return cost.groupBy("workload", "codec").pivot("metric", metrics).agg(F.sum("value")).na.fill(0)


def query_counts(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> DataFrame:
    """(workload, queries)."""
    uses = _uses(spark, sf_dir, list(names or WORKLOADS))
    q = uses.select(F.split("list_id", "/", 2)[0].alias("workload"), F.explode("uses.query_id").alias("query_id"))
    return q.groupBy("workload").agg(F.count_distinct("query_id").alias("queries"))
