"""Queries over compressed sets, and the DuckDB SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ridsets import codecs, measure
from ridsets.functions import sqlfuncs
from ridsets.operators import build, native, ops
from ridsets.plans import advisor, layouts, queries as q, workloads
from ridsets.plans.algebra import And, Leaf, Or, parse
from ridsets.size_sql import bit_length, gaps, size_sql
from ridsets.sources import segments as store, synth, tables
from ridsets.sources.shared import fresh, written
from ridsets.streaming import lists as streaming

WHOLE = 31  # segment bits of one segment for all ids


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.load(spark, sf_dir, "events")


def event_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """postings: event ids by type."""
    return build.lists_from_column(events(spark, sf_dir), "event_type", "event_id")


# -- SQL fragments ---------------------------------------------------------------------------------------------------

_LINE = "l AS (SELECT *, row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) - 1 AS rid FROM lineitem)"
_P = "p AS (SELECT 'event_type=' || event_type AS list_id, event_id AS rid FROM events)"
_GAPS = gaps(_P)
_TERMS = "t AS (SELECT DISTINCT doc_id AS rid, unnest(regexp_extract_all(lower(text), '[a-z0-9]+')) AS term FROM documents)"
_LOG = (
    "i AS (SELECT item_id, list_sort(list_distinct(regexp_extract_all(lower(text), '[a-z0-9]+'))) AS ts FROM benchmark), "
    "w AS (SELECT item_id, ts, unnest(range(5)) AS w FROM i), "
    "v AS (SELECT (item_id * 5 + w)::INT AS query_id, (2 + (item_id + w) % 4)::INT AS n, ((item_id + 7 * w) % greatest(len(ts) - (2 + (item_id + w) % 4) + 1, 1))::INT AS s, ts FROM w), "
    "log AS (SELECT query_id, unnest(ts[s + 1 : s + n]) AS term FROM v)"
)
_SIZE_SQL = {c: found for c in codecs.CODECS if (found := size_sql(c, _P))}
_bitlen = bit_length

_YEAR, _DISCOUNT = "year(l_shipdate) = 1996", "round(l_discount * 100)::INT BETWEEN 5 AND 7"
_WEEK = "l_shipdate::DATE BETWEEN DATE '1997-12-01' AND DATE '1997-12-07'"
_W1 = f"{_YEAR} AND l_quantity < 25 AND {_DISCOUNT}"
_OR6 = "round(l_discount * 100)::INT IN (3, 4)"
_AMERICA = "(SELECT n_nationkey FROM nation JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'AMERICA')"
_CUST = "l_orderkey IN (SELECT o_orderkey FROM orders JOIN customer ON o_custkey = c_custkey WHERE {0})"
_SUPP = f"l_suppkey IN (SELECT s_suppkey FROM supplier WHERE s_nationkey IN {_AMERICA})"
_BRAND_NO = "regexp_extract(p_brand, '#([0-9]+)$', 1)::INT"
_FACT_SQL = {
    "ssb_q11": _W1,
    "ssb_q21": f"l_partkey IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#12') AND {_SUPP}",
    "ssb_q34": f"{_CUST.format('c_nationkey = 6 AND c_custkey % 10 IN (1, 5)')} AND l_partkey IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#12' AND p_size BETWEEN 1 AND 10) AND {_WEEK}",
    "ssb_q34_wide": f"{_CUST.format('c_nationkey IN (6, 7)')} AND l_partkey IN (SELECT p_partkey FROM part WHERE p_brand IN ('Brand#12', 'Brand#13')) AND month(l_shipdate) = 12",
    "ssb_q41": f"{_CUST.format('c_nationkey IN ' + _AMERICA)} AND {_SUPP} AND l_partkey IN (SELECT p_partkey FROM part WHERE {_BRAND_NO} BETWEEN 1 AND 10)",
    "tpch_q6": f"{_YEAR} AND {_DISCOUNT} AND l_quantity = 24",
    "tpch_q12": f"{_OR6} AND {_WEEK}",
}


def _fact(where: str) -> str:
    return f"WITH {_LINE} SELECT rid FROM l WHERE {where}"


QUERIES: dict = {}
SQL: dict[str, str] = {}


def _add(name: str, f, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        SQL[name] = sql


def query(sql: str | None = None):
    def note(f):
        _add(f.__name__, f, sql)
        return f

    return note


# -- every codec: decode, AND, OR, size ------------------------------------------------------------------------------


def _decode(codec: str):
    return lambda spark, sf_dir: ops.decode_lists(ops.encode_lists(event_lists(spark, sf_dir), codec))


def _or(codec: str):
    def run(spark, sf_dir):
        fact = tables.lineitem(spark, sf_dir)
        postings = build.lists_from_predicates(fact, {"m1": workloads.discount(3), "m2": workloads.discount(4)})
        return ops.union(ops.encode_lists(postings, codec), ["m1", "m2"])

    return run


def _size(codec: str):
    return lambda spark, sf_dir: measure.space(ops.encode_lists(event_lists(spark, sf_dir), codec, WHOLE)).select("list_id", "bytes")


for _c in codecs.CODECS:
    _add(f"decode_{_c}", _decode(_c), f"WITH {_P} SELECT DISTINCT list_id, rid FROM p")
    _add(f"and_{_c}", lambda spark, sf_dir, c=_c: workloads.run(spark, sf_dir, "ssb_q11", c), _fact(_W1))
    _add(f"or_{_c}", _or(_c), _fact(_OR6))
    _add(f"size_{_c}", _size(_c), _SIZE_SQL.get(_c))
for _c in ("chunk16", "lane_bp128_fixed", "wah"):
    _add(f"tree_{_c}", lambda spark, sf_dir, c=_c: workloads.run(spark, sf_dir, "ssb_q41", c), _fact(_FACT_SQL["ssb_q41"]))
for _c in ("plain_list", "bitset", "chunk16", "vb", "quad_bytes", "patched_full", "lane_bp128_fixed", "wah"):
    _add(f"formula_{_c}", lambda spark, sf_dir, c=_c: native.size_by_formula(event_lists(spark, sf_dir), c), _SIZE_SQL[_c])
for _w, _where in _FACT_SQL.items():
    _add(_w, lambda spark, sf_dir, w=_w: workloads.run(spark, sf_dir, w), _fact(_where))


@query(_fact(_W1))
def and_auto(spark, sf_dir):
    """A layout chosen for each (list, segment)."""
    return workloads.run(spark, sf_dir, "ssb_q11", "auto", segment_bits=16)


@query(_fact(_W1))
def and_without_skips(spark, sf_dir):
    return workloads.run(spark, sf_dir, "ssb_q11", "lane_bp128_fixed", skips=False)


# -- documents, pages, graph, logs, attributes -----------------------------------------------------------------------


@query(f"WITH {_TERMS}, {_LOG} SELECT query_id, rid FROM (SELECT query_id, rid, count(*) AS k FROM log JOIN t USING (term) GROUP BY ALL) JOIN (SELECT query_id, count(*) AS n FROM log GROUP BY ALL) USING (query_id) WHERE k = n")
def web_and(spark, sf_dir):
    return workloads.run_log(workloads.document_terms(spark, sf_dir), workloads.benchmark_log(spark, sf_dir), "and", "chunk16")


@query(f"WITH {_TERMS}, {_LOG} SELECT query_id, count(DISTINCT rid) AS n FROM log JOIN t USING (term) GROUP BY query_id")
def web_or(spark, sf_dir):
    return workloads.run_log(workloads.document_terms(spark, sf_dir), workloads.benchmark_log(spark, sf_dir), "or", "lane_bp128_fixed", counts=True)


_PAGE_TEXT = "regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(?:script\\b[^>]*>.*?</script|style\\b[^>]*>.*?</style)\\s*>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '&[#a-zA-Z0-9]+;', ' ', 'g')"
_PAGE_TERMS = f"t AS (SELECT DISTINCT page_id AS rid, unnest(regexp_extract_all(lower({_PAGE_TEXT}), '[a-z0-9]+')) AS term FROM pages)"


@query(f"WITH {_PAGE_TERMS}, {_LOG} SELECT query_id, rid FROM (SELECT query_id, rid, count(*) AS k FROM log JOIN t USING (term) GROUP BY ALL) JOIN (SELECT query_id, count(*) AS n FROM log GROUP BY ALL) USING (query_id) WHERE k = n")
def pages_and(spark, sf_dir):
    return workloads.run_log(workloads.page_terms(spark, sf_dir), workloads.benchmark_log(spark, sf_dir), "and")


@query(f"WITH {_PAGE_TERMS}, {_LOG} SELECT query_id, count(DISTINCT rid) AS n FROM log JOIN t USING (term) GROUP BY query_id")
def pages_or(spark, sf_dir):
    return workloads.run_log(workloads.page_terms(spark, sf_dir), workloads.benchmark_log(spark, sf_dir), "or", "lane_bp128_fixed", counts=True)


_adjacency = layouts.supplier_parts


@query("SELECT DISTINCT l_partkey AS rid FROM lineitem WHERE l_suppkey = 0 AND l_partkey IN (SELECT l_partkey FROM lineitem WHERE l_suppkey = 1)")
def graph_common(spark, sf_dir):
    return ops.evaluate_postings(_adjacency(spark, sf_dir), And(Leaf("0"), Leaf("1")), "chunk16")


@query("SELECT DISTINCT l_partkey AS rid FROM lineitem WHERE l_suppkey BETWEEN 0 AND 9")
def graph_joint(spark, sf_dir):
    return ops.evaluate_postings(_adjacency(spark, sf_dir), Or(*[Leaf(str(k)) for k in range(10)]), "lane_bp128_fixed")


_CUSTOMER_PARTS = "e AS (SELECT DISTINCT o_custkey AS c, l_partkey AS part FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"


@query(f"WITH {_CUSTOMER_PARTS} SELECT part AS rid FROM e WHERE c = 1 AND part IN (SELECT part FROM e WHERE c BETWEEN 2 AND 11)")
def graph_customers(spark, sf_dir):
    """Parts of customer 1 that one of ten others has too."""
    return ops.evaluate_postings(layouts.customer_parts(spark, sf_dir), And(Leaf("1"), Or(*[Leaf(str(k)) for k in range(2, 12)])), "chunk16")


PAIR_DEGREE = 24  # parts of more customers are hubs, which the common neighbours leave out


@query(f"WITH {_CUSTOMER_PARTS}, r AS (SELECT part FROM e GROUP BY part HAVING count(*) <= {PAIR_DEGREE}), k AS (SELECT c, part FROM e JOIN r USING (part)) SELECT x.c AS a, y.c AS b, count(*) AS common FROM k x JOIN k y ON x.part = y.part AND x.c < y.c GROUP BY ALL")
def graph_pairs(spark, sf_dir):
    """Common neighbours of all pairs of customers over parts of at most PAIR_DEGREE customers, so that a part adds a bounded number of pairs."""
    e = layouts.customer_parts(spark, sf_dir).select(F.col("list_id").cast("bigint").alias("c"), F.col("rid").alias("part"))
    few = e.groupBy("part").agg(F.count("*").alias("degree")).where(F.col("degree") <= PAIR_DEGREE).select("part")
    k = e.join(few, "part", "left_semi")
    x, y = k.select("part", F.col("c").alias("a")), k.select("part", F.col("c").alias("b"))
    return x.join(y, "part").where("a < b").groupBy("a", "b").agg(F.count("*").alias("common"))


@query("SELECT event_id AS rid FROM events WHERE event_type = 'click' AND json_extract_string(props, '$.k')::INT BETWEEN 10 AND 39")
def netlog_and(spark, sf_dir):
    return ops.evaluate_postings(layouts.netlog(spark, sf_dir), And(Leaf("event_type=click"), Or(*[Leaf(f"k={k}") for k in range(10, 40)])), "chunk16")


@query("SELECT event_id AS rid FROM events WHERE user_id BETWEEN 3 AND 9 AND event_type IN ('click', 'view')")
def netlog_users(spark, sf_dir):
    users = Or(*[Leaf(f"user_id={k}") for k in range(3, 10)])
    return ops.evaluate_postings(layouts.netlog(spark, sf_dir), And(users, Or(Leaf("event_type=click"), Leaf("event_type=view"))), "auto")


@query("SELECT event_id AS rid FROM events WHERE hour(ts) BETWEEN 6 AND 11 AND value >= 20 AND value < 40")
def climate_range(spark, sf_dir):
    expr = And(Or(*[Leaf(f"hour={h}") for h in range(6, 12)]), Or(Leaf("value=3"), Leaf("value=4")))
    return ops.evaluate_postings(layouts.climate(spark, sf_dir), expr, "lane_bp128_fixed")


def _bin(x: str) -> str:
    return f"least(11, greatest(0, floor(({x} + 0.5) / 0.1)::INT + 1))"


@query(f"SELECT vec_id AS rid FROM embeddings WHERE {_bin('embedding[1]::DOUBLE')} = 5 AND {_bin('embedding[2]::DOUBLE')} IN (5, 6)")
def physics_and(spark, sf_dir):
    return ops.evaluate_postings(layouts.physics(spark, sf_dir), parse("d0=5 & (d1=5 | d1=6)"), "chunk16")


@query(f"SELECT vec_id AS rid FROM embeddings WHERE len([x for x in embedding if {_bin('x::DOUBLE')} BETWEEN 3 AND 8]) = 64")
def physics_all(spark, sf_dir):
    """Vectors inside the six middle bins of all 64 dimensions: a conjunction of 64 unions."""
    return ops.evaluate_postings(layouts.physics(spark, sf_dir), And(*[Or(*[Leaf(f"d{k}={b}") for b in range(3, 9)]) for k in range(layouts.DIMENSIONS)]), "chunk16")


@query("SELECT doc_id AS rid FROM documents WHERE lang = 'en' AND doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) AND doc_id IN (SELECT doc_id FROM labels WHERE toxic = 0)")
def gene_and(spark, sf_dir):
    return ops.evaluate_postings(layouts.gene(spark, sf_dir), And(Leaf("lang=en"), Leaf("quality=1"), Leaf("toxic=0")), "chunk16")


# -- query-level methods ---------------------------------------------------------------------------------------------


@query("SELECT event_id AS rid FROM events WHERE event_type = 'click' AND value < 20 AND user_id % 2 = 0")
def conjunctive(spark, sf_dir):
    e = events(spark, sf_dir).withColumn("rid", F.col("event_id"))
    return q.conjunctive(e, {"click": F.col("event_type") == "click", "low": F.col("value") < 20, "even": F.col("user_id") % 2 == 0})


@query("SELECT event_id AS rid FROM events WHERE event_type = 'click' OR value < 5")
def disjunctive(spark, sf_dir):
    e = events(spark, sf_dir).withColumn("rid", F.col("event_id"))
    return q.disjunctive(e, {"click": F.col("event_type") == "click", "low": F.col("value") < 5})


@query("SELECT event_id AS rid FROM events WHERE user_id BETWEEN 3 AND 9")
def range_query(spark, sf_dir):
    lists = build.lists_from_column(events(spark, sf_dir), "user_id", "event_id")
    return q.range_query(ops.encode_lists(lists, q.OR_CODEC), build.catalog(lists), "user_id", 3, 9)


@query("SELECT event_id AS rid FROM events WHERE value >= 12.5 AND value < 47.5")
def binned_range(spark, sf_dir):
    return q.binned_range(events(spark, sf_dir), "value", 12.5, 47.5, (0, 100, 10), rid="event_id")


@query(_fact(_FACT_SQL["ssb_q21"]))
def star_join(spark, sf_dir):
    fact = tables.lineitem(spark, sf_dir)
    dims = [
        (tables.load(spark, sf_dir, "part"), "l_partkey", "p_partkey", {"brand": F.col("p_brand") == "Brand#12"}),
        (tables.suppliers(spark, sf_dir), "l_suppkey", "s_suppkey", {"america": F.col("r_name") == "AMERICA"}),
    ]
    return q.star_join(fact, dims, And(Leaf("brand"), Leaf("america")))


@query(
    "WITH t AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z0-9]+')) AS term FROM documents), h AS (SELECT doc_id, term, count(*) AS tf FROM t WHERE term IN ('the', 'and') GROUP BY ALL), "
    "f AS (SELECT term, count(*) AS df FROM h GROUP BY term) SELECT doc_id, round(sum(tf * ln((SELECT count(*) FROM documents) / df::DOUBLE)), 6) AS score FROM h JOIN f USING (term) GROUP BY doc_id HAVING count(*) = 2 ORDER BY score DESC, doc_id LIMIT 10"
)
def topk_docs(spark, sf_dir):
    return q.topk_docs(tables.load(spark, sf_dir, "documents"), "doc_id", "text", ["the", "and"], 10)


# -- baselines in the JVM --------------------------------------------------------------------------------------------

_AND2 = "SELECT event_id AS rid FROM events WHERE event_type = 'click' AND user_id % 3 = 0"
_OR2 = "SELECT event_id AS rid FROM events WHERE event_type = 'click' OR user_id % 3 = 0"


def _two(spark, sf_dir):
    return build.lists_from_predicates(events(spark, sf_dir), {"click": F.col("event_type") == "click", "third": F.col("user_id") % 3 == 0}, "event_id")


_add("native_bitmap_and", lambda s, d: native.native_and(native.bitmap_index(_two(s, d)), ["click", "third"]), _AND2)
_add("native_bitmap_or", lambda s, d: native.native_or(native.bitmap_index(_two(s, d)), ["click", "third"]), _OR2)
_add("native_bitmap_count", lambda s, d: native.native_count(native.bitmap_index(event_lists(s, d))), f"WITH {_P} SELECT list_id, count(*) AS n FROM p GROUP BY list_id")
_add("relational_and", lambda s, d: native.relational_and(_two(s, d), ["click", "third"]), _AND2)
_add("relational_and_chain", lambda s, d: native.relational_and_chain(_two(s, d), ["click", "third"]), _AND2)
_add("relational_or", lambda s, d: native.relational_or(_two(s, d), ["click", "third"]), _OR2)
_add("array_and", lambda s, d: native.array_and(native.array_index(_two(s, d)), "click", "third"), _AND2)
_add("array_or", lambda s, d: native.array_or(native.array_index(_two(s, d)), "click", "third"), _OR2)
_add("difference", lambda s, d: ops.difference(ops.encode_lists(_two(s, d), "chunk16"), "click", "third"), "SELECT event_id AS rid FROM events WHERE event_type = 'click' AND user_id % 3 <> 0")
_add("symmetric_difference", lambda s, d: ops.symmetric_difference(ops.encode_lists(_two(s, d), "vb"), "click", "third"), "SELECT event_id AS rid FROM events WHERE (event_type = 'click') <> (user_id % 3 = 0)")
_add("cardinality", lambda s, d: ops.cardinality(ops.encode_lists(_two(s, d), "chunk16"), parse("click & third")), "SELECT count(*) AS n FROM events WHERE event_type = 'click' AND user_id % 3 = 0")


@query(_AND2)
def bucketed_and(spark, sf_dir):
    """Over a table bucketed by segment: no shuffle."""
    store.save_bucketed(ops.encode_lists(_two(spark, sf_dir), "chunk16", 16), "ridsets_bucketed_two", 8, fresh(spark, "bucketed"))
    return ops.intersect(spark.table("ridsets_bucketed_two"), ["click", "third"], segment_bits=16)


def _index(spark, sf_dir) -> DataFrame:
    path = fresh(spark, "index")
    store.write_segments(ops.encode_lists(_two(spark, sf_dir), "chunk16", 16), path)
    return store.read_segments(spark, path, ["click", "third"], "chunk16")


_add("stored_and", lambda s, d: ops.intersect(_index(s, d), ["click", "third"], segment_bits=16, prune=True), _AND2)
_add("stored_or", lambda s, d: ops.union(_index(s, d), ["click", "third"], 16), _OR2)


def _grown(spark, sf_dir, codec: str = "chunk16") -> DataFrame:
    """An index that three batches built, all of them in every segment."""
    path = fresh(spark, "appended")
    add = streaming.append_segments(path, "kind", codec=codec)
    e = events(spark, sf_dir)
    kinds = e.select("event_id", F.explode(F.array_compact(F.array(F.when(F.col("event_type") == "click", "click"), F.when(F.col("user_id") % 3 == 0, "third")))).alias("kind"))
    for k in range(3):
        add(kinds.where(F.col("event_id") % 3 == k), k)
    return streaming.read_appended(spark, path)


_add("appended_and", lambda s, d: ops.intersect(_grown(s, d), ["kind=click", "kind=third"]), _AND2)
_add("appended_or", lambda s, d: ops.union(_grown(s, d, "vb"), ["kind=click", "kind=third"]), _OR2)
_add("appended_count", lambda s, d: ops.cardinality(_grown(s, d, "wah"), parse("kind=click")), "SELECT count(*) AS n FROM events WHERE event_type = 'click'")
_add("appended_tree", lambda s, d: ops.evaluate(_grown(s, d), parse("kind=third | kind=click & kind=third"), prune=True), "SELECT event_id AS rid FROM events WHERE user_id % 3 = 0")
_add("compacted_rows", lambda s, d: ops.compacted(_grown(s, d)).groupBy("list_id").agg(F.sum(F.col("n").cast("long")).alias("n"), F.count("*").alias("rows")), "WITH k AS (SELECT 'kind=click' AS list_id, event_id FROM events WHERE event_type = 'click' UNION ALL SELECT 'kind=third', event_id FROM events WHERE user_id % 3 = 0) SELECT list_id, count(*) AS n, count(DISTINCT event_id // 1048576) AS rows FROM k GROUP BY list_id")


@query(_AND2)
def appended_sql(spark, sf_dir):
    """The SQL function over a grown index."""
    sqlfuncs.register(spark)
    _grown(spark, sf_dir).createOrReplaceTempView("ridsets_grown")
    return spark.sql("select rid from rl_query(table(ridsets_grown), 'kind=click & kind=third')")


_add("list_view", lambda s, d: ops.to_list(ops.encode_lists(_two(s, d), "pef"), "third").select("seg", F.size("ids").cast("long").alias("n"), F.element_at("ids", 1).alias("first"), F.element_at("ids", -1).alias("last")), "SELECT (event_id // 1048576)::INT AS seg, count(*) AS n, min(event_id) AS first, max(event_id) AS last FROM events WHERE user_id % 3 = 0 GROUP BY seg")
_add("bitmap_view", lambda s, d: native.native_count(ops.to_bitmap(ops.encode_lists(_two(s, d), "wah"), "third")), "SELECT 'third' AS list_id, count(*) AS n FROM events WHERE user_id % 3 = 0")


# -- relational operators around lists -------------------------------------------------------------------------------


@query(f"WITH {_GAPS} SELECT list_id, rid, gap FROM g")
def dgaps(spark, sf_dir):
    return native.with_gaps(event_lists(spark, sf_dir)).select("list_id", "rid", "gap")


@query(f"WITH {_GAPS} SELECT list_id, block, min(rid) AS start, max(rid) AS last, count(*) AS n FROM g GROUP BY ALL")
def blocks_minmax(spark, sf_dir):
    x = native.with_gaps(event_lists(spark, sf_dir))
    return x.groupBy("list_id", "block").agg(F.min("rid").alias("start"), F.max("rid").alias("last"), F.count("*").alias("n"))


@query(f"WITH {_P}, r AS (SELECT list_id, rid - row_number() OVER (PARTITION BY list_id ORDER BY rid) AS island, rid FROM p) SELECT list_id, min(rid) AS first, count(*) AS length FROM r GROUP BY list_id, island HAVING count(*) > 1")
def run_islands(spark, sf_dir):
    w = Window.partitionBy("list_id").orderBy("rid")
    x = event_lists(spark, sf_dir).withColumn("island", F.col("rid") - F.row_number().over(w))
    return x.groupBy("list_id", "island").agg(F.min("rid").alias("first"), F.count("*").alias("length")).where("length > 1").drop("island")


@query(f"WITH {_TERMS} SELECT term AS list_id, count(*) AS df FROM t GROUP BY term")
def term_df(spark, sf_dir):
    return workloads.document_terms(spark, sf_dir).groupBy("list_id").agg(F.count("*").alias("df"))


@query(
    f"WITH {_P}, r AS (SELECT list_id, rid, rid - coalesce(lag(rid) OVER (PARTITION BY list_id ORDER BY rid), rid - 2) > 1 AS head FROM p) "
    "SELECT list_id, 'event_type' AS attr, substr(list_id, 12) AS val, count(*) AS n, count(DISTINCT rid // 1048576)::INT AS n_segs, max(rid) + 1 AS domain, count(*) / (max(rid) + 1) AS density, count(*) / count(*) FILTER (head) AS mean_run FROM r GROUP BY list_id"
)
def list_catalog(spark, sf_dir):
    return build.catalog(event_lists(spark, sf_dir))


@query("WITH e AS (SELECT 'user_id=' || user_id AS list_id, count(*) AS n FROM events WHERE user_id BETWEEN 3 AND 9 GROUP BY user_id) SELECT list_id, n FROM e")
def stored_catalog(spark, sf_dir):
    """The lists of a range of values, from a catalog that was written and is read with the filter on its attribute pushed."""
    path = fresh(spark, "catalog")
    store.write_catalog(build.catalog(build.lists_from_column(events(spark, sf_dir), "user_id", "event_id")), path)
    return store.read_catalog(spark, path, "user_id").where(F.col("val").try_cast("long").between(3, 9)).select("list_id", "n")


_SPACE = ("plain_list", "bitset", "vb", "chunk16")
_SPACE_SQL = "s AS (" + " UNION ALL ".join(f"SELECT '{c}' AS codec, list_id, bytes FROM ({_SIZE_SQL[c]})" for c in _SPACE) + ")"


def _space(spark, sf_dir) -> DataFrame:
    postings, out = event_lists(spark, sf_dir), None
    for c in _SPACE:
        part = measure.space(ops.encode_lists(postings, c, WHOLE)).select("codec", "list_id", "bytes")
        out = part if out is None else out.unionByName(part)
    return out


def _total() -> list:
    return [F.sum("bytes").alias("bytes"), F.count("*").alias("lists")]


_TOTAL_SQL = "sum(bytes)::BIGINT AS bytes, count(*) AS lists"
_add("cube_space", lambda s, d: _space(s, d).cube("codec", "list_id").agg(*_total()), f"WITH {_SPACE_SQL} SELECT codec, list_id, {_TOTAL_SQL} FROM s GROUP BY CUBE (codec, list_id)")
_add("rollup_space", lambda s, d: _space(s, d).rollup("codec", "list_id").agg(*_total()), f"WITH {_SPACE_SQL} SELECT codec, list_id, {_TOTAL_SQL} FROM s GROUP BY ROLLUP (codec, list_id)")
_add(
    "grouping_sets_space",
    lambda s, d: _space(s, d).groupingSets([[F.col("codec")], [F.col("list_id")]], F.col("codec"), F.col("list_id")).agg(*_total()),
    f"WITH {_SPACE_SQL} SELECT codec, list_id, {_TOTAL_SQL} FROM s GROUP BY GROUPING SETS ((codec), (list_id))",
)
_add(
    "pivot_space",
    lambda s, d: _space(s, d).groupBy("list_id").pivot("codec", list(_SPACE)).agg(F.sum("bytes")),
    f"WITH {_SPACE_SQL} SELECT list_id, " + ", ".join(f"sum(bytes) FILTER (codec = '{c}')::BIGINT AS {c}" for c in _SPACE) + " FROM s GROUP BY list_id",
)
_add(
    "rank_codecs",
    lambda s, d: _space(s, d).select("codec", "list_id", "bytes", F.rank().over(Window.partitionBy("list_id").orderBy("bytes")).alias("rank")),
    f"WITH {_SPACE_SQL} SELECT codec, list_id, bytes, rank() OVER (PARTITION BY list_id ORDER BY bytes)::INT AS rank FROM s",
)
_add(
    "best_codec",
    lambda s, d: _space(s, d).groupBy("list_id").agg(F.min_by("codec", F.struct("bytes", "codec")).alias("codec"), F.min("bytes").alias("bytes")),
    f"WITH {_SPACE_SQL} SELECT list_id, arg_min(codec, (bytes, codec)) AS codec, min(bytes) AS bytes FROM s GROUP BY list_id",
)


@query("SELECT o_orderkey AS rid FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer WHERE c_mktsegment = (SELECT min(c_mktsegment) FROM customer))")
def semi_join(spark, sf_dir):
    c = tables.load(spark, sf_dir, "customer")
    first = c.agg(F.min("c_mktsegment").alias("c_mktsegment"))
    keys = c.join(F.broadcast(first), "c_mktsegment", "left_semi").select(F.col("c_custkey").alias("o_custkey"))
    return tables.load(spark, sf_dir, "orders").join(keys, "o_custkey", "left_semi").select(F.col("o_orderkey").alias("rid"))


@query("SELECT c_custkey AS rid FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def anti_join(spark, sf_dir):
    orders = tables.load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return tables.load(spark, sf_dir, "customer").join(orders, "c_custkey", "left_anti").select(F.col("c_custkey").alias("rid"))


@query(f"WITH {_GAPS}, b AS (SELECT list_id, block, min(rid) AS lo, max(rid) AS hi FROM g GROUP BY ALL) SELECT b.list_id, b.block, count(*) AS n FROM b JOIN events e ON e.event_id BETWEEN b.lo AND b.hi GROUP BY ALL")
def range_join(spark, sf_dir):
    """Ids to the blocks whose range holds them: equality on a cell of 4096 ids, then the bounds."""
    blocks = blocks_minmax(spark, sf_dir)
    cells = blocks.select("list_id", "block", "start", "last", F.explode(F.sequence(F.floor(F.col("start") / 4096), F.floor(F.col("last") / 4096))).alias("cell"))
    ids = events(spark, sf_dir).select("event_id", F.floor(F.col("event_id") / 4096).alias("cell"))
    return cells.join(ids, "cell").where("event_id between start and last").groupBy("list_id", "block").agg(F.count("*").alias("n"))


@query(f"WITH {_GAPS}, b AS (SELECT list_id, min(rid) AS start FROM g GROUP BY list_id, block) SELECT p.list_id, p.rid, b.start FROM p ASOF JOIN b ON p.list_id = b.list_id AND p.rid >= b.start")
def asof_skip(spark, sf_dir):
    """The last block start at or before each member of the list: both sides in one ordered window."""
    postings = event_lists(spark, sf_dir)
    starts = blocks_minmax(spark, sf_dir).select("list_id", F.col("start").alias("rid"), F.col("start"), F.lit(0).alias("kind"))
    asked = postings.select("list_id", "rid", F.lit(None).cast("long").alias("start"), F.lit(1).alias("kind"))
    w = Window.partitionBy("list_id").orderBy("rid", "kind").rowsBetween(Window.unboundedPreceding, 0)
    both = starts.unionByName(asked).withColumn("start", F.last("start", ignorenulls=True).over(w))
    return both.where("kind = 1").select("list_id", "rid", "start")


@query("SELECT user_id, event_id, lag(event_id) OVER w AS previous, lead(event_id) OVER w AS following, sum(1) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 127 PRECEDING AND CURRENT ROW)::BIGINT AS recent FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def window_lag(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return events(spark, sf_dir).select("user_id", "event_id", F.lag("event_id").over(w).alias("previous"), F.lead("event_id").over(w).alias("following"), F.sum(F.lit(1)).over(w.rowsBetween(-127, 0)).alias("recent"))


_A, _B = "SELECT user_id AS rid FROM events WHERE event_type = 'click'", "SELECT user_id AS rid FROM events WHERE event_type = 'error' AND value < 20"


def _sides(spark, sf_dir):
    e = events(spark, sf_dir)
    return e.where("event_type = 'click'").select(F.col("user_id").alias("rid")), e.where("event_type = 'error' and value < 20").select(F.col("user_id").alias("rid"))


_add("setop_union", lambda s, d: _sides(s, d)[0].union(_sides(s, d)[1]).distinct(), f"{_A} UNION {_B}")
_add("setop_union_all", lambda s, d: _sides(s, d)[0].unionAll(_sides(s, d)[1]), f"{_A} UNION ALL {_B}")
_add("setop_intersect", lambda s, d: _sides(s, d)[0].intersect(_sides(s, d)[1]), f"{_A} INTERSECT {_B}")
_add("setop_intersect_all", lambda s, d: _sides(s, d)[0].intersectAll(_sides(s, d)[1]), f"{_A} INTERSECT ALL {_B}")
_add("setop_except", lambda s, d: _sides(s, d)[0].subtract(_sides(s, d)[1]), f"{_A} EXCEPT {_B}")
_add("setop_except_all", lambda s, d: _sides(s, d)[0].exceptAll(_sides(s, d)[1]), f"{_A} EXCEPT ALL {_B}")


@query(f"WITH {_TERMS} SELECT term AS list_id, count(*) AS df FROM t GROUP BY term ORDER BY df DESC, term LIMIT 20")
def topn_lists(spark, sf_dir):
    return term_df(spark, sf_dir).orderBy(F.desc("df"), "list_id").limit(20)


@query("SELECT 'k=' || json_extract_string(props, '$.k') AS list_id, count(*) AS n FROM events GROUP BY ALL")
def json_lists(spark, sf_dir):
    keys = events(spark, sf_dir).withColumn("k", F.from_json("props", "k int")["k"])
    return build.lists_from_column(keys, "k", "event_id").groupBy("list_id").agg(F.count("*").alias("n"))


@query("WITH a AS (SELECT 'user_id=' || user_id AS list_id, (event_id // 65536)::INT AS seg, list_sort(list(event_id)) AS ids FROM events GROUP BY ALL) SELECT list_id, seg, len(ids) AS n, ids[1] AS first, ids[-1] AS last, len([x for x in ids if x % 2 = 0]) AS even, list_sum([x % 7 for x in ids])::BIGINT AS checksum FROM a")
def array_funcs(spark, sf_dir):
    """Arrays of a (list, segment): the segment bounds them."""
    a = native.array_index(build.lists_from_column(events(spark, sf_dir), "user_id", "event_id"))
    return a.select(
        "list_id", F.col("seg").cast("int").alias("seg"), F.size("ids").cast("long").alias("n"), F.element_at("ids", 1).alias("first"), F.element_at("ids", -1).alias("last"),
        F.size(F.filter("ids", lambda x: x % 2 == 0)).cast("long").alias("even"), F.aggregate(F.transform("ids", lambda x: x % 7), F.lit(0).cast("long"), lambda s, x: s + x).alias("checksum"),
    )


@query("SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def map_funcs(spark, sf_dir):
    counts = events(spark, sf_dir).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.element_at("m", "click"), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


@query("SELECT year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, count(*) AS n, min(o_orderkey) AS first FROM orders GROUP BY ALL")
def date_bins(spark, sf_dir):
    o = tables.load(spark, sf_dir, "orders")
    return o.groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"), F.min("o_orderkey").alias("first"))


def _shown(c: str):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, 'event_type=' || event_type AS list_id, count(*) AS n FROM events GROUP BY ALL")
def tumbling_lists(spark, sf_dir):
    x = streaming.window_lists(events(spark, sf_dir), "event_type")
    return x.groupBy(_shown("start").alias("start"), "list_id").agg(F.sum("n").alias("n"))


@query("SELECT strftime(s, '%Y-%m-%d %H:%M:%S') AS start, list_id, count(*) AS n FROM (SELECT 'event_type=' || event_type AS list_id, unnest([time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01') - INTERVAL 6 HOURS * k FOR k IN range(4)]) AS s FROM events) GROUP BY ALL")
def sliding_lists(spark, sf_dir):
    x = streaming.window_lists(events(spark, sf_dir), "event_type", slide="6 hours")
    return x.groupBy(_shown("start").alias("start"), "list_id").agg(F.sum("n").alias("n"))


@query(
    "WITH a AS (SELECT user_id, ts, coalesce(ts - lag(ts) OVER w >= INTERVAL 30 MINUTES, true) AS head FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), b AS (SELECT *, sum(head::INT) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a) "
    "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM b GROUP BY user_id, s"
)
def session_lists(spark, sf_dir):
    x = streaming.session_lists(events(spark, sf_dir))
    return x.select("user_id", _shown("start").alias("start"), "n")


@query("SELECT a.user_id, a.event_id AS view, b.event_id AS click FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'click'")
def interval_join(spark, sf_dir):
    e = events(spark, sf_dir)
    views = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view"), F.col("ts").alias("vt"))
    clicks = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("ts").alias("ct"))
    return streaming.interval_pairs(views, clicks, "user_id", "vt", "ct").select("a.user_id", "view", "click")


@query(f"WITH {_P} SELECT list_id, count(*) AS n, CASE WHEN count(*) >= 0.2 * (max(rid) + 1) THEN 'chunk16' ELSE 'lane_patched_full' END AS codec FROM p GROUP BY list_id")
def recommend_lists(spark, sf_dir):
    c = build.catalog(event_lists(spark, sf_dir))
    return c.select("list_id", "n", advisor.recommend_column(F.col("n"), F.col("domain")).alias("codec"))


@query(f"WITH {_GAPS} SELECT list_id, quantile_disc(gap, 0.9)::BIGINT AS gap90, {_bitlen('quantile_disc(gap, 0.9)')} AS width FROM g GROUP BY list_id")
def gap_widths(spark, sf_dir):
    x = native.with_gaps(event_lists(spark, sf_dir)).groupBy("list_id").agg(F.expr("percentile_disc(0.9) within group (order by gap)").cast("long").alias("gap90"))
    return x.select("list_id", "gap90", native.bit_length(F.col("gap90")).cast("long").alias("width"))


@query(f"WITH {_P} SELECT list_id, count(*) AS n FROM p GROUP BY list_id")
def sql_functions(spark, sf_dir):
    """Encoding, aggregation and counting through the SQL surface."""
    sqlfuncs.register(spark)
    event_lists(spark, sf_dir).createOrReplaceTempView("ridsets_postings")
    return spark.sql(
        "select list_id, sum(n) as n from (select list_id, rl_count(rl_encode(array_sort(collect_set(cast(rid % 65536 as int))), 'chunk16')) as n from ridsets_postings group by list_id, rid div 65536) group by list_id"
    )


@query(_AND2)
def sql_and_agg(spark, sf_dir):
    sqlfuncs.register(spark)
    _two(spark, sf_dir).createOrReplaceTempView("ridsets_two")
    both = spark.sql(
        """with s as (select rid div 65536 as seg, list_id, rl_encode(array_sort(collect_set(cast(rid % 65536 as int))), 'vb') as s from ridsets_two group by 1, 2)
        select seg, rl_and_agg(s, 'vb') as s from s where seg in (select seg from s group by seg having count(*) = 2) group by seg"""
    )
    local = both.select("seg", F.explode(F.call_function("rl_decode", "s", F.lit("vb"))).alias("local"))
    return local.select((F.col("seg") * 65536 + F.col("local")).alias("rid"))


@query(_fact(_FACT_SQL["tpch_q12"]))
def sql_query(spark, sf_dir):
    """A whole expression over a segment table in SQL."""
    sqlfuncs.register(spark)
    postings, _ = workloads.tpch_q12(spark, sf_dir)
    ops.encode_lists(postings, "lane_bp128_fixed").createOrReplaceTempView("ridsets_segments")
    return spark.sql("select rid from rl_query(table(ridsets_segments), '(m1|m2)&week')")


# -- generated sets and measures (rows only) -------------------------------------------------------------------------

for _law in synth.LAWS:
    _add(f"synth_{_law}", lambda spark, sf_dir, law=_law: synth.drawn(events(spark, sf_dir).select(F.col("event_id").alias("id")), law, 0.0466))


_GRID_D = 1 << 22  # the survey's scaled grid


@query()
def report_synthetic(spark, sf_dir):
    """Space and kernel times of all codecs on the three laws and four densities, ratio 1000."""
    grid = [{"law": law, "density": p, "d": _GRID_D} for law in synth.LAWS for p in synth.DENSITIES]
    return measure.synthetic_costs(spark, grid)


@query()
def report_size_ratio(spark, sf_dir):
    return measure.synthetic_costs(spark, [{"law": "uniform", "density": 0.0466, "d": _GRID_D, "ratio": r} for r in (1, 10, 100, 1000)])


@query()
def report_skips(spark, sf_dir):
    return measure.synthetic_costs(spark, [{"law": "uniform", "density": 0.0466, "d": _GRID_D, "skips": s} for s in (True, False)], codecs.LISTS)


_FACT_LISTS = {
    "ssb_q11": {"year": _YEAR, "quantity": "l_quantity < 25", "discount": _DISCOUNT},
    "ssb_q21": {"brand": "l_partkey IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#12')", "supplier": _SUPP},
    "ssb_q34": {
        "c1": _CUST.format("c_nationkey = 6 AND c_custkey % 10 = 1"), "c2": _CUST.format("c_nationkey = 6 AND c_custkey % 10 = 5"),
        "p1": "l_partkey IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#12' AND p_size BETWEEN 1 AND 5)", "p2": "l_partkey IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#12' AND p_size BETWEEN 6 AND 10)", "time": _WEEK,
    },
    "ssb_q34_wide": {
        "c1": _CUST.format("c_nationkey = 6"), "c2": _CUST.format("c_nationkey = 7"), "p1": "l_partkey IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#12')",
        "p2": "l_partkey IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#13')", "time": "month(l_shipdate) = 12",
    },
    "ssb_q41": {
        "customer": _CUST.format("c_nationkey IN " + _AMERICA), "supplier": _SUPP, "m1": f"l_partkey IN (SELECT p_partkey FROM part WHERE {_BRAND_NO} BETWEEN 1 AND 5)",
        "m2": f"l_partkey IN (SELECT p_partkey FROM part WHERE {_BRAND_NO} BETWEEN 6 AND 10)",
    },
    "tpch_q6": {"year": _YEAR, "discount": _DISCOUNT, "quantity": "l_quantity = 24"},
    "tpch_q12": {"m1": "round(l_discount * 100)::INT = 3", "m2": "round(l_discount * 100)::INT = 4", "week": _WEEK},
}
_OTHER_LISTS = [
    "SELECT 'graph_suppliers', l_suppkey::VARCHAR, l_partkey FROM lineitem", "SELECT 'graph_customers', o_custkey::VARCHAR, l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "SELECT 'netlog', unnest(['event_type=' || event_type, 'k=' || json_extract_string(props, '$.k'), 'user_id=' || user_id]), event_id FROM events",
    "SELECT 'climate', unnest(['hour=' || hour(ts), 'day=' || day(ts), 'value=' || CASE WHEN value < 0 THEN 0 WHEN value >= 100 THEN 11 ELSE floor(value / 100 * 10)::INT + 1 END]), event_id FROM events",
    f"SELECT 'physics', 'd' || (k - 1) || '=' || {_bin('embedding[k]::DOUBLE')}, vec_id FROM (SELECT vec_id, embedding, unnest(range(1, 65)) AS k FROM embeddings)",
    "SELECT 'gene', unnest(['lang=' || lang, 'source=' || source]), doc_id FROM documents", "SELECT 'gene', unnest(['quality=' || quality, 'toxic=' || toxic]), doc_id FROM labels",
    "SELECT 'web', term, rid FROM t", "SELECT 'pages', term, rid FROM pt",
]


def _workload_sql() -> str:
    """CTEs m (workload, list_id, rid), the lists that queries name, and q (workload, query_id, list_id, grp)."""
    fact = [f"SELECT '{w}', '{n}', rid FROM l WHERE {where}" for w, lists in _FACT_LISTS.items() for n, where in lists.items()]
    fixed = [f"('{w}', {k}, '{i}', '{g}')" for w, x in layouts.WORKLOADS.items() for k, query_ in enumerate(x.queries) for g, group in enumerate(query_) for i in group]
    logged = "SELECT 'web', query_id, term, term FROM log UNION ALL SELECT 'pages', query_id, term, term FROM log"
    terms = f"{_TERMS}, {_PAGE_TERMS.replace('t AS (', 'pt AS (', 1)}"
    return (
        f"{_LINE}, {terms}, {_LOG}, q(workload, query_id, list_id, grp) AS (VALUES {', '.join(fixed)} UNION ALL {logged}), named AS (SELECT DISTINCT workload, list_id FROM q), "
        f"every(workload, list_id, rid) AS ({' UNION ALL '.join([*fact, *_OTHER_LISTS])}), "
        "m AS (SELECT DISTINCT workload, list_id, rid FROM every JOIN named USING (workload, list_id))"
    )


_LAYOUT_NAMES = "(VALUES " + ", ".join(f"('{c}')" for c in codecs.CODECS) + ") AS c(codec)"


@query(
    f"WITH {_workload_sql()}, need AS (SELECT workload, query_id, count(DISTINCT grp) AS k FROM q GROUP BY ALL), hit AS (SELECT workload, query_id, rid, count(DISTINCT grp) AS k FROM q JOIN m USING (workload, list_id) GROUP BY ALL), "
    "a AS (SELECT workload, count(*) FILTER (hit.k = need.k) AS answers, count(*) AS union_answers FROM hit JOIN need USING (workload, query_id) GROUP BY workload), "
    "s AS (SELECT workload, count(DISTINCT (list_id, rid // 1048576)) AS lists, count(*) AS members FROM m GROUP BY workload) "
    f"SELECT workload, codec, lists, members, answers, union_answers FROM s JOIN a USING (workload) CROSS JOIN {_LAYOUT_NAMES}"
)
def workload_answers(spark, sf_dir):
    """Every layout on every workload: encoded sets, members, answers of all queries and of the unions of their lists."""
    return layouts.wide(layouts.layout_costs(spark, sf_dir, timed=False), ["lists", "members", "answers", "union_answers"])


_SIZED = [c for c in codecs.CODECS if c in _SIZE_SQL]
_SETS = "p AS (SELECT workload || '/' || list_id || '#' || (rid // 1048576) AS list_id, rid % 1048576 AS rid FROM stored)"
_ALL_SIZES = " UNION ALL ".join(f"SELECT '{c}' AS codec, list_id, bytes FROM ({size_sql(c, _SETS)})" for c in _SIZED)


@query(
    f"WITH {_workload_sql()}, stored AS MATERIALIZED (SELECT * FROM m), sizes AS ({_ALL_SIZES}) "
    "SELECT split_part(list_id, '/', 1) AS workload, codec, sum(bytes)::BIGINT AS bytes FROM sizes GROUP BY ALL"
)
def workload_space(spark, sf_dir):
    """Bytes of the lists of every workload in the layouts whose size SQL can tell; `report_layouts` has all."""
    return layouts.wide(layouts.layout_costs(spark, sf_dir, layouts=_SIZED, timed=False), ["bytes"])


_WORK = ["lists", "members", "bytes", "answers", "union_answers", "blocks_decoded", "chunks_read", "chunks_skipped", "decode_ns", "query_ns", "union_ns"]


def _layout_report(spark, sf_dir, repeats: int = 3) -> DataFrame:
    """Cost rows of all layouts on all workloads; times in ms a query, over the queries of the workload."""
    cost = layouts.wide(layouts.layout_costs(spark, sf_dir, repeats=repeats), _WORK).join(layouts.query_counts(spark, sf_dir), "workload")
    return cost.select(
        "workload", "codec", "queries", *_WORK[:8], (8 * F.col("bytes") / F.col("members")).alias("bits_per_int"), (F.col("decode_ns") / 1e6).alias("decode_ms"),
        (F.col("query_ns") / 1e6 / F.col("queries")).alias("query_ms"), (F.col("union_ns") / 1e6 / F.col("queries")).alias("union_ms"),
    )


@query()
def report_layouts(spark, sf_dir):
    """Space, decompression, and mean query and union time of every layout on every workload, with work counters."""
    return _layout_report(spark, sf_dir)


@query()
def report_layout_ranks(spark, sf_dir):
    """Rank of every layout on every workload by each measure, from a stored cost table."""
    cost = _stored_costs(spark, sf_dir)
    out = None
    for m in _MEASURES:
        part = measure.ranks(cost, m).withColumn("metric", F.lit(m))
        out = part if out is None else out.unionByName(part)
    return out


_MEASURES = ["bytes", "decode_ms", "query_ms", "union_ms"]


def _stored_costs(spark, sf_dir) -> DataFrame:
    """Cost rows of all layouts and workloads, written and read back."""
    x, path = _layout_report(spark, sf_dir), fresh(spark, "cost")
    named = F.map_from_arrays(F.array(*map(F.lit, _MEASURES)), F.array(*[F.col(m).cast("double") for m in _MEASURES]))
    store.write_cost(x.select("codec", "workload", F.explode(named).alias("metric", "value"), F.lit("").alias("config")), path)
    return store.read_cost(spark, path)


@query()
def report_workload_claims(spark, sf_dir):
    """Published findings on real data, measured on the workloads."""
    return measure.workload_claims(spark, _stored_costs(spark, sf_dir))


@query()
def report_log_times(spark, sf_dir):
    """Mean time of a query of the log over documents and pages, intersection and union, for every layout."""
    c = layouts.layout_costs(spark, sf_dir, ["web", "pages"], repeats=3)
    return layouts.wide(c, _WORK[-2:]).join(layouts.query_counts(spark, sf_dir, ["web", "pages"]), "workload").select("workload", "codec", (F.col("query_ns") / 1e6 / F.col("queries")).alias("and_ms"), (F.col("union_ns") / 1e6 / F.col("queries")).alias("or_ms"))


@query()
def report_scale(spark, sf_dir):
    """The fact workloads on the given tables of all three scales beside sf_dir (1 : 10 : 100): bytes and times of the competitive layouts by rows."""
    out = None
    for k, sf in enumerate(("sf0.001", "sf0.01", "sf0.1")):
        folder = f"{sf_dir.rstrip('/').rpartition('/')[0]}/{sf}"
        c = layouts.wide(layouts.layout_costs(spark, folder, list(workloads.FACT), [*advisor.COMPETITIVE, "bitset", "plain_list", "wah"]), ["bytes", "members", "query_ns", "union_ns"])
        part = c.select(F.lit(10**k).alias("scale"), "workload", "codec", "members", "bytes", (F.col("query_ns") / 1e6).alias("query_ms"), (F.col("union_ns") / 1e6).alias("union_ms"))
        out = part if out is None else out.unionByName(part)
    return out


@query()
def report_skip_overhead(spark, sf_dir):
    """Bytes with skip pointers over bytes without, of every layout that has them, over the stored lists of the log."""
    lists = ops.decode_lists(layouts.stored_lists(spark, sf_dir, ["web", "ssb_q11"]))
    out = None
    for c in codecs.LISTS:
        part = measure.skip_overhead(ops.encode_lists(lists, c))
        out = part if out is None else out.unionByName(part)
    return out


@query()
def report_workload_space(spark, sf_dir):
    """Bits per member of the ship-date and discount lists under all codecs."""
    postings, _ = workloads.ssb_q11(spark, sf_dir)
    out = None
    for c in codecs.CODECS:
        part = measure.space_ratios(ops.encode_lists(postings, c))
        out = part if out is None else out.unionByName(part)
    return out


@query()
def report_claims(spark, sf_dir):
    """Published findings, measured here."""
    return measure.claims(spark, _GRID_D)


@query(f"WITH {_P}, a AS (SELECT rid FROM p WHERE list_id = 'event_type=click'), b AS (SELECT event_id AS rid FROM events WHERE value < 10) SELECT coalesce(a.rid, b.rid) AS rid, (a.rid IS NOT NULL)::INT + 2 * (b.rid IS NOT NULL)::INT AS sides FROM a FULL JOIN b ON a.rid = b.rid")
def full_outer_compare(spark, sf_dir):
    """Which of two answers has each id."""
    e = events(spark, sf_dir)
    a = e.where("event_type = 'click'").select("event_id", F.lit(1).alias("a"))
    b = e.where("value < 10").select("event_id", F.lit(2).alias("b"))
    return a.join(b, "event_id", "full_outer").select(F.col("event_id").alias("rid"), (F.coalesce("a", F.lit(0)) + F.coalesce("b", F.lit(0))).alias("sides"))


@query()
def approximate_statistics(spark, sf_dir):
    """Planner statistics only: approximate distinct users and median gap of each list."""
    x = native.with_gaps(event_lists(spark, sf_dir)).join(events(spark, sf_dir).select(F.col("event_id").alias("rid"), "user_id"), "rid")
    return x.groupBy("list_id").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("gap", 0.5).alias("median_gap"))


# -- further relational operators around lists and costs --------------------------------------------------------------


def _hinted(how: str):
    def run(spark, sf_dir):
        fact, part = tables.lineitem(spark, sf_dir), tables.load(spark, sf_dir, "part")
        lists = build.lists_from_dimension(fact, part, "l_partkey", "p_partkey", {"brand": F.col("p_brand") == "Brand#12"}, how=how)
        return lists.select("rid")

    return run


for _h in ("adaptive", "shuffle_hash", "merge"):
    _add(f"dimension_{_h}", _hinted(_h), _fact("l_partkey IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#12')"))

_CLASSES = [("rare", 0, 10), ("middle", 10, 100), ("common", 100, 1 << 40)]


@query(
    f"WITH {_TERMS}, d AS (SELECT term, count(*) AS df FROM t GROUP BY term), k(name, low, high) AS (VALUES {', '.join(str(c) for c in _CLASSES)}) "
    "SELECT name, count(*) AS lists, sum(df)::BIGINT AS members FROM d JOIN k ON df >= low AND df < high GROUP BY name"
)
def size_classes(spark, sf_dir):
    """A theta join of the term lists with the three rows of a table of bounds."""
    k = F.broadcast(spark.createDataFrame(_CLASSES, "name string, low long, high long"))
    return term_df(spark, sf_dir).join(k, (F.col("df") >= F.col("low")) & (F.col("df") < F.col("high"))).groupBy("name").agg(F.count("*").alias("lists"), F.sum("df").alias("members"))


@query(f"WITH {_P} SELECT list_id, rid // 31 AS grp, bit_or(1::BIGINT << (30 - rid % 31)::INT) AS word, bit_xor(rid) AS mixed, bit_and(rid) AS common, count(*) AS n FROM p GROUP BY ALL")
def group_words(spark, sf_dir):
    """Literal words of 31-bit groups by bitwise aggregation."""
    x = event_lists(spark, sf_dir)
    bit = F.expr("shiftleft(1L, cast(30 - rid % 31 as int))")
    return x.groupBy("list_id", F.floor(F.col("rid") / 31).alias("grp")).agg(F.bit_or(bit).alias("word"), F.bit_xor("rid").alias("mixed"), F.bit_and("rid").alias("common"), F.count("*").alias("n"))


@query(f"WITH {_SPACE_SQL} SELECT codec, round(avg(bytes), 6) AS mean, round(coalesce(stddev_samp(bytes), 0), 6) AS deviation, arg_max(list_id, (bytes, list_id)) AS largest FROM s GROUP BY codec")
def space_averages(spark, sf_dir):
    return _space(spark, sf_dir).groupBy("codec").agg(F.round(F.avg("bytes"), 6).alias("mean"), F.round(F.coalesce(F.stddev_samp("bytes"), F.lit(0.0)), 6).alias("deviation"), F.max_by("list_id", F.struct("bytes", "list_id")).alias("largest"))


@query(
    f"WITH {_SPACE_SQL} SELECT list_id, codec, row_number() OVER w AS nth, dense_rank() OVER v AS dense, round(percent_rank() OVER v, 6) AS share, ntile(2) OVER w AS half, first_value(codec) OVER w AS least, "
    "nth_value(codec, 2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second, last_value(codec) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS most, "
    "count(*) OVER (PARTITION BY list_id ORDER BY bytes RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS near FROM s WINDOW w AS (PARTITION BY list_id ORDER BY bytes, codec), v AS (PARTITION BY list_id ORDER BY bytes)"
)
def ranking_windows(spark, sf_dir):
    w, v = Window.partitionBy("list_id").orderBy("bytes", "codec"), Window.partitionBy("list_id").orderBy("bytes")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _space(spark, sf_dir).select(
        "list_id", "codec", F.row_number().over(w).cast("long").alias("nth"), F.dense_rank().over(v).cast("long").alias("dense"), F.round(F.percent_rank().over(v), 6).alias("share"), F.ntile(2).over(w).cast("long").alias("half"),
        F.first("codec").over(w).alias("least"), F.nth_value("codec", 2).over(whole).alias("second"), F.last("codec").over(whole).alias("most"), F.count("*").over(v.rangeBetween(-1000, 0)).alias("near"),
    )


@query(f"WITH {_SPACE_SQL} SELECT list_id, codec, bytes FROM s QUALIFY row_number() OVER (PARTITION BY list_id ORDER BY bytes, codec) <= 2")
def best_two(spark, sf_dir):
    """Top-k of each list."""
    w = Window.partitionBy("list_id").orderBy("bytes", "codec")
    return _space(spark, sf_dir).select("list_id", "codec", "bytes").withColumn("nth", F.row_number().over(w)).where("nth <= 2").drop("nth")


@query(f"WITH {_TERMS} SELECT term AS list_id, count(*) AS df FROM t GROUP BY term ORDER BY df DESC, term LIMIT 20 OFFSET 20")
def paged_lists(spark, sf_dir):
    return term_df(spark, sf_dir).orderBy(F.desc("df"), "list_id").offset(20).limit(20)


@query(
    "SELECT p_partkey, upper(p_brand) AS brand, split_part(p_brand, '#', 2) AS number, concat_ws('/', lower(p_type), p_size) AS label, levenshtein(p_brand, 'Brand#12')::INT AS distance, regexp_matches(p_name, '[aeiou]{2}') AS vowels, "
    "substr(trim(p_name), 1, 5) AS head, regexp_replace(p_type, '[^A-Za-z]', '', 'g') AS letters FROM part"
)
def string_funcs(spark, sf_dir):
    p = tables.load(spark, sf_dir, "part")
    return p.select(
        "p_partkey", F.upper("p_brand").alias("brand"), F.split("p_brand", "#")[1].alias("number"), F.concat_ws("/", F.lower("p_type"), F.col("p_size").cast("string")).alias("label"), F.levenshtein("p_brand", F.lit("Brand#12")).alias("distance"),
        F.col("p_name").rlike("[aeiou]{2}").alias("vowels"), F.substring(F.trim("p_name"), 1, 5).alias("head"), F.regexp_replace("p_type", "[^A-Za-z]", "").alias("letters"),
    )


@query(
    "WITH a AS (SELECT user_id, list_sort(list(event_id)) AS ids FROM events GROUP BY user_id) SELECT user_id, len(list_distinct([x % 10 for x in ids]))::BIGINT AS digits, list_sum([ids[i + 1] - ids[i] FOR i IN range(1, len(ids))])::BIGINT AS gaps, "
    "list_contains(ids, 5) AS has, len(ids[1:3])::BIGINT AS head, len([x for x in ids if x % 97 = 0]) > 0 AS some, len([x for x in ids if x >= 0]) = len(ids) AS every_one FROM a"
)
def array_views(spark, sf_dir):
    """Gaps by zip_with, slices and quantifiers."""
    a = events(spark, sf_dir).groupBy("user_id").agg(F.array_sort(F.collect_list("event_id")).alias("ids"))
    gaps_of = F.zip_with(F.slice("ids", F.lit(2), F.size("ids")), F.slice("ids", F.lit(1), F.greatest(F.size("ids") - 1, F.lit(0))), lambda x, y: x - y)
    return a.select(
        "user_id", F.size(F.array_distinct(F.transform("ids", lambda x: x % 10))).cast("long").alias("digits"), F.when(F.size("ids") > 1, F.aggregate(gaps_of, F.lit(0).cast("long"), lambda s, x: s + x)).alias("gaps"),
        F.array_contains("ids", 5).alias("has"), F.size(F.slice("ids", 1, 3)).cast("long").alias("head"), F.exists("ids", lambda x: x % 97 == 0).alias("some"), F.forall("ids", lambda x: x >= 0).alias("every_one"),
    )


@query(
    "WITH c AS (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) SELECT user_id, count(*) FILTER (n >= 2) AS often, sum(n * 10)::BIGINT AS tenfold, string_agg(event_type, ',' ORDER BY event_type) AS kinds FROM c GROUP BY user_id"
)
def map_views(spark, sf_dir):
    counts = events(spark, sf_dir).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    tenfold = F.aggregate(F.map_values(F.transform_values("m", lambda _, n: n * 10)), F.lit(0).cast("long"), lambda s, x: s + x)
    return m.select("user_id", F.size(F.map_filter("m", lambda _, n: n >= 2)).cast("long").alias("often"), tenfold.alias("tenfold"), F.array_join(F.array_sort(F.map_keys("m")), ",").alias("kinds"))


@query("SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k, json_extract_string(props, '$.k')::BIGINT AS again, json_extract_string(props, '$.none') AS absent FROM events")
def json_views(spark, sf_dir):
    """Through json_tuple, and there and back through from_json and to_json."""
    e = events(spark, sf_dir).select("event_id", "props", F.json_tuple("props", "k", "none").alias("k", "absent"))
    back = F.get_json_object(F.to_json(F.from_json("props", "k long")), "$.k").cast("long")
    return e.select("event_id", F.col("k").cast("long").alias("k"), back.alias("again"), "absent")


@query(
    "SELECT o_orderkey, (o_orderdate::DATE + 30) AS due, date_diff('day', o_orderdate::DATE, DATE '1998-12-31')::INT AS left_days, weekofyear(o_orderdate)::INT AS week, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders"
)
def date_views(spark, sf_dir):
    o = tables.load(spark, sf_dir, "orders")
    day = F.to_date("o_orderdate")
    return o.select("o_orderkey", F.date_add(day, 30).alias("due"), F.datediff(F.lit("1998-12-31").cast("date"), day).alias("left_days"), F.weekofyear(day).alias("week"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"))


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
