"""The given tables, with fixed schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.operators.rowids import assign_rid

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}
LINEITEM_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
_with_rid: dict[tuple, DataFrame] = {}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def signature(spark: SparkSession, path: str) -> tuple:
    """Names, sizes and times of a table's files: another signature means other data."""
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(path)
    found = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listStatus(root)
    return tuple(sorted((f.getPath().toString(), f.getLen(), f.getModificationTime()) for f in found))


def number_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with `rid`, its rank by all columns, written to shared storage: the one load step that the fact workloads need."""
    from ridsets.sources.shared import written

    return written(assign_rid(load(spark, sf_dir, "lineitem"), LINEITEM_ORDER), "lineitem")


def lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The numbered lineitem. Loading is not part of a query: the table is written once per application and state of the files, and read by all."""
    key = (spark.sparkContext.applicationId, signature(spark, f"{sf_dir}/lineitem.parquet"))
    if key not in _with_rid:
        _with_rid[key] = number_lineitem(spark, sf_dir)
    return _with_rid[key]


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """customer with its region."""
    nation = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return load(spark, sf_dir, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))


def suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """supplier with its region."""
    nation = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return load(spark, sf_dir, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))


def order_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """orders with their customer and region."""
    return load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(customers(spark, sf_dir), F.col("o_custkey") == F.col("c_custkey"))
