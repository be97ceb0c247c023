"""The training-data pipeline: language identification, near-duplicate removal, decontamination, surrogates for personal data, BPE.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; between stages the documents are a Parquet table in
shared storage. The first four return the columns of documents; the last one the ids.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.llm.bpe_stream import codec_digests, default_definition
from ridsets.llm.decontamination import clean_of
from ridsets.llm.language_id import identified
from ridsets.llm.near_duplicates import one_of_each
from ridsets.llm.pii_surrogates import replace_entities
from ridsets.llm.storage import written


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a recognisable language (no text, or no letter in it) go."""
    return identified(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each group stays."""
    return one_of_each(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a passage of a benchmark item go."""
    return clean_of(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))


def pii_surrogates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data is replaced in the text; n_chars follows."""
    out = replace_entities(docs, "doc_id", "text", count_col=None)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in out.columns else out


def bpe_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and the digests of ids and decoded text."""
    return codec_digests(docs, "doc_id", "text", default_definition()).withColumnRenamed("id", "doc_id")


STAGES = [
    ("language_id", language_id),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("pii_surrogates", pii_surrogates),
    ("bpe", bpe_ids),
]

#: Classifier, signatures, alignment, keyed surrogates and BPE are beyond SQL; tests/llm compare run() with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"stage_{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
