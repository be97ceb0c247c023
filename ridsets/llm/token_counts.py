"""Token counts through a digest cache.

The cache is a Parquet table (content_digest, tokenizer_digest, n_tokens) in storage that all executors share. Texts
are keyed by the SHA-256 of their normalised content; the tokenizer's key digests its whole definition together with the
library's version, so another vocabulary or library never meets old counts. Only distinct contents without a
stored count are encoded; their counts are appended, and all rows are then joined to the cache.

Edge cases: null counts as an empty text with 0 tokens; repeated rows and texts are encoded once; two writers may append
the same digest, which reading folds; an empty table appends nothing; other columns are not looked at. Texts are never cut.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.llm.storage import fresh
from ridsets.llm.textops import as_buffer

CACHE_DDL = "content_digest binary, tokenizer_digest string, n_tokens long"
BATCH_BYTES = 1 << 20


def tokenizer_digest(definition: str) -> str:
    import tokenizers

    return hashlib.sha256(f"{tokenizers.__version__}\n{definition}".encode()).hexdigest()


def _counter(definition) -> Callable:
    """Arrow batches (digest, text) to (digest, version, count); the tokenizer comes from a broadcast definition of bounded size."""

    def run(batches):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import numpy as np
        import tokenizers

        text, version = definition.value
        tokenizer = tokenizers.Tokenizer.from_str(text)
        tokenizer.no_truncation()
        tokenizer.no_padding()
        for batch in batches:
            _, offsets = as_buffer(batch.column(1))
            at, counts = 0, []
            while at < batch.num_rows:
                to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + BATCH_BYTES, side="right")) - 1)
                counts += [len(e) for e in tokenizer.encode_batch_fast(batch.column(1).slice(at, to - at).to_pylist(), add_special_tokens=False)]
                at = to
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([version] * len(counts), pa.string()), pa.array(counts, pa.int64())], ["content_digest", "tokenizer_digest", "n_tokens"])

    return run


def read_cache(spark: SparkSession, path: str, version: str) -> DataFrame:
    """Stored counts of one tokenizer version, one row for each digest. A cache that nothing was written to yet is empty."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    if not at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(at):
        return spark.createDataFrame([], "content_digest binary, n_tokens long")
    stored = spark.read.schema(CACHE_DDL).parquet(path).where(F.col("tokenizer_digest") == version)
    return stored.groupBy("content_digest").agg(F.max("n_tokens").alias("n_tokens"))


def count_tokens(df: DataFrame, id_col: str, text_col: str, definition: str, cache_path: str, normalise: Callable[[Column], Column] = lambda c: c) -> DataFrame:
    """id, n_bytes and n_tokens for each row of df; `definition` is a tokenizer's JSON. `normalise` must not change what is counted."""
    spark = df.sparkSession
    version = tokenizer_digest(definition)
    shared = spark.sparkContext.broadcast((definition, version))
    body = normalise(F.coalesce(df[text_col], F.lit("")))
    digest = F.unhex(F.sha2(body.cast("binary"), 256))
    contents = df.select(digest.alias("content_digest"), body.alias("body"))
    misses = contents.groupBy("content_digest").agg(F.first("body").alias("body"))
    known = read_cache(spark, cache_path, version)
    if not known.isEmpty():
        misses = misses.join(known, "content_digest", "left_anti")
    misses.mapInArrow(_counter(shared), CACHE_DDL).write.mode("append").parquet(cache_path)
    rows = df.select(df[id_col].alias("id"), F.octet_length(F.coalesce(df[text_col], F.lit(""))).cast("long").alias("n_bytes"), digest.alias("content_digest"))
    return rows.join(read_cache(spark, cache_path, version), "content_digest").select("id", "n_bytes", "n_tokens")


def op7_digest_cache_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Starts from an empty cache of its own, so every call does the whole work."""
    from ridsets import _tokenizer_assets

    with open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8") as f:
        definition = f.read()
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    counted = count_tokens(docs, "doc_id", "text", definition, fresh(spark, "token_counts"))
    return counted.select(F.col("id").alias("doc_id"), "n_bytes", "n_tokens", (F.col("n_tokens") > 512).alias("over_limit"))
