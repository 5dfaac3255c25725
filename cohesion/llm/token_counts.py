"""Token counts through a digest cache.

The key is the digest of the content together with that of the tokenizer version (its
vocabulary file and library).  Documents look their key up in the stored counts; of the
keys that are not stored, each distinct text is encoded once and appended to the cache.
Copies collapse before the exchange, so a text that is a third of all rows is one row
per task there, and only distinct texts travel at all.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cohesion.llm.columns import arrow_map
from cohesion.llm.word_cache import shared_counter
from cohesion.session import fresh_path, materialise

CACHE_SCHEMA = "digest binary, version string, n_tokens long"
LIMIT = 2048


def tokenizer_version(path: str) -> str:
    """Digest that changes with the vocabulary file or the library's version."""
    import tokenizers

    with open(path, "rb") as f:
        return hashlib.sha256(f.read() + tokenizers.__version__.encode()).hexdigest()


def read_cache(spark, path: str) -> DataFrame:
    """Stored counts; a folder that does not exist yet is an empty cache."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    if not target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(target):
        return spark.createDataFrame([], CACHE_SCHEMA)
    return spark.read.schema(CACHE_SCHEMA).parquet(path)


def _counted(misses: DataFrame, tokenizer_path: str) -> DataFrame:
    def run(batches):
        counter = shared_counter(tokenizer_path)
        for batch in batches:
            column = batch.column(1)
            counts = [counter.count(column[i].as_py()) for i in range(batch.num_rows)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, type=pa.int64())], names=["digest", "n_tokens"])

    return arrow_map(misses, run, "digest binary, n_tokens long")


def count_tokens(docs: DataFrame, tokenizer_path: str, cache_path: str | None = None, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT) -> DataFrame:
    """One row per input row: doc_id, n_bytes, n_tokens, over_limit (n_tokens > limit).

    Null texts count as empty.  Counts are the library's without begin, end or added
    special tokens, truncation or padding.  ``cache_path`` is a folder that persists
    between calls (default: a new one in the shared folder); a failed call appends
    nothing, and counts appended twice by concurrent calls agree and are read once.
    Other columns are ignored; an empty table gives no rows.
    """
    spark = docs.sparkSession
    path = cache_path or fresh_path(spark, "token-counts")
    version = tokenizer_version(tokenizer_path)
    text = F.coalesce(F.col(f"`{text_col}`"), F.lit(""))
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.octet_length(text).cast("long").alias("n_bytes"), F.unhex(F.sha2(text.cast("binary"), 256)).alias("digest"), text.alias("text"))
    stored = read_cache(spark, path).where(F.col("version") == version).select("digest")
    misses = rows.groupBy("digest").agg(F.any_value("text").alias("text")).join(stored, "digest", "left_anti")
    _counted(misses.select("digest", "text"), tokenizer_path).select("digest", F.lit(version).alias("version"), "n_tokens").write.mode("append").parquet(path)
    known = read_cache(spark, path).where(F.col("version") == version).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))
    known = materialise(known, "known-counts")
    return rows.drop("text").join(known, "digest").select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
