"""Token counts through a digest cache.

Content digests are joined with the counts stored for this tokenizer version; only distinct contents without a stored
count are encoded, and their counts are appended to the cache.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import encoder, version_digest
from .common import new_path, table

_CACHE = "digest binary, n_tokens long, tokenizer string"


def _count(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path)
        for batch in batches:
            texts = batch.column("text")
            n = [len(encode.ids([texts[i].as_py()])[0]) for i in range(len(texts))]
            yield pa.RecordBatch.from_arrays([batch.column("digest").cast(pa.binary()), pa.array(n, pa.int64())], ["digest", "n_tokens"])

    return run


def _stored(spark: SparkSession, cache: str, tokenizer: str) -> DataFrame | None:
    """The counts of this tokenizer version; a cache that is not there yet has none."""
    from pyspark.errors import AnalysisException

    try:
        rows = spark.read.schema(_CACHE).parquet(cache)
    except AnalysisException as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return None
    # a second writer may have stored the same content: its count is the same
    return rows.where(F.col("tokenizer") == tokenizer).groupBy("digest").agg(F.min("n_tokens").alias("n_tokens"))


def token_counts(docs: DataFrame, tokenizer_path: str, cache: str, limit: int = 512, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, n_bytes, n_tokens, over_limit.

    Content is normalised only in ways that keep the count: null becomes the empty text. ``cache`` is a folder of
    Parquet files, partitioned by tokenizer version; rows are only ever appended. Repeated and null ids keep their rows.
    An empty table gives an empty result and appends nothing. Other columns are not read.
    """
    spark, tokenizer = docs.sparkSession, version_digest(tokenizer_path)
    text = F.coalesce(F.col(text_col), F.lit(""))
    keyed = docs.select(F.col(id_col).alias("doc_id"), F.octet_length(text).cast("long").alias("n_bytes"), F.unhex(F.sha2(text, 256)).alias("digest"), text.alias("text"))
    distinct = keyed.groupBy("digest").agg(F.first("text").alias("text"))
    if (stored := _stored(spark, cache, tokenizer)) is not None:
        distinct = distinct.join(stored, "digest", "left_anti")
    misses = distinct.select("digest", "text").mapInArrow(_count(tokenizer_path), "digest binary, n_tokens long")
    misses.withColumn("tokenizer", F.lit(tokenizer)).write.mode("append").partitionBy("tokenizer").parquet(cache)
    known = _stored(spark, cache, tokenizer)
    if known is None:
        known = spark.createDataFrame([], "digest binary, n_tokens long")
    out = keyed.select("doc_id", "n_bytes", "digest").join(known, "digest")
    return out.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Starts from an empty cache of its own, so that each call encodes all distinct texts."""
    from calcunits import _tokenizer_assets

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), new_path(spark, "token-counts"))


SQL = None
