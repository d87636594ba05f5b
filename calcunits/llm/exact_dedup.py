"""Exact deduplication by skew-safe combining, with DataFrame functions only.

Every group of equal texts takes the same three steps. Rows are combined inside each map task (partial aggregation); what is left of a digest
is merged under a salt that the map tasks share, so that no task gets more than a part of a group; the winners of the salts are combined
globally. Every step groups by the digest *and* the whole normalised text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import BLANKS, table

#: Map tasks are dealt to so many salts: a salted group gets one row of each of its map tasks, the global step one row of each salt.
SALTS = 64
#: Rows that a repeated id stands for are made so many at a time.
CHUNK = 10_000


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), BLANKS, " ")


def _keyed(rows: DataFrame) -> DataFrame:
    """``rows`` with the digest of their column ``norm`` and the salt of their task."""
    return rows.withColumns({"digest": F.unhex(F.sha2("norm", 256)), "salt": F.pmod(F.spark_partition_id(), F.lit(SALTS))})


def duplicate_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when identical after each run of blanks is replaced by one space; null text is empty.
    The smallest id stays; of repeated rows with that id one stays. A null id never precedes another id; if all ids of a
    group are null, keep_id is null and one row stays. An empty table gives an empty result. Other columns are not read.

    Contents are compared in full wherever rows are combined. Rows then find their group by the digest and a second, independent hash of their text.
    """
    keyed = _keyed(docs.select(F.col(id_col).alias("doc_id"), normalised(F.col(text_col)).alias("norm")))
    salted = keyed.groupBy("digest", "salt", "norm").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("n"))
    winners = salted.groupBy("digest", "norm").agg(F.min("keep_id").alias("keep_id"), F.sum("n").alias("group_size"))
    winners = winners.select("digest", F.xxhash64("norm").alias("check"), "keep_id", "group_size")
    # rows that repeat an id are counted and made again; of those with the smallest id the first one stays
    rows = keyed.groupBy("doc_id", "digest", F.xxhash64("norm").alias("check")).agg(F.count("*").alias("n")).join(winners, ["digest", "check"])
    cols = ["doc_id", "keep_id", "group_size", "digest"]
    rows = rows.select(*cols, "n", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1, F.lit(CHUNK).cast("long"))).alias("done"))
    rows = rows.select(*cols, "done", F.explode(F.sequence(F.lit(0), F.least(F.col("n") - F.col("done"), F.lit(CHUNK)).cast("int") - 1)).alias("i"))
    out = rows.withColumn("kept", F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("done") + F.col("i") == 0))
    return out.select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


def _has_map(kind: T.DataType) -> bool:
    if isinstance(kind, T.StructType):
        return any(_has_map(f.dataType) for f in kind)
    return isinstance(kind, (T.MapType, T.VariantType)) or isinstance(kind, T.ArrayType) and _has_map(kind.elementType)


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns and untouched texts.

    The whole row travels with its group as one value, so names of other columns can't clash and nothing is joined back.
    Of rows that share the smallest id, the one whose columns have the least 64-bit hash stays (columns that hold maps are not read for it); a
    null id comes last. Null text is empty; an empty table gives an empty result.
    """
    read = [F.col(f.name) for f in docs.schema if not _has_map(f.dataType)]
    key = F.struct(F.col(id_col).isNull().alias("none"), F.col(id_col).alias("id"), F.xxhash64(*read).alias("tie"))
    keyed = _keyed(docs.select(key.alias("_key"), F.struct(*[F.col(c) for c in docs.columns]).alias("_row"), normalised(F.col(text_col)).alias("norm")))
    best = lambda: (F.min_by("_row", "_key").alias("_row"), F.min("_key").alias("_key"))
    salted = keyed.groupBy("digest", "salt", "norm").agg(*best())
    return salted.groupBy("digest", "norm").agg(*best()).select("_row.*")


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return duplicate_groups(table(spark, sf_dir, "documents"))


SQL = r"""
WITH n AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS norm FROM documents)
SELECT doc_id,
       min(doc_id) OVER (PARTITION BY norm) AS keep_id,
       count(*) OVER (PARTITION BY norm) AS group_size,
       row_number() OVER (PARTITION BY norm ORDER BY doc_id NULLS LAST) = 1 AS kept,
       sha256(norm) AS text_sha256
FROM n
"""
