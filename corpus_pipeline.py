"""Training-data pipeline: language ID, exact dedup, near-dedup, packing. Each stage's rows are written and read again."""

from __future__ import annotations

from calcunits import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from calcunits.llm import bag_minhash, exact_dedup, language_id, packing
from calcunits.llm.common import cut, table


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is not identified go."""
    return language_id.keep_known(docs)


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the one with the smallest id stays."""
    return exact_dedup.drop_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the document with the smallest id stays."""
    return bag_minhash.drop_near(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of 1024 tokens."""
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("language ID", keep_known_languages), ("exact dedup", drop_exact_copies), ("MinHash near-dedup", drop_near_copies), ("best-fit packing", best_fit_packing)]
#: The stages' classifier, signatures and tokenizer are beyond SQL; tests hold the pipeline against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
