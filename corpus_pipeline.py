"""Corpus pipeline: quality rules, near duplicates, decontamination, secrets, packing.

Each stage takes what its predecessor kept, written as Parquet and read again.
All but the last return the columns of ``documents``.  Nulls, empty and long
texts, ties, repeated rows, empty tables and further columns are treated as the
operators' modules say; no stage drops a row for any of them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from depmine.llm import decontaminate, jaccard_join, packing, quality_rules, secret_scan
from depmine.llm.frames import documents, written


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    return quality_rules.accepted(docs)


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the document of smallest doc_id stays."""
    return jaccard_join.representatives(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a benchmark passage go."""
    return decontaminate.clean(docs, documents(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced in the texts; all documents stay."""
    return secret_scan.masked(docs, secret_scan.train(docs))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents' ids in sequences of at most 2048."""
    from depmine import _tokenizer_assets

    return packing.packed(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("quality_rules", keep_quality),
    ("jaccard_join", keep_one_of_each_group),
    ("decontamination", drop_contaminated),
    ("secret_scan", mask_secrets),
    ("packing", pack),
]

#: Token ids and the trained field cannot be expressed in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
