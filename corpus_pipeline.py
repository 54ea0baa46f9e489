"""The training-data pipeline: five stages, each an operator of the llm subpackage, from documents to mixing rates.

Every stage takes all that its predecessor kept and returns the columns of documents; the last adds the rates.
Each result is written to the shared folder before the next stage reads it.

Edge cases: a null or empty text, or one without words, is never toxic, a near duplicate, contaminated or a holder of secrets, so it
reaches the end with a rate; an id that comes with one such text several times keeps one row of it; rows with a null id are never
near duplicates; without any label nothing is toxic and all domains are equally likely; an empty table stays empty in
every stage; more columns, also those with names that the stages use themselves, go through unchanged.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from weighted_sketch.llm import decontaminate, mixing, ngram_join, secret_scan, toxicity
from weighted_sketch.llm.tables import saved
from weighted_sketch.shipping import ship


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the classifier chain calls toxic."""
    return toxicity.drop_toxic(docs, toxicity.train(docs, _table(spark, sf_dir, "labels")))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """With one document of each class of near duplicates."""
    return ngram_join.drop_near_duplicates(ship(spark) and docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that hold a passage of the benchmark."""
    return decontaminate.decontaminate(docs, _table(spark, sf_dir, "benchmark"))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """With secrets replaced by their kind."""
    return secret_scan.redact_secrets(ship(spark) and docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """With domain posteriors, learnt from all labelled documents, and the rate at which each document is to be used."""
    return mixing.mix_sources(docs, _table(spark, sf_dir, "labels"), training=_table(spark, sf_dir, "documents"))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("ngram_jaccard", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("secrets", redact_secrets),
    ("mixing", mix_sources),
]

#: SQL can express neither the trained classifiers nor the randomness tests.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = saved(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
