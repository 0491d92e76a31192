"""The corpus pipeline: five stages over documents, each written as Parquet and read again as the next one's input.

A stage takes (spark, docs, sf_dir). All but the last return the columns of documents; the last returns the mixture's draws per
document. ORACLE_SQL is None: language prediction, edit matching and a drawn mixture have no SQL; tests hold each stage against
brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from regroup.llm.common import table
from regroup.llm.decontaminate import decontaminate
from regroup.llm.exact_dedup import exact_dedup
from regroup.llm.language_id import keep_known
from regroup.llm.mixing import mixture_digest
from regroup.llm.near_dedup import near_dedup
from regroup.plans.staging import stage


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language the network can tell."""
    return keep_known(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of equal texts."""
    return exact_dedup(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (shingles of five words, similarity of 0.8 or more)."""
    return near_dedup(docs)


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontaminate(docs, table(spark, sf_dir, "benchmark"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Per document: its size, its source's size and target, the words that the mix takes and the shards of its draws."""
    return mixture_digest(docs)


STAGES = [("language", language), ("exact_dedup", exact), ("near_dedup", near), ("decontaminate", clean), ("mix", mixture)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
