"""Fingerprint dedup of chunks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fingerprint(df: DataFrame, payload: Column, algo: str = "sha256") -> DataFrame:
    """Add fp: hexadecimal sha256, sha1 or md5 of the bytes."""
    fp = {"sha256": F.sha2(payload, 256), "sha1": F.sha1(payload), "md5": F.md5(payload)}[algo]
    return df.withColumn("fp", fp)


def first_copies(chunks: DataFrame, pos: str = "chunk_no", scope: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """(unique, refs): the first copy of each fingerprint in its scope, and every chunk's first copy.

    The minimum is taken per task before the shuffle, so a fingerprint of any frequency costs one row a task; the join back can be
    split by adaptive execution where it is skewed.
    """
    scope = scope or []
    firsts = chunks.groupBy(*scope, "fp").agg(F.min(pos).alias("first_no"))
    refs = chunks.join(firsts, [*scope, "fp"])
    return refs.where(F.col(pos) == F.col("first_no")).drop("first_no"), refs.select(*scope, pos, "first_no")


def dedup_factor(chunks: DataFrame, by: list[str] | None = None, length: str = "byte_len") -> DataFrame:
    """logical and unique bytes and their ratio."""
    by = by or []
    per = chunks.groupBy(*by, "fp").agg(F.sum(length).alias("all"), F.max(length).alias("once"))
    return per.groupBy(*by).agg(F.sum("all").alias("logical_bytes"), F.sum("once").alias("unique_bytes")).withColumn("factor", F.col("logical_bytes") / F.col("unique_bytes"))


def dedup_estimate(chunks: DataFrame, length: str = "byte_len") -> DataFrame:
    """Ratio from a sketch of distinct fingerprints: one pass, one small row a task."""
    return chunks.agg(F.count("*").alias("chunks"), F.approx_count_distinct("fp", 0.02).alias("distinct_estimate"), F.sum(length).alias("logical_bytes")).withColumn("factor_estimate", F.col("chunks") / F.col("distinct_estimate"))
