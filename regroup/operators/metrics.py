"""Measures."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.config import OPEN_REGIONS, REGION_BYTES


def timed(action: Callable[[], object], repeat: int = 1) -> tuple[float, float, object]:
    """(mean seconds, relative standard error, last result)."""
    took, out = [], None
    for _ in range(repeat):
        begin = time.perf_counter()
        out = action()
        took.append(time.perf_counter() - begin)
    return *mean_error(took), out


def mean_error(took: Sequence[float]) -> tuple[float, float]:
    """(mean, relative standard error)."""
    mean = sum(took) / len(took)
    spread = (sum((t - mean) ** 2 for t in took) / max(1, len(took) - 1)) ** 0.5
    return mean, spread / len(took) ** 0.5 / mean if mean else 0.0


def fragmentation(layout: DataFrame) -> DataFrame:
    """Mean run of consecutive source chunks in the output, by object. A run goes on where both numbers of a chunk are one above another's."""
    before = layout.select("object_id", (F.col("out_no") + 1).alias("out_no"), (F.col("chunk_no") + 1).alias("chunk_no"), F.lit(1).alias("goes_on"))
    runs = layout.join(before, ["object_id", "out_no", "chunk_no"], "left")
    return runs.groupBy("object_id").agg(F.count("*").alias("chunks"), (F.count("*") - F.count("goes_on")).alias("runs")).withColumn("mean_run", F.col("chunks") / F.col("runs"))


def chunk_sizes(chunks: DataFrame) -> DataFrame:
    return chunks.groupBy("object_id").agg(F.count("*").alias("chunks"), F.avg("byte_len").alias("mean"), F.min("byte_len").alias("least"), F.max("byte_len").alias("most"), F.percentile_approx("byte_len", F.array(F.lit(0.1), F.lit(0.5), F.lit(0.9))).alias("p10_50_90"))


def memory_footprint(chunks: int, n_features: int = 16, open_regions: int = OPEN_REGIONS, region_bytes: int = REGION_BYTES, dictionary: int = 0) -> dict[str, int]:
    """Bytes of open regions, of features (4 each) and of a codec's dictionary with its tables."""
    return {"regions": open_regions * region_bytes, "features": chunks * n_features * 4, "codec": dictionary * 10}


def pair_quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """found and truth: pairs (scope, a, b) -> recall and precision."""
    hit = found.join(truth, ["scope", "a", "b"], "left_semi").agg(F.count("*").alias("hits"))
    return hit.join(found.agg(F.count("*").alias("found"))).join(truth.agg(F.count("*").alias("truth"))).withColumns({"recall": F.col("hits") / F.greatest("truth", F.lit(1)), "precision": F.col("hits") / F.greatest("found", F.lit(1))})


def phase_factors(regions: DataFrame) -> DataFrame:
    """Raw and compressed bytes and factor by phase, and over all (phase null)."""
    return regions.rollup("phase").agg(F.sum("raw_len").alias("raw_bytes"), F.sum("comp_len").alias("out_bytes")).withColumn("cf", F.col("raw_bytes") / F.col("out_bytes"))


def sample_gain(chunks: DataFrame, tenths: int) -> DataFrame:
    """(chunks, similar) of a sample by whole groups of the first super-feature: a sample of rows would part what is similar. similar: those that would
    follow another chunk of their group."""
    first = F.get("sf", F.lit(0))
    return chunks.where(F.pmod(first, F.lit(10)) < tenths).agg(F.count("*").alias("chunks"), (F.count("*") - F.count_distinct(first)).alias("similar"))
