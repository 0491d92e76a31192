"""Joins and reports that the built-in operators need a little help for."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def asof_latest(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """left with the value of right's latest row of the same key whose time is at most left's: a union, one shuffle by key and a running last value."""
    own = [c for c in left.columns if c not in (key, at)]
    a = left.select(key, at, F.lit(1).alias("__side"), F.struct(*own).alias("__own"), F.lit(None).cast(right.schema[value].dataType).alias(value))
    b = right.select(key, at, F.lit(0).alias("__side"), F.lit(None).cast(a.schema["__own"].dataType).alias("__own"), value)
    w = Window.partitionBy(key).orderBy(at, "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.union(b).withColumn(value, F.last(value, ignorenulls=True).over(w)).where("__side = 1").select(key, at, "__own.*", value)


def param_grid(spark: SparkSession, **axes: list) -> DataFrame:
    """All combinations of short lists."""
    frames = [spark.createDataFrame([(v,) for v in values], [name]) for name, values in axes.items()]
    return reduce(lambda a, b: a.crossJoin(F.broadcast(b)), frames)


def top_per_group(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("__n", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("__n") <= k).drop("__n")


def chunks_in_range(layout: DataFrame, ranges: DataFrame, bin_bytes: int = 1 << 16) -> DataFrame:
    """ranges(range_id, object_id, lo, hi) -> chunks of layout(object_id, chunk_no, byte_off, byte_len) that overlap them.

    Both sides are cut into bins of bin_bytes, which makes the join an equality; a pair is reported in the bin where its overlap begins.
    """
    cut = lambda lo, hi: F.explode(F.sequence(F.floor(lo / bin_bytes), F.floor((hi - 1) / bin_bytes))).alias("bin")
    left = layout.where("byte_len > 0").select("object_id", "chunk_no", "byte_off", "byte_len", cut(F.col("byte_off"), F.col("byte_off") + F.col("byte_len")))
    right = ranges.where("hi > lo").select("object_id", "range_id", "lo", "hi", cut(F.col("lo"), F.col("hi")))
    both = left.join(right, ["object_id", "bin"]).where((F.col("byte_off") < F.col("hi")) & (F.col("byte_off") + F.col("byte_len") > F.col("lo")))
    return both.where(F.col("bin") == F.floor(F.greatest("byte_off", "lo") / bin_bytes)).select("range_id", "object_id", "chunk_no", "byte_off", "byte_len")
