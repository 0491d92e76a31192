"""Features and super-features of texts with built-in functions only, so that any SQL engine gets the same numbers."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def permutation_constants(n: int, seed: int = 17) -> list[tuple[int, int]]:
    """n pairs (odd multiplier under 2^31, offset under 2^31), so that products stay under 2^63."""
    rng = np.random.Generator(np.random.PCG64(seed + 2))
    mul = rng.integers(0, 2**30, n) * 2 + 1
    add = rng.integers(0, 2**31, n)
    return list(zip(mul.tolist(), add.tolist(), strict=True))


def u32_from_md5(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("bigint")


def shingle_hashes(words: Column, text: Column, k: int = 4) -> Column:
    """32-bit hashes of all runs of k tokens; of the whole text if it has fewer. words must be a column, not an expression: a lambda would evaluate it anew."""
    runs = F.transform(F.sequence(F.lit(1), F.size(words) - k + 1), lambda i: u32_from_md5(F.array_join(F.slice(words, i, k), " ")))
    return F.when(F.size(words) >= k, runs).otherwise(F.array(u32_from_md5(text)))


def features_sql(df: DataFrame, keys: list[str], text: str, k: int = 4, n: int = 16, seed: int = 17) -> DataFrame:
    """(keys, features): the maximum of each linear permutation modulo 2^32 over the text's shingles.

    One row per shingle and a plain maximum: compiled code and a partial aggregation, so a long text is never one array of results.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    cut = df.select(*keys, body.alias("body"), F.split(body, " ", -1).alias("words"))
    rows = cut.select(*keys, F.explode(F.array_distinct(shingle_hashes(F.col("words"), F.col("body"), k))).alias("h"))
    big = F.lit(2**32).cast("bigint")
    most = [F.max((F.col("h") * F.lit(m).cast("bigint") + F.lit(a).cast("bigint")) % big).alias(f"f{j}") for j, (m, a) in enumerate(permutation_constants(n, seed))]
    return rows.groupBy(*keys).agg(*most).select(*keys, F.array(*[f"f{j}" for j in range(n)]).alias("features"))


def superfeatures(df: DataFrame, slots: int = 4, per: int = 4) -> DataFrame:
    """Add sf: per slot, 60 bits of a digest of the slot's number and features."""
    one = [F.conv(F.substring(F.md5(F.concat_ws(",", F.lit(str(s + 1)), F.array_join(F.transform(F.slice("features", s * per + 1, per), lambda f: f.cast("string")), ",")).cast("binary")), 1, 15), 16, 10).cast("bigint") for s in range(slots)]
    return df.withColumn("sf", F.array(*one))


def match_probability(r, features_per_slot, slots):
    """Chance that chunks of resemblance r share a super-feature."""
    return 1 - (1 - r**features_per_slot) ** slots
