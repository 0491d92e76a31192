"""Exact dedup (8): counting quotient filters per partition, merged by sorted remainders.

1. Every partition counts the 64-bit fingerprints of its normalised texts in a counting quotient filter: the leading
   16 bits (the quotient) are kept only as the list of used quotients and a bitmap of where their runs end, the other 48 (the remainder) sorted within
   their run, with a counter.
2. Filters are cut by ranges of the quotient and the pieces of one range merge, without loss, by their sorted remainders.
3. Fingerprints counted once are settled. Only the texts of the others are compared byte by byte: they are grouped by
   fingerprint and text itself, after a partial aggregation on the map side, so a group of copies of any size is one
   row per task.

Cases: null text counts as empty; empty texts are equal to each other; rows with equal doc_id and equal text form one group
and all carry kept = true (exact_dedup() keeps one of them); an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.llm.common import normal_space
from regroup.plans.staging import narrow_side, stage

QUOTIENT_BITS = 16
_LOW = np.uint64(64 - QUOTIENT_BITS)
#: Rows of fingerprints that one merge holds, about.
MERGE_ROWS = 1 << 18
#: Fingerprints that a broadcast may hold (8 bytes each); beyond it the join is shuffled.
BROADCAST_ROWS = 1 << 20


class CountingQuotientFilter:
    """A sorted multiset of 64-bit fingerprints: bitmaps of used quotients and of run ends, remainders, counters."""

    def __init__(self, prints: np.ndarray, counts: np.ndarray):
        """prints: sorted and distinct."""
        self.size = len(prints)
        quotient = (prints >> _LOW).astype(np.int64)
        self.used = np.unique(quotient)
        ends = np.ones(self.size, bool)
        ends[:-1] = quotient[1:] != quotient[:-1]
        self.run_ends = ends
        self.remainders = prints & np.uint64((1 << int(_LOW)) - 1)
        self.counts = counts.astype(np.int64)

    @classmethod
    def of(cls, values: np.ndarray) -> CountingQuotientFilter:
        return cls(*np.unique(values.astype(np.uint64), return_counts=True))

    def prints(self) -> np.ndarray:
        run = np.concatenate(([0], np.cumsum(self.run_ends)[:-1])) if self.size else np.zeros(0, np.int64)
        return (self.used[run].astype(np.uint64) << _LOW) | self.remainders

    def to_bytes(self) -> bytes:
        low, high = self.remainders.astype(np.uint32), (self.remainders >> np.uint64(32)).astype(np.uint16)
        small = np.minimum(self.counts, 255).astype(np.uint8)
        large = self.counts[self.counts >= 255]
        head = np.array([self.size, len(self.used), len(large)], np.int64)
        return b"".join(x.tobytes() for x in (head, self.used.astype(np.uint16), np.packbits(self.run_ends), low, high, small, large))

    @classmethod
    def from_bytes(cls, blob: bytes) -> CountingQuotientFilter:
        n, u, big = np.frombuffer(blob, np.int64, 3)
        at = 24

        def take(kind, many):
            nonlocal at
            out = np.frombuffer(blob, kind, many, at)
            at += out.nbytes
            return out

        self = cls.__new__(cls)
        self.size, self.used = int(n), take(np.uint16, u).astype(np.int64)
        self.run_ends = np.unpackbits(take(np.uint8, (n + 7) // 8), count=int(n)).astype(bool)
        low, high, small = take(np.uint32, n), take(np.uint16, n), take(np.uint8, n)
        self.remainders = low.astype(np.uint64) | high.astype(np.uint64) << np.uint64(32)
        self.counts = small.astype(np.int64)
        self.counts[small == 255] = take(np.int64, big)
        return self

    @classmethod
    def merged(cls, filters: list[CountingQuotientFilter]) -> CountingQuotientFilter:
        if not filters:
            return cls(np.zeros(0, np.uint64), np.zeros(0, np.int64))
        prints, counts = np.concatenate([x.prints() for x in filters]), np.concatenate([x.counts for x in filters])
        order = np.argsort(prints, kind="stable")
        prints, counts = prints[order], counts[order]
        first = np.ones(len(prints), bool)
        first[1:] = prints[1:] != prints[:-1]
        at = np.flatnonzero(first)
        return cls(prints[at], np.add.reduceat(counts, at) if len(at) else counts)

    def pieces(self, ranges: int) -> Iterator[tuple[int, CountingQuotientFilter]]:
        """Cut by equal ranges of the fingerprint's leading 32 bits."""
        prints = self.prints()
        part = ((prints >> np.uint64(32)) * np.uint64(ranges)) >> np.uint64(32)
        cut = np.flatnonzero(np.diff(part)) + 1
        for lo, hi in zip([0, *cut], [*cut, len(prints)], strict=True):
            if hi > lo:
                yield int(part[lo]), CountingQuotientFilter(prints[lo:hi], self.counts[lo:hi])


def repeated_fingerprints(prints: DataFrame, rows: int, merge_rows: int = MERGE_ROWS) -> DataFrame:
    """prints(fp long) -> (fp, n) of the fingerprints counted more than once."""
    ranges = max(int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-rows // merge_rows))

    def build(batches):
        kept: list[CountingQuotientFilter] = []
        for batch in batches:
            kept.append(CountingQuotientFilter.of(batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)))
            if len(kept) >= 16:
                kept = [CountingQuotientFilter.merged(kept)]
        parts = list(CountingQuotientFilter.merged(kept).pieces(ranges))
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in parts], pa.int32()), pa.array([x.to_bytes() for _, x in parts], pa.binary())], ["part", "filter"])

    def merge(table: pa.Table) -> pa.Table:
        whole = CountingQuotientFilter.merged([CountingQuotientFilter.from_bytes(x.as_py()) for x in table.column("filter")])
        more = whole.counts > 1
        return pa.table({"fp": whole.prints()[more].view(np.int64), "n": whole.counts[more]})

    return prints.mapInArrow(build, "part int, filter binary").groupBy("part").applyInArrow(merge, "fp long, n long")


def _candidates(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """(doc_id, norm, fp) of the rows whose fingerprint the filters counted more than once."""
    own = docs.select(F.col(doc_id).cast("long").alias("doc_id"), normal_space(F.col(text)).alias("norm")).withColumn("fp", F.xxhash64("norm"))
    repeated = stage(repeated_fingerprints(own.select("fp"), docs.count()), "repeated")
    return own.join(narrow_side(repeated.select("fp"), BROADCAST_ROWS), "fp", "left_semi")


def _groups(candidates: DataFrame) -> DataFrame:
    groups = candidates.groupBy("fp", "norm").agg(F.count("*").alias("group_size"), F.min("doc_id").alias("keep_id")).where("group_size > 1")
    return groups.select(F.col("fp").alias("__fp"), F.sha2("norm", 256).alias("__sha"), F.col("keep_id").alias("__keep"), F.col("group_size").alias("__size"))


def exact_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    groups = stage(_groups(_candidates(docs, doc_id, text)), "groups")
    norm = normal_space(F.col(text))
    own = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.xxhash64(norm).alias("own_fp"), F.sha2(norm, 256).alias("text_sha256"))
    out = own.join(groups, (own.own_fp == groups["__fp"]) & (own.text_sha256 == groups["__sha"]), "left")
    keep = F.coalesce("__keep", "doc_id")
    return out.select("doc_id", keep.alias("keep_id"), F.coalesce("__size", F.lit(1).cast("long")).alias("group_size"), keep.eqNullSafe(F.col("doc_id")).alias("kept"), "text_sha256")


def exact_dedup(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """docs without the rows that repeat another row's text; of rows with the same doc_id (or all without one) and text one stays."""
    candidates = _candidates(docs, doc_id, text)
    groups = stage(_groups(candidates), "groups")
    norm = normal_space(F.col(text))
    marked = docs.withColumns({"__own_fp": F.xxhash64(norm), "__own_sha": F.sha2(norm, 256)})
    side = narrow_side(groups, BROADCAST_ROWS >> 3)
    joined = marked.join(side, (F.col("__own_fp") == F.col("__fp")) & (F.col("__own_sha") == F.col("__sha")), "left")
    kept = joined.where(F.col("__fp").isNull() | F.col(doc_id).eqNullSafe(F.col("__keep")))
    again = stage(candidates.groupBy("fp", F.sha2("norm", 256).alias("sha"), "doc_id").agg(F.count("*").alias("n")).where("n > 1").select(F.col("doc_id").alias("__id"), "sha"), "again")
    if again.isEmpty():
        return kept.select(docs.columns)
    again = narrow_side(again, BROADCAST_ROWS >> 3)
    same = (kept["__own_sha"] == again["sha"]) & kept[doc_id].eqNullSafe(again["__id"])
    twice = kept.join(again, same, "left_semi")
    once = kept.join(again, same, "left_anti")
    return once.select(docs.columns).unionByName(twice.dropDuplicates([doc_id, "__own_sha"]).select(docs.columns))
