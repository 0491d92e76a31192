"""Quality classifier (10): histogram gradient-boosted trees over statistics of whole texts.

Trained on at most TRAIN_ROWS labelled documents (a documented bound) that may be learnt from, chosen by a hash of doc_id.

Cases: null text counts as empty, and an empty text has all statistics 0 and a score like any other; labels of unknown
documents and null labels are not learnt, repeated labels of a document are learnt each; without labels all scores are 0.5;
empty tables give empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.llm.common import held_out
from regroup.llm.gbt import Forest, train
from regroup.llm.textkit import BYTE_CODES, LOWER, Words, powers, slices, utf8
from regroup.plans.staging import narrow_side, stage

TRAIN_ROWS = 20_000
CUT = 0.3
#: Byte classes whose share of a text is a statistic.
_GROUPS = {
    "upper": range(65, 91), "lower": range(97, 123), "digit": range(48, 58), "high": range(128, 256), "space": [32], "line": [10], "tab": [9],
    "stop": b".!?", "comma": b",;:", "quote": b"\"'", "pipe": b"|", "hash": b"#", "star": b"*", "percent": b"%", "amp": b"&", "dollar": b"$",
    "angle": b"<>", "bracket": b"()[]{}", "slash": b"/\\", "at": b"@", "equal": b"=+", "dash": b"-_",
}
_CLASS = np.full(256, len(_GROUPS), np.int64)
for _i, _members in enumerate(_GROUPS.values()):
    _CLASS[list(_members)] = _i
EXTRA = ("log_bytes", "log_words", "mean_word", "std_word", "long_words", "short_words", "unique_words", "unique_pairs", "top_word", "odd_words", "capital_words", "lines", "mean_line", "repeated_lines", "repeated_words", "end_mark")
FEATURES = (*_GROUPS, "other", *EXTRA)


def _distinct_per_doc(doc: np.ndarray, value: np.ndarray, docs: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values, and the count of the commonest, in each document."""
    distinct, most = np.zeros(docs), np.zeros(docs)
    if len(doc):
        order = np.lexsort((value, doc))
        d, v = doc[order], value[order]
        new = np.ones(len(d), bool)
        new[1:] = (d[1:] != d[:-1]) | (v[1:] != v[:-1])
        at = np.flatnonzero(new)
        counts = np.diff(np.append(at, len(d)))
        distinct = np.bincount(d[at], minlength=docs).astype(float)
        np.maximum.at(most, d[at], counts)
    return distinct, most


def statistics(raw: np.ndarray, off: np.ndarray) -> np.ndarray:
    """One row of FEATURES for each text."""
    n = len(off) - 1
    size = np.diff(off)
    doc_of_byte = np.repeat(np.arange(n), size)
    classes = len(_GROUPS) + 1
    share = np.bincount(doc_of_byte * classes + _CLASS[raw], minlength=n * classes).reshape(n, classes) / np.maximum(size, 1)[:, None]
    w = Words(raw, off)
    count = w.per_doc
    per = np.maximum(count, 1)
    doc = np.repeat(np.arange(n), count)
    length = (w.end - w.begin).astype(float)
    mean = np.bincount(doc, length, n) / per
    std = np.sqrt(np.maximum(np.bincount(doc, length**2, n) / per - mean**2, 0))
    hashes = Words(LOWER[raw], off).hashes() if len(raw) else np.zeros(0, np.uint64)
    unique, top = _distinct_per_doc(doc, hashes, n)
    same = doc[1:] == doc[:-1]
    pairs = (hashes[:-1] * np.uint64(3) + hashes[1:])[same]
    unique_pairs, _ = _distinct_per_doc(doc[1:][same], pairs, n)
    twins = np.bincount(doc[1:][same & (hashes[1:] == hashes[:-1])], minlength=n)
    last = raw[w.end - 1] if len(raw) else raw
    odd = np.isin(last, list(b"#*%&$|=<>@_~^"))
    capital = (raw[w.begin] >= 65) & (raw[w.begin] <= 90) if len(raw) else np.zeros(0, bool)
    breaks = raw == 10
    begin = np.unique(np.concatenate((off[:-1][size > 0], np.flatnonzero(breaks) + 1)))
    begin = begin[begin < len(raw)]
    line_doc = np.searchsorted(off, begin, "right") - 1
    line_end = np.minimum(np.append(begin[1:], len(raw)), off[line_doc + 1]) if len(begin) else begin
    up, down = powers(len(raw) + 1)
    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(BYTE_CODES[raw] * up[: len(raw)])))
    line_hash = (total[line_end] - total[begin]) * down[begin] if len(begin) else np.zeros(0, np.uint64)
    lines = np.bincount(line_doc, minlength=n)
    unique_lines, _ = _distinct_per_doc(line_doc, line_hash, n)
    end = np.zeros(n)
    full = size > 0
    end[full] = np.isin(raw[off[1:][full] - 1], list(b".!?\"'"))
    extra = np.stack([np.log1p(size), np.log1p(count), mean, std, np.bincount(doc, length > 14, n) / per, np.bincount(doc, length <= 3, n) / per, unique / per, unique_pairs / np.maximum(per - 1, 1), top / per, np.bincount(doc, odd, n) / per, np.bincount(doc, capital, n) / per, np.log1p(lines), size / np.maximum(lines, 1), 1 - unique_lines / np.maximum(lines, 1), twins / per, end], axis=1)
    return np.concatenate([share, extra], axis=1)


def _features(docs: DataFrame) -> DataFrame:
    """docs(doc_id, text, quality) -> (doc_id, quality, x array<double>)."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole):
                x = statistics(*utf8(batch.column(1)))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * x.shape[1]), pa.array(x.ravel()))
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), lists], ["doc_id", "quality", "x"])

    return docs.mapInArrow(run, "doc_id long, quality int, x array<double>")


def fit(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", label: str = "quality", most: int = TRAIN_ROWS) -> Forest | None:
    """Train on a bounded sample of labelled documents that are not held out."""
    known = labels.where(F.col(label).isNotNull() & F.col(doc_id).isNotNull() & ~held_out(F.col(doc_id))).select(F.col(doc_id).cast("long").alias("__id"), F.col(label).cast("int").alias("quality"))
    total = known.count()
    if not total:
        return None
    draw = F.shiftrightunsigned(F.xxhash64(F.lit("quality"), "__id"), 11) / float(2**53)
    sample = stage(known.where(draw < F.lit(1.2 * most / total)).orderBy(draw, "quality").limit(most), "labelled")
    texts = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    joined = texts.join(narrow_side(sample, 2 * most), F.col("doc_id") == F.col("__id")).select("doc_id", "text", "quality")
    rows = _features(joined).select("quality", "x").orderBy("doc_id", "quality").toArrow()
    if not rows.num_rows:
        return None
    x = rows.column("x").combine_chunks().flatten().to_numpy().reshape(rows.num_rows, -1)
    return train(x, rows.column("quality").to_numpy().astype(float))


def score(docs: DataFrame, forest: Forest | None, doc_id: str = "doc_id", text: str = "text", cut: float = CUT) -> DataFrame:
    """One row per document: doc_id, held_out, score, predicted."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole):
                x = statistics(*utf8(batch.column(1)))
                p = forest.probability(x) if forest else np.full(len(x), 0.5)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p), pa.array((p >= cut).astype(np.int32))], ["doc_id", "score", "predicted"])

    out = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, score double, predicted int")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def keep_good(docs: DataFrame, labels: DataFrame, cut: float = CUT) -> DataFrame:
    """docs without the rows scored under cut."""
    bad = stage(score(docs, fit(docs, labels), cut=cut).where("predicted = 0").select("doc_id").distinct(), "bad")
    return docs.join(narrow_side(bad, 1 << 20), "doc_id", "left_anti").select(docs.columns)
