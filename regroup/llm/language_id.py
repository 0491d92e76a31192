"""Language ID (5): a byte convolutional network, trained in numpy, applied to fixed-length windows.

Filters of widths 2, 3 and 4 over one-hot bytes, a rectifier, max pooling over the window, softmax. A filter over one-hot bytes
is a sum of table rows, so the network keeps one table (256 x filters) per position; to apply it, neighbouring
positions are fused into tables indexed by byte pairs. A text is cut into windows of WINDOW bytes that tile all of it; the
document's probabilities are the softmax of the mean of its windows' logits, weighted by their letters.

Training takes at most TRAIN_DOCS documents (a documented bound), the same number per language where there are enough, chosen by a
hash of doc_id among rows that may be learnt from, and one window of each.

Cases: null text or a text without a letter is 'und' with score 0 (a letter: any code point of category L); null lang is
never learnt; without anything to learn from every row is 'und'; equal rows get equal results; empty tables give empty results.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from regroup.llm.common import bound_batches, held_out
from regroup.llm.textkit import slices, utf8

WINDOW = 256
WIDTHS = (2, 3, 4)
FILTERS = 12
TRAIN_DOCS = 4000
UNKNOWN = "und"
#: Bytes of text whose windows are laid out at once (nine bytes of scratch each, or more).
SLICE = 1 << 19
#: UTF-8 bytes above 127 and ASCII letters count as the letters that weigh a window.
_LETTER = np.zeros(256, np.float32)
_LETTER[[*range(65, 91), *range(97, 123), *range(128, 256)]] = 1


@dataclass
class ByteCnn:
    labels: list[str]
    tables: dict[int, np.ndarray]  # width -> (width, 256, filters)
    bias: np.ndarray
    out: np.ndarray
    out_bias: np.ndarray

    def fused(self) -> tuple[np.ndarray, float]:
        """One table over byte pairs, in 16-bit fixed point, and its scale.

        Columns: width 2; leading pair of widths 3 and 4; what follows two bytes later, of widths 3 and 4. One gather a
        position and one addition give all filters.
        """
        two, three, four = (self.tables[w] for w in WIDTHS)
        none = np.zeros_like(three[2])
        pairs = [(two[0], two[1]), (three[0], three[1]), (four[0], four[1]), (three[2], none), (four[2], four[3])]
        # rounding keeps order, so the extremes of a sum of two rows are the sums of their extremes
        most = max(float(np.abs(f(a, axis=0) + f(b, axis=0)).max()) for a, b in pairs for f in (np.max, np.min))
        scale, whole, at = 12_000 / max(1e-6, most), np.empty((256, 256, sum(a.shape[1] for a, _ in pairs)), np.int16), 0
        for a, b in pairs:  # one block of columns at a time, so that little is held beside the table
            whole[:, :, at : at + a.shape[1]] = np.round((a[:, None, :] + b[None, :, :]) * scale)
            at += a.shape[1]
        return whole.reshape(65536, -1), scale


def _windows(raw: np.ndarray, off: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Tile every text with windows (zero padded, with room for the widest filter); returns windows and their document."""
    sizes = np.diff(off)
    each = -(-sizes // window)
    doc = np.repeat(np.arange(len(sizes)), each)
    first = np.repeat(np.cumsum(each) - each, each)
    begin = off[:-1][doc] + (np.arange(len(doc)) - first) * window
    index = begin[:, None] + np.arange(window)
    inside = index < off[1:][doc][:, None]
    padded = raw[np.minimum(index, len(raw) - 1)] * inside if len(raw) else np.zeros((0, window), np.uint8)
    return padded.astype(np.uint8), doc


def _highest(x: np.ndarray) -> np.ndarray:
    """Maximum over axis 1 by halving, which keeps the inner loops long."""
    while x.shape[1] > 1:
        half = x.shape[1] // 2
        x = np.maximum(x[:, :half], x[:, -half:]) if x.shape[1] % 2 == 0 else np.maximum(x[:, : half + 1], x[:, -half - 1 :])
    return x[:, 0]


def _pooled(fused: tuple[np.ndarray, float], bias: np.ndarray, win: np.ndarray) -> np.ndarray:
    """Max-pooled filter responses of each window."""
    whole, scale = fused
    f = whole.shape[1] // 5
    wide = win.astype(np.int32)
    got = np.take(whole, (wide[:, :-1] << 8) | wide[:, 1:], axis=0)
    long = got[:, :-2, f : 3 * f] + got[:, 2:, 3 * f :]
    pooled = np.concatenate([_highest(got[:, :, :f]), _highest(long)], axis=1)
    return np.maximum(pooled.astype(np.float32) / scale + bias, 0)


def apply_model(model: ByteCnn, parts, raw: np.ndarray, off: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """Class probabilities of each text."""
    sums = np.zeros((len(off) - 1, len(model.labels)))
    weight = np.zeros(len(off) - 1)
    win, doc = _windows(raw, off, window)
    for lo in range(0, len(win), 128):
        some = win[lo : lo + 128]
        logits = _pooled(parts, model.bias, some) @ model.out + model.out_bias
        letters = _LETTER[some].sum(axis=1) + 1e-3
        np.add.at(sums, doc[lo : lo + 128], logits * letters[:, None])
        np.add.at(weight, doc[lo : lo + 128], letters)
    mean = sums / np.maximum(weight, 1e-9)[:, None]
    e = np.exp(mean - mean.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def train(texts: list[str], labels: list[str], window: int = WINDOW, filters: int = FILTERS, epochs: int = 24, batch: int = 64, rate: float = 0.01, seed: int = 5) -> ByteCnn:
    """Adam on the cross entropy; the gradient of max pooling reaches the winning position only."""
    names = sorted(set(labels))
    rng = np.random.Generator(np.random.PCG64(seed))
    raws = [t.encode() for t in texts]
    starts = [int(rng.integers(0, max(1, len(r) - window + 1))) for r in raws]
    win = np.zeros((len(raws), window), np.uint8)
    for i, (r, s) in enumerate(zip(raws, starts, strict=True)):
        part = np.frombuffer(r[s : s + window], np.uint8)
        win[i, : len(part)] = part
    want = np.array([names.index(x) for x in labels])
    par = {f"t{w}": rng.normal(0, 0.1, (w, 256, filters)).astype(np.float32) for w in WIDTHS}
    total = filters * len(WIDTHS)
    par |= {"bias": np.zeros(total, np.float32), "out": rng.normal(0, 0.1, (total, len(names))).astype(np.float32), "ob": np.zeros(len(names), np.float32)}
    first = {k: np.zeros_like(v) for k, v in par.items()}
    second = {k: np.zeros_like(v) for k, v in par.items()}
    step = 0
    for _ in range(epochs):
        order = rng.permutation(len(win))
        for lo in range(0, len(order), batch):
            at = order[lo : lo + batch]
            x, y = win[at], want[at]
            best, where = [], []
            for w in WIDTHS:
                span = window - w + 1
                resp = sum(par[f"t{w}"][i][x[:, i : i + span]] for i in range(w))
                pos = resp.argmax(axis=1)
                where.append(pos)
                best.append(np.take_along_axis(resp, pos[:, None, :], 1)[:, 0])
            pre = np.concatenate(best, axis=1) + par["bias"]
            hid = np.maximum(pre, 0)
            logit = hid @ par["out"] + par["ob"]
            p = np.exp(logit - logit.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            p[np.arange(len(y)), y] -= 1
            p /= len(y)
            grad = {"out": hid.T @ p, "ob": p.sum(axis=0)}
            dh = (p @ par["out"].T) * (pre > 0)
            grad["bias"] = dh.sum(axis=0)
            for k, w in enumerate(WIDTHS):
                own, pos, g = dh[:, k * filters : (k + 1) * filters], where[k], np.zeros_like(par[f"t{w}"])
                rows, cols = np.arange(len(y))[:, None], np.arange(filters)[None, :]
                for i in range(w):
                    np.add.at(g[i], (x[rows, pos + i], cols), own)
                grad[f"t{w}"] = g
            step += 1
            for k, g in grad.items():
                first[k] = 0.9 * first[k] + 0.1 * g
                second[k] = 0.999 * second[k] + 0.001 * g * g
                par[k] = (par[k] - rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)).astype(np.float32)
    return ByteCnn(names, {w: par[f"t{w}"] for w in WIDTHS}, par["bias"], par["out"], par["ob"])


def fit(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang", most: int = TRAIN_DOCS) -> ByteCnn | None:
    """Train on a bounded sample of the rows that are not held out."""
    rows = docs.where(F.col(lang).isNotNull() & ~held_out(F.col(doc_id)) & (F.length(F.trim(text)) > 0))
    sizes = {r[0]: r[1] for r in rows.groupBy(lang).count().collect()}
    if not sizes:
        return None
    each = max(1, most // len(sizes))
    shares = F.create_map(*[x for k, n in sizes.items() for x in (F.lit(k), F.lit(min(1.0, 1.3 * each / n)))])
    draw = F.shiftrightunsigned(F.xxhash64(F.lit("language"), F.col(doc_id)), 11) / float(2**53)
    part = F.substring(F.col(text), F.greatest(F.lit(1), (F.length(text) / 2 - WINDOW).cast("int")), F.lit(2 * WINDOW))
    some = rows.where(draw < shares[F.col(lang)]).select(F.col(lang).alias("lang"), part.alias("text"), draw.alias("draw"))
    best = some.withColumn("place", F.row_number().over(Window.partitionBy("lang").orderBy("draw", "text"))).where(F.col("place") <= each)
    sample = sorted((r["lang"], r["text"]) for r in best.select("lang", "text").collect())
    return train([t for _, t in sample], [x for x, _ in sample]) if sample else None


def predict(docs: DataFrame, model: ByteCnn | None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """docs' columns with lang_pred and score."""
    lettered = F.col(text).rlike(r"\p{L}")
    if model is None:
        return docs.withColumns({"lang_pred": F.lit(UNKNOWN), "score": F.lit(0.0)})
    bound_batches(docs.sparkSession)
    out = docs.drop("lang_pred", "score").withColumn("__lettered", F.coalesce(lettered, F.lit(False)))
    schema = out.schema
    at = schema.fieldNames().index(text)
    keep = [i for i, name in enumerate(schema.fieldNames()) if name != "__lettered"]
    result = ", ".join(f"`{schema[i].name}` {schema[i].dataType.simpleString()}" for i in keep) + ", lang_pred string, score double"

    def run(batches):
        parts = model.fused()
        names = np.array(model.labels, object)
        for whole in batches:
            for batch in slices(whole, text, SLICE):
                raw, off = utf8(batch.column(at))
                p = apply_model(model, parts, raw, off)
                known = batch.column(batch.num_columns - 1).to_numpy(zero_copy_only=False) & (np.diff(off) > 0)
                lang = np.where(known, names[p.argmax(axis=1)], UNKNOWN)
                score = np.where(known, p.max(axis=1), 0.0)
                yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in keep), pa.array(lang.tolist(), pa.string()), pa.array(score)], [*(schema[i].name for i in keep), "lang_pred", "score"])

    return out.mapInArrow(run, result)


def identify(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    """One row per document: doc_id, held_out, lang_pred, score."""
    scored = predict(docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")), fit(docs, doc_id, text, lang))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def keep_known(docs: DataFrame, least_score: float = 0.4, doc_id: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    """docs without the rows that have no letter or whose language is too uncertain."""
    # columns of the caller that have the names of predictions go through under others
    own = {c: f"__own_{i}" for i, c in enumerate(docs.columns) if c.lower() in ("lang_pred", "score")}
    known = fit(docs, doc_id, text, lang)
    scored = predict(docs.withColumnsRenamed(own), known, doc_id, text)
    kept = scored.where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least_score))
    return kept.select(*[F.col(own.get(c, c)).alias(c) for c in docs.columns])
