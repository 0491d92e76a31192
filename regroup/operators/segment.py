"""Cutting objects into chunks, with fingerprints, features and super-features, in one reading of the bytes."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from regroup.config import ChunkSpec, Config
from regroup.functions import kernels
from regroup.plans.staging import narrow_side, stage
from regroup.schema import CHUNK_META

#: Ends of stripes (63 bytes each) that a broadcast may hold.
HALO_ROWS = 1 << 20


def cut(raw: np.ndarray, spec: ChunkSpec, hashes: np.ndarray | None = None, seed: int = 17) -> np.ndarray:
    """Ends of the chunks of one stripe."""
    if spec.kind == "fixed":
        return kernels.cuts_fixed(len(raw), spec.avg)
    return kernels.cuts_variable(kernels.window_hashes(raw, seed)[1] if hashes is None else hashes, spec.low, spec.avg, spec.high)


def segment_stripes(stripes: DataFrame, cfg: Config) -> DataFrame:
    """stripes -> one row per chunk, without its bytes: place, fingerprint, features, super-features.

    A chunk ends at the edge of its stripe at the latest: one more cut per stripe than a reading of the whole object would make. With a halo the
    windows at the start of a stripe are whole, so cuts there are where a reading of the whole object would find them.
    """
    spec, n, slots, seed, bits = cfg.chunks, cfg.n_features, cfg.n_slots, cfg.seed, cfg.sample_bits

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                payload = batch.column(3)[i].as_py() or b""
                raw = np.frombuffer(payload, np.uint8)
                before = batch.column(4)[i].as_py() or b""
                short, long = (x[len(before) :] for x in kernels.window_hashes(np.frombuffer(before + payload, np.uint8), seed))
                ends = cut(raw, spec, long)
                begins = np.concatenate(([0], ends[:-1])).astype(np.int64)[: len(ends)]
                f = kernels.features(short, begins, ends, n, seed, bits)
                sf = kernels.super_features(f, slots)
                k = len(ends)
                rep = lambda j: pa.array([batch.column(j)[i].as_py()] * k, batch.schema.field(j).type)  # noqa: B023, E731
                lists = lambda x: pa.ListArray.from_arrays(pa.array(np.arange(k + 1, dtype=np.int32) * x.shape[1]), pa.array(x.ravel().astype(np.int64)))  # noqa: B023, E731
                fp = [hashlib.sha256(payload[a:b]).hexdigest() for a, b in zip(begins.tolist(), ends.tolist(), strict=True)]
                base = batch.column(2)[i].as_py()
                yield pa.RecordBatch.from_arrays(
                    [rep(0), rep(1), pa.array(np.arange(k, dtype=np.int32)), pa.array(begins.astype(np.int32)), pa.array(begins + base), pa.array((ends - begins).astype(np.int32)), pa.array(fp, pa.string()), lists(f), lists(sf.view(np.int64))],
                    ["object_id", "stripe_no", "stripe_chunk", "in_stripe", "byte_off", "byte_len", "fp", "features", "sf"],
                )

    names = ["object_id", "stripe_no", "base_offset", "payload"]
    if cfg.seam != "halo":
        return stripes.select(*names, F.lit(None).cast("binary").alias("before")).mapInArrow(run, CHUNK_META)
    reach = kernels.CUT_WINDOW - 1
    tails = stage(stripes.select(F.col("object_id").alias("o"), (F.col("stripe_no") + 1).alias("s"), F.expr(f"substring(payload, -{reach})").alias("before")), "tails")
    both = stripes.join(narrow_side(tails, HALO_ROWS), (F.col("object_id") == F.col("o")) & (F.col("stripe_no") == F.col("s")), "left")
    return both.select(*names, "before").mapInArrow(run, CHUNK_META)


def number_chunks(meta: DataFrame) -> DataFrame:
    """Add chunk_no, dense in each object: numbers inside a stripe plus the chunks of earlier stripes (one row per stripe)."""
    per = meta.groupBy("object_id", "stripe_no").agg(F.count("*").alias("k"))
    earlier = Window.partitionBy("object_id").orderBy("stripe_no").rowsBetween(Window.unboundedPreceding, -1)
    base = per.select("object_id", "stripe_no", F.coalesce(F.sum("k").over(earlier), F.lit(0)).alias("first_chunk"))
    return meta.join(base, ["object_id", "stripe_no"]).withColumn("chunk_no", F.col("first_chunk") + F.col("stripe_chunk")).drop("first_chunk", "stripe_chunk")


def chunk_fixed(df: DataFrame, keys: list[str], payload: Column, size: int = 8192) -> DataFrame:
    """Fixed chunks of each row's bytes with built-in functions only: keys, chunk_no, off, len, payload."""
    body = df.select(*keys, payload.alias("p")).withColumn("n", F.octet_length("p"))
    cut_ = body.where("n > 0").select(*keys, "p", "n", F.posexplode(F.sequence(F.lit(0), F.col("n") - 1, F.lit(size))).alias("chunk_no", "off"))
    return cut_.select(*keys, F.col("chunk_no").cast("long").alias("chunk_no"), F.col("off").cast("long").alias("off"), F.least(F.lit(size), F.col("n") - F.col("off")).cast("long").alias("len"), F.substring("p", F.col("off") + 1, F.lit(size)).alias("payload"))


def chunk_records(df: DataFrame, keys: list[str], text: str, sep: str | None = None) -> DataFrame:
    """A chunk is a record: the row itself, or each part of its text between separators."""
    body = F.coalesce(F.col(text), F.lit(""))
    if sep is None:
        return df.select(*keys, F.lit(0).cast("long").alias("chunk_no"), body.alias("chunk"))
    return df.select(*keys, F.posexplode(F.split(body, sep, -1)).alias("chunk_no", "chunk")).withColumn("chunk_no", F.col("chunk_no").cast("long"))


def chunk_auto(stripes: DataFrame, cfg: Config, fraction: float = 0.2) -> str:
    """'fixed' or 'variable', whichever removes more duplicates in a sample of stripes."""
    sample = stripes.where(F.pmod(F.xxhash64("object_id", "stripe_no"), F.lit(1000)) < int(1000 * fraction))
    sample = stripes if sample.isEmpty() else sample
    out = {}
    for kind in ("fixed", "variable"):
        meta = segment_stripes(sample, cfg.but(chunks=ChunkSpec(kind, cfg.chunks.avg), n_features=4, n_slots=1))
        row = meta.groupBy("fp").agg(F.sum("byte_len").alias("all"), F.max("byte_len").alias("once")).agg(F.sum("all"), F.sum("once")).first()
        out[kind] = (row[0] or 1) / (row[1] or 1)
    return max(out, key=lambda k: (out[k], k))
