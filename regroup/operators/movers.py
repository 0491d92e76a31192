"""Bringing chunks into layout order: in memory, chunk by chunk, in passes over output bands, or by one shuffle."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.plans.staging import stage
from regroup.schema import MOVED, STRIPES

#: Bytes of an object's stripes that one task of the mover in memory holds, about.
HELD_BYTES = 32 << 20
#: Readings that the mover in passes makes at most.
PASSES = 4


def _slices(stripes: DataFrame, layout: DataFrame) -> DataFrame:
    """One reading of the stripes, each with the list of its chunks that are wanted (bounded by the stripe)."""
    wanted = layout.groupBy("object_id", "stripe_no").agg(F.collect_list(F.struct("out_no", "out_off", "in_stripe", "byte_len")).alias("wanted"))

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                payload = batch.column(1)[i].as_py()
                flat = batch.column(2)[i].values
                no, off, at, size = (flat.field(j).to_numpy().astype(np.int64) for j in range(4))
                parts = [payload[a : a + n] for a, n in zip(at.tolist(), size.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([batch.column(0)[i].as_py()] * len(parts), pa.string()), pa.array(no), pa.array(off), pa.array(parts, pa.binary())], ["object_id", "out_no", "out_off", "payload"])

    return stripes.join(wanted, ["object_id", "stripe_no"]).select("object_id", "payload", "wanted").mapInArrow(run, MOVED)


def move_shuffle(stripes: DataFrame, layout: DataFrame) -> DataFrame:
    """Each stripe is read once; its chunks go to their output range in one shuffle, made by whoever encodes or writes the result."""
    return _slices(stripes, layout)


def move_in_memory(stripes: DataFrame, layout: DataFrame, held_bytes: int = HELD_BYTES) -> DataFrame:
    """A task holds an object and gives out its chunks in order. An object over held_bytes is held by several tasks, each with a share of the stripes."""
    size = stripes.groupBy("object_id").agg(F.sum(F.octet_length("payload")).alias("n")).agg(F.max("n")).first()[0] or 0
    shares = -(-size // held_bytes) or 1
    share = F.pmod(F.xxhash64("stripe_no"), F.lit(shares)).alias("share")

    def run(own: pd.DataFrame, want: pd.DataFrame) -> pd.DataFrame:
        held = dict(zip(own.stripe_no, own.payload, strict=True))
        want = want.sort_values("out_no")
        body = [held[s][a : a + n] for s, a, n in zip(want.stripe_no, want.in_stripe, want.byte_len, strict=True)]
        return pd.DataFrame({"object_id": want.object_id.to_numpy(), "out_no": want.out_no.to_numpy(), "out_off": want.out_off.to_numpy(), "payload": body})

    left = stripes.select("object_id", F.col("stripe_no").cast("int").alias("stripe_no"), "payload").withColumn("share", share).groupBy("object_id", "share")
    right = layout.select("object_id", "out_no", "out_off", F.col("stripe_no").cast("int").alias("stripe_no"), "in_stripe", "byte_len").withColumn("share", share).groupBy("object_id", "share")
    return left.cogroup(right).applyInPandas(run, MOVED)


def move_per_chunk(stripes: DataFrame, layout: DataFrame) -> DataFrame:
    """One positioned read per chunk: a join on the stripe and a slice of its bytes for each layout row."""
    both = layout.join(stripes.select("object_id", "stripe_no", F.col("payload").alias("stripe")), ["object_id", "stripe_no"])
    return both.select("object_id", "out_no", "out_off", F.substring("stripe", F.col("in_stripe") + 1, F.col("byte_len")).alias("payload"))


def bands(layout: DataFrame, band_bytes: int) -> int:
    """Passes that bands of so many output bytes need."""
    top = layout.agg(F.max(F.col("out_off"))).first()[0]
    return 1 if top is None else int(top // band_bytes) + 1


def move_multipass(stripes: DataFrame, layout: DataFrame, band_bytes: int, most: int = PASSES) -> DataFrame:
    """One sequential reading of the stripes per output band; a chunk belongs to the band of its first byte. A pass is written before the next one begins.

    No task holds a band, so where bands are more than most passes, a pass fills several neighbouring ones: readings do not grow with the object.
    """
    n = bands(layout, band_bytes)
    wide, out = band_bytes * -(-n // most), None
    for p in range(-(-n // -(-n // most))):
        part = _slices(stripes, layout.where(F.floor(F.col("out_off") / wide) == p))
        part = stage(part, "pass") if n > 1 else part
        out = part if out is None else out.union(part)
    return out


def move(stripes: DataFrame, layout: DataFrame, mover: str = "shuffle", band_bytes: int | None = None) -> DataFrame:
    if mover == "multipass":
        return move_multipass(stripes, layout, band_bytes or 64 << 20)
    return {"shuffle": move_shuffle, "memory": move_in_memory, "per_chunk": move_per_chunk}[mover](stripes, layout)


def join_stripes(pieces: DataFrame) -> DataFrame:
    """pieces(object_id, stripe_no, chunk_no, payload) -> stripes, with their offsets."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("chunk_no")
        body = b"".join(table.column("payload").to_pylist())
        return pa.table({"object_id": table.column("object_id").slice(0, 1), "stripe_no": table.column("stripe_no").slice(0, 1).cast(pa.int32()), "base_offset": table.column("base_offset").slice(0, 1), "payload": pa.array([body], pa.binary())})

    return pieces.withColumn("base_offset", F.lit(0).cast("long")).groupBy("object_id", "stripe_no").applyInArrow(run, STRIPES)


def object_digests(stripes: DataFrame) -> DataFrame:
    """(object_id, n_bytes, sha256) of whole objects, which must fit in a task: for objects of the size of a file; same_bytes compares larger ones."""
    import hashlib

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("stripe_no")
        h, n = hashlib.sha256(), 0
        for x in table.column("payload"):
            part = x.as_py() or b""
            h.update(part)
            n += len(part)
        return pa.table({"object_id": table.column("object_id").slice(0, 1), "n_bytes": pa.array([n], pa.int64()), "sha256": [h.hexdigest()]})

    return stripes.groupBy("object_id").applyInArrow(run, "object_id string, n_bytes bigint, sha256 string")


def same_bytes(before: DataFrame, after: DataFrame) -> DataFrame:
    """(object_id, raw_bytes, lossless): stripes are hashed where they are and compared one by one, so no task sees an object as a whole."""
    marked = lambda df, c: df.where(F.octet_length("payload") > 0).select("object_id", "stripe_no", F.octet_length("payload").alias(f"{c}_n"), F.sha2("payload", 256).alias(c))
    both = marked(before, "a").join(marked(after, "b"), ["object_id", "stripe_no"], "full_outer")
    return both.groupBy("object_id").agg(F.sum("a_n").alias("raw_bytes"), F.min(F.col("a").eqNullSafe(F.col("b"))).alias("lossless"))
