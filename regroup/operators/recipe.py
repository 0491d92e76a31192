"""Layout and restore recipes."""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.functions import varint
from regroup.operators.positions import running_totals
from regroup.schema import PACKS

#: Chunks of one recipe segment.
SEGMENT = 1 << 16


def layout_recipe(chunks: DataFrame) -> DataFrame:
    """chunks(object_id, chunk_no, leader_no, byte_len, ...) of distinct chunks -> + out_no, out_off.

    A cluster stands where its first member stood; its members follow in source order.
    """
    placed = running_totals(chunks.withColumn("size", F.col("byte_len").cast("long")), ["object_id", "leader_no", "chunk_no"], "size", scope="object_id")
    return placed.drop("size").withColumnsRenamed({"row_no": "out_no", "start": "out_off"})


def restore_recipe(layout: DataFrame, refs: DataFrame) -> DataFrame:
    """refs(object_id, chunk_no, first_no) -> where each source chunk sits in the regrouped object; copies share a place."""
    there = layout.select("object_id", F.col("chunk_no").alias("first_no"), "out_no", "out_off", "byte_len")
    return refs.join(there, ["object_id", "first_no"]).drop("first_no")


def validate_recipes(layout: DataFrame, restore: DataFrame) -> DataFrame:
    """One row an object: violations of density, tiling and inverse (all 0 if the recipes are right). Neighbours meet by their numbers, so no task orders
    an object."""
    after = layout.select("object_id", (F.col("out_no") - 1).alias("out_no"), F.col("out_off").alias("next"))
    tiles = layout.join(after, ["object_id", "out_no"], "left")
    places = F.count_distinct("out_no")
    by_layout = tiles.groupBy("object_id").agg(
        (F.max("out_no") + 1 - places + F.count("*") - places).alias("not_dense"), F.sum(F.coalesce((F.col("next") != F.col("out_off") + F.col("byte_len")).cast("int"), F.lit(0))).alias("gaps")
    )
    inverse = restore.join(layout.select("object_id", "out_no", F.col("out_off").alias("o2"), F.col("byte_len").alias("l2")), ["object_id", "out_no"], "left")
    lost = inverse.groupBy("object_id").agg(F.sum((~(F.col("out_off").eqNullSafe(F.col("o2")) & F.col("byte_len").eqNullSafe(F.col("l2")))).cast("int")).alias("not_inverse"))
    return by_layout.join(lost, "object_id", "full_outer")


def pack_recipe(no: np.ndarray, stripe: np.ndarray, off: np.ndarray, size: np.ndarray, block: int | None = None) -> bytes:
    """Consecutive chunks as bytes. Places are offsets; with block, the size of fixed chunks, they are block numbers and what short blocks before add to
    them, and lengths are kept of short blocks only."""
    if not block:
        return varint.encode_recipe([no, stripe, off, size])
    past, odd, turn = off % block, np.flatnonzero(size != block), np.flatnonzero(np.diff(stripe, prepend=-1))
    step = np.flatnonzero(np.diff(past, prepend=0))
    return varint.encode_recipe([no[:1], turn, stripe[turn], off // block, step, past[step], odd, size[odd], np.array([block, len(no)])])


def _spread(place: np.ndarray, value: np.ndarray, n: int) -> np.ndarray:
    """n values of which value[i] holds from place[i] on; 0 before the first."""
    which = np.searchsorted(place, np.arange(n), "right") - 1
    return np.where(which < 0, 0, value[np.maximum(which, 0)] if len(value) else 0)


def unpack_recipe(kind: str, raw: bytes) -> list[np.ndarray]:
    """chunk_no, stripe_no, out_off and byte_len; kind: blocks or offsets."""
    cols = varint.decode_recipe(raw)
    if kind != "blocks":
        return cols
    first, turn, stripe, number, step, past, odd, short, (block, n) = cols
    size = np.full(n, block, np.int64)
    size[odd] = short
    return [first[0] + np.arange(n), _spread(turn, stripe, n), number * block + _spread(step, past, n), size]


def recipe_packs(restore: DataFrame, segment: int = SEGMENT, block: int | None = None) -> DataFrame:
    """restore(object_id, chunk_no, stripe_no, out_off, byte_len) -> recipe rows of the pack, compressed; block: the size of fixed chunks."""
    kind = "blocks" if block else "offsets"

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("chunk_no")
        raw = pack_recipe(*(table.column(c).to_numpy().astype(np.int64) for c in ("chunk_no", "stripe_no", "out_off", "byte_len")), block)
        blob = zlib.compress(raw, 6)
        return pa.table({"object_id": table.column("object_id").slice(0, 1), "kind": ["recipe"], "part": table.column("part").slice(0, 1), "raw_start": pa.array([0], pa.int64()), "codec": [kind], "raw_len": pa.array([len(raw)], pa.int64()), "comp_len": pa.array([len(blob)], pa.int64()), "blob": pa.array([blob], pa.binary())})

    rows = restore.select("object_id", "chunk_no", "stripe_no", "out_off", "byte_len", F.floor(F.col("chunk_no") / segment).alias("part"))
    return rows.groupBy("object_id", "part").applyInArrow(run, PACKS)


def recipe_rows(packs: DataFrame) -> DataFrame:
    """The restore recipe of a pack as rows."""

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                cols = unpack_recipe(batch.column(1)[i].as_py(), zlib.decompress(batch.column(2)[i].as_py()))
                yield pa.RecordBatch.from_arrays([pa.array([batch.column(0)[i].as_py()] * len(cols[0]), pa.string()), *(pa.array(c) for c in cols)], ["object_id", "chunk_no", "stripe_no", "out_off", "byte_len"])

    return packs.where("kind = 'recipe'").select("object_id", "codec", "blob").mapInArrow(run, "object_id string, chunk_no bigint, stripe_no bigint, out_off bigint, byte_len bigint")


def recipe_overhead(packs: DataFrame) -> DataFrame:
    """Recipe bytes, object bytes and their ratio, by object."""
    raw = F.sum(F.when(F.col("kind") != "recipe", F.col("raw_len")))
    return packs.groupBy("object_id").agg(F.sum(F.when(F.col("kind") == "recipe", F.col("comp_len"))).alias("recipe_bytes"), F.sum(F.when(F.col("kind") == "recipe", F.col("raw_len"))).alias("recipe_raw"), raw.alias("frame_bytes"))
