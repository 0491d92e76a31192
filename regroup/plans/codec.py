"""End to end: the regroup codec, its baselines, and the way back."""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.config import Config
from regroup.functions import delta as deltas
from regroup.functions import varint
from regroup.functions.codecs import Codec
from regroup.operators import cluster
from regroup.operators.dedup import first_copies
from regroup.operators.movers import join_stripes, move
from regroup.operators.packing import decode_frames, decompress_plain, encode_frames
from regroup.operators.positions import running_totals
from regroup.operators.recipe import layout_recipe, recipe_packs, recipe_rows, restore_recipe
from regroup.operators.segment import number_chunks, segment_stripes
from regroup.plans import costmodel
from regroup.plans.staging import stage, stage_last
from regroup.schema import PACKS

#: What the automatic mover reckons with: memory of a task, and a disk's bytes and positioned reads a second.
TASK_BYTES, DISK_BYTES_S, DISK_READS_S = 256 << 20, 108 << 20, 134
#: Followers that meet a copy of their leader in one task.
DELTA_GROUP = 2000


@dataclass
class Plan:
    """The metadata of one run: chunks, first copies, references, clusters, recipes. No bytes."""

    chunks: DataFrame
    unique: DataFrame
    refs: DataFrame
    assign: DataFrame
    layout: DataFrame
    restore: DataFrame


def analyse(stripes: DataFrame, cfg: Config) -> DataFrame:
    """The first reading: chunk metadata as a stage table."""
    return stage_last(lambda: number_chunks(stage(segment_stripes(stripes, cfg), "segments")), "chunks")


def plan(chunks: DataFrame, cfg: Config) -> Plan:
    """Dedup, clusters and both recipes from chunk metadata."""
    unique, refs = first_copies(chunks, "chunk_no", ["object_id"])
    unique, refs = stage(unique, "unique"), stage(refs, "refs")
    assign = stage_last(lambda: _clusters(unique, cfg), "assign")
    named = assign.select(F.col("scope").alias("object_id"), F.col("pos").alias("chunk_no"), F.col("leader").alias("leader_no"))
    layout = stage_last(lambda: layout_recipe(unique.select("object_id", "chunk_no", "stripe_no", "in_stripe", "byte_off", "byte_len").join(named, ["object_id", "chunk_no"])), "layout")
    restore = restore_recipe(layout, refs).join(chunks.select("object_id", "chunk_no", "stripe_no"), ["object_id", "chunk_no"])
    return Plan(chunks, unique, refs, assign, layout, stage(restore, "restore"))


def _clusters(unique: DataFrame, cfg: Config) -> DataFrame:
    rows = unique.select(F.col("object_id").alias("scope"), F.col("chunk_no").alias("pos"), "sf", "features")
    if cfg.matching == "none":
        return rows.select("scope", "pos", F.col("pos").alias("leader"), F.lit(None).cast("int").alias("via_slot"))
    if cfg.matching == "components":
        wide = rows.withColumn("sf", F.transform("sf", lambda v: F.xxhash64("scope", v)))
        one = wide.select(F.lit("").alias("scope"), F.xxhash64("scope", "pos").alias("pos"), F.struct("scope", "pos").alias("real"), "sf")
        found = cluster.cluster_components(one, cfg.n_slots).join(one.select("pos", "real"), "pos")
        return found.groupBy("leader").agg(F.min("real.pos").alias("head")).join(found, "leader").select("real.scope", "real.pos", F.col("head").alias("leader"), "via_slot")
    return cluster.METHODS[cfg.matching](rows, cfg.n_slots)


def codec_of(cfg: Config) -> Codec:
    return Codec(cfg.codec, cfg.level)


def mover_of(cfg: Config, p: Plan) -> str:
    """The configured mover; 'auto': the cheapest by the cost model for the largest object."""
    if cfg.mover != "auto":
        return cfg.mover
    per = p.layout.groupBy("object_id").agg(F.sum("byte_len").alias("size"), F.count("*").alias("n"))
    size, n = per.agg(F.max(F.struct("size", "n")).alias("x")).select("x.*").first()
    if not size:
        return "shuffle"
    tasks = p.layout.sparkSession.sparkContext.defaultParallelism
    return costmodel.choose_mover(size, max(1, size // n), TASK_BYTES, DISK_BYTES_S, DISK_READS_S, tasks)[0]


def block_of(cfg: Config) -> int | None:
    """The size of fixed chunks, whose recipes hold block numbers."""
    return cfg.chunks.avg if cfg.chunks.kind == "fixed" else None


def regroup_compress(stripes: DataFrame, cfg: Config, ready: Plan | None = None) -> DataFrame:
    """stripes -> pack: recipe segments and frames. The bytes are read twice. Where the recipe of all stripes is too large to broadcast they are shuffled
    by stripe to meet it, and then by frame; else by frame only."""
    p = ready or plan(analyse(stripes, cfg), cfg)
    frames = encode_frames(move(stripes, p.layout, mover_of(cfg, p), cfg.band_bytes), codec_of(cfg), cfg.frame_bytes)
    return recipe_packs(p.restore, block=block_of(cfg)).union(frames)


def regroup_decompress(packs: DataFrame, cfg: Config) -> DataFrame:
    """pack -> stripes, with the original bytes. The shuffle mover decodes frames to chunks; the others move the regrouped object's frames by the restore
    recipe, which is a layout like any other."""
    rows = stage(recipe_rows(packs), "recipe")
    if cfg.mover in ("shuffle", "auto"):
        return join_stripes(decode_frames(packs, rows, cfg.frame_bytes).select("object_id", "stripe_no", "chunk_no", "payload"))
    frames = stage(decompress_plain(packs), "frames")
    placed = running_totals(rows.withColumnRenamed("out_off", "there"), ["object_id", "chunk_no"], "byte_len", scope="object_id")
    part = F.floor(F.col("there") / F.lit(cfg.frame_bytes)).cast("int")
    there = placed.withColumn("part", part).join(frames.select("object_id", F.col("stripe_no").alias("part"), "base_offset"), ["object_id", "part"])
    layout = there.select("object_id", F.col("chunk_no").alias("out_no"), F.col("start").alias("out_off"), F.col("part").alias("stripe_no"), (F.col("there") - F.col("base_offset")).cast("int").alias("in_stripe"), F.col("byte_len").cast("int").alias("byte_len"))
    moved = move(frames, stage(layout, "back"), cfg.mover, cfg.band_bytes).select("object_id", F.col("out_no").alias("chunk_no"), "payload")
    return join_stripes(moved.join(rows.select("object_id", "chunk_no", "stripe_no"), ["object_id", "chunk_no"]))


def compress_dedup_only(stripes: DataFrame, cfg: Config) -> DataFrame:
    """Dedup, then the codec, in source order."""
    return regroup_compress(stripes, cfg.but(matching="none"))


def read_range(packs: DataFrame, cfg: Config, object_id: str, begin: int, end: int) -> DataFrame:
    """(object_id, payload) of bytes begin..end of the object: decodes the frames that hold them only."""
    rows = running_totals(recipe_rows(packs.where(F.col("object_id") == object_id)), ["object_id", "chunk_no"], "byte_len")
    placed = rows.withColumn("at", F.col("start")).withColumn("to", F.col("at") + F.col("byte_len"))
    hit = stage(placed.where((F.col("at") < end) & (F.col("to") > begin)), "range")
    got = decode_frames(packs, hit, cfg.frame_bytes)
    part = F.substring("payload", F.greatest(F.lit(begin) - F.col("at"), F.lit(0)).cast("int") + 1, (F.least(F.col("to"), F.lit(end)) - F.greatest(F.col("at"), F.lit(begin))).cast("int"))
    return join_stripes(got.select("object_id", F.lit(0).alias("stripe_no"), "chunk_no", part.alias("payload"))).select("object_id", "payload")


def delta_rows(stripes: DataFrame, p: Plan, primed: bool = False) -> DataFrame:
    """Every distinct chunk in source place: (object_id, chunk_no, base_no, byte_off, payload); base_no null: raw, else a script against the leader.

    A cluster of any size is dealt in groups of DELTA_GROUP followers, each with its own copy of the leader.
    """
    source_order = p.layout.withColumns({"out_no": F.col("chunk_no"), "out_off": F.col("byte_off")})
    bytes_ = move(stripes, source_order, "shuffle").withColumnRenamed("out_no", "chunk_no").drop("out_off")
    own = stage(bytes_.join(p.layout.select("object_id", "chunk_no", "leader_no", "byte_off"), ["object_id", "chunk_no"]), "payloads")
    sizes = own.groupBy("object_id", "leader_no").agg(F.count("*").alias("members")).where("members > 1")
    groups = F.ceil((F.col("members") - 1) / DELTA_GROUP)
    grouped = own.join(sizes.withColumn("groups", groups.cast("int")), ["object_id", "leader_no"])
    head = F.col("chunk_no") == F.col("leader_no")
    leaders = grouped.where(head).withColumn("group", F.explode(F.sequence(F.lit(0), F.col("groups") - 1)))
    followers = grouped.where(~head).withColumn("group", F.pmod(F.xxhash64("chunk_no"), F.col("groups")).cast("int"))

    def run(table: pa.Table) -> pa.Table:
        no, lead, body = (table.column(c).to_pylist() for c in ("chunk_no", "leader_no", "payload"))
        base = body[no.index(lead[0])]
        code = deltas.primed_encode if primed else deltas.delta_encode
        keep = [i for i, n in enumerate(no) if n != lead[i]]
        return pa.table({"object_id": pa.array([table.column("object_id")[0].as_py()] * len(keep), pa.string()), "chunk_no": pa.array([no[i] for i in keep], pa.int64()), "base_no": pa.array([lead[i] for i in keep], pa.int64()), "byte_off": table.column("byte_off").take(pa.array(keep, pa.int64())), "payload": pa.array([code(base, body[i]) for i in keep], pa.binary())})

    both = leaders.select(followers.columns).union(followers).select("object_id", "leader_no", "group", "chunk_no", "byte_off", "payload")
    scripts = both.groupBy("object_id", "leader_no", "group").applyInArrow(run, "object_id string, chunk_no bigint, base_no bigint, byte_off bigint, payload binary")
    raw = own.where(head).select("object_id", "chunk_no", F.lit(None).cast("long").alias("base_no"), "byte_off", "payload")
    return raw.union(scripts)


def delta_compress(stripes: DataFrame, cfg: Config, ready: Plan | None = None, primed: bool = False) -> DataFrame:
    """Similar chunks stay in place as scripts against their cluster's first chunk; then one codec pass in source order."""
    p = ready or plan(analyse(stripes, cfg), cfg)
    codec = codec_of(cfg)
    rows = stage(delta_rows(stripes, p, primed), "deltas")

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("chunk_no")
        import numpy as np

        no, base, body = (table.column(c).to_pylist() for c in ("chunk_no", "base_no", "payload"))
        head = varint.encode_recipe([np.array(no), np.array([-1 if b is None else b for b in base]), np.array([len(x) for x in body])])
        raw = len(head).to_bytes(4, "little") + head + b"".join(body)
        blob = codec.encode(raw)
        return pa.table({"object_id": table.column("object_id").slice(0, 1), "kind": ["delta"], "part": table.column("part").slice(0, 1), "raw_start": pa.array([0], pa.int64()), "codec": [codec.name], "raw_len": pa.array([sum(map(len, body))], pa.int64()), "comp_len": pa.array([len(blob)], pa.int64()), "blob": pa.array([blob], pa.binary())})

    keyed = rows.withColumn("part", F.floor(F.col("byte_off") / F.lit(cfg.frame_bytes))).drop("byte_off")
    frames = keyed.groupBy("object_id", "part").applyInArrow(run, PACKS)
    refs = p.refs.join(p.chunks.select("object_id", "chunk_no", "stripe_no", "byte_len"), ["object_id", "chunk_no"]).withColumnRenamed("first_no", "out_off")
    return recipe_packs(refs).union(frames)


def delta_decompress(packs: DataFrame, primed: bool = False) -> DataFrame:
    """Scripts need their leader's bytes, which are raw: one join, no chain."""

    def unpack(batches):
        for b in batches:
            for i in range(b.num_rows):
                raw = Codec(b.column(1)[i].as_py()).decode(b.column(2)[i].as_py())
                cut = 4 + int.from_bytes(raw[:4], "little")
                no, base, size = varint.decode_recipe(raw[4:cut])
                ends = (cut + size.cumsum()).tolist()
                body = [raw[e - n : e] for e, n in zip(ends, size.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([b.column(0)[i].as_py()] * len(body), pa.string()), pa.array(no), pa.array(base), pa.array(body, pa.binary())], ["object_id", "first_no", "base_no", "payload"])

    rows = stage(packs.where("kind = 'delta'").select("object_id", "codec", "blob").mapInArrow(unpack, "object_id string, first_no bigint, base_no bigint, payload binary"), "unpacked")
    raw = rows.where("base_no < 0").drop("base_no")
    paired = rows.where("base_no >= 0").join(raw.select("object_id", F.col("first_no").alias("base_no"), F.col("payload").alias("base")), ["object_id", "base_no"])

    def patch(batches):
        code = deltas.primed_decode if primed else deltas.delta_decode
        for b in batches:
            body = [code(x, y) for x, y in zip(b.column(2).to_pylist(), b.column(3).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(body, pa.binary())], ["object_id", "first_no", "payload"])

    whole = raw.union(paired.select("object_id", "first_no", "base", "payload").mapInArrow(patch, "object_id string, first_no bigint, payload binary"))
    refs = recipe_rows(packs).withColumnRenamed("out_off", "first_no").drop("byte_len")
    return join_stripes(refs.join(whole, ["object_id", "first_no"]).select("object_id", "stripe_no", "chunk_no", "payload"))
