"""Frames of compressed chunks, and packs as tables or files."""

from __future__ import annotations

import json
from dataclasses import asdict

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from regroup.config import Config
from regroup.functions.codecs import Codec
from regroup.schema import MOVED, PACKS

MAGIC, VERSION = "regroup", 1


def encode_frames(moved: DataFrame, codec: Codec, frame_bytes: int) -> DataFrame:
    """moved(object_id, out_no, out_off, payload) -> frames. A frame holds the chunks that begin in one range of frame_bytes: the payload's
    one shuffle brings them together, a task compresses them in order, and nothing else is written between."""
    return _framed(moved, {"": codec}, frame_bytes, PACKS)


def encode_each(moved: DataFrame, codecs: dict[str, Codec], frame_bytes: int) -> DataFrame:
    """Frames by several codecs, there and back in one task, after one shuffle: frames with variant, the codec's label. The first codec's frames are
    all given out; another's only where it comes back as other bytes than the first's does."""
    return _framed(moved, codecs, frame_bytes, f"{PACKS}, variant string")


def _framed(moved: DataFrame, codecs: dict[str, Codec], frame_bytes: int, schema: str) -> DataFrame:
    names = [x.split()[0] for x in schema.split(", ")]

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("out_no")
        raw = b"".join(table.column("payload").to_pylist())
        labels, blobs, first = [], [], None
        for label, codec in codecs.items():
            blob = codec.encode(raw)
            back = codec.decode(blob) if len(codecs) > 1 else None
            if not labels or back != first:
                first = back if not labels else first
                labels.append(label)
                blobs.append(blob)
        n = len(labels)
        same = {c: pa.repeat(table.column(x)[0], n) for c, x in (("object_id", "object_id"), ("part", "part"), ("raw_start", "out_off"))}
        own = {"kind": ["frame"] * n, "codec": [codecs[x].name for x in labels], "raw_len": pa.array([len(raw)] * n, pa.int64()), "comp_len": pa.array([len(x) for x in blobs], pa.int64()), "blob": pa.array(blobs, pa.binary()), "variant": labels}
        return pa.table(same | own).select(names)

    rows = moved.select("object_id", "out_no", "out_off", "payload", F.floor(F.col("out_off") / F.lit(frame_bytes)).alias("part"))
    return rows.groupBy("object_id", "part").applyInArrow(run, schema)


def decode_frames(packs: DataFrame, wanted: DataFrame, frame_bytes: int) -> DataFrame:
    """wanted(object_id, out_off, byte_len, ...) -> + payload. Only frames that are wanted are decoded, each once, to its distinct chunks; references to a
    chunk meet it in a join that adaptive execution can split, however many there are."""
    distinct = wanted.select("object_id", "out_off", "byte_len").distinct().withColumn("part", F.floor(F.col("out_off") / F.lit(frame_bytes)))
    lists = distinct.groupBy("object_id", "part").agg(F.collect_list(F.struct("out_off", "byte_len")).alias("asked"))
    frames = packs.where("kind = 'frame'").select("object_id", "part", "raw_start", "codec", "blob").join(lists, ["object_id", "part"])

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                raw, base = Codec(b.column(2)[i].as_py()).decode(b.column(3)[i].as_py()), b.column(1)[i].as_py()
                off, size = (x.to_pylist() for x in b.column(4)[i].values.flatten())
                body = [raw[o - base : o - base + n] for o, n in zip(off, size, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array([b.column(0)[i].as_py()] * len(off), pa.string()), pa.array(off, pa.int64()), pa.array(body, pa.binary())], ["object_id", "out_off", "payload"])

    chunks = frames.select("object_id", "raw_start", "codec", "blob", "asked").mapInArrow(run, "object_id string, out_off bigint, payload binary")
    return wanted.join(chunks, ["object_id", "out_off"])


def compress_plain(stripes: DataFrame, codec: Codec, frame_bytes: int) -> DataFrame:
    """The codec alone, in source order, with the same framing."""
    own = stripes.select("object_id", F.col("base_offset").alias("out_no"), F.col("base_offset").alias("out_off"), "payload")
    return encode_frames(own, codec, frame_bytes)


def decompress_plain(packs: DataFrame) -> DataFrame:
    """Frames in order as stripes of the object."""

    def run(batches):
        for b in batches:
            raw = [Codec(c).decode(x) for c, x in zip(b.column(3).to_pylist(), b.column(4).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1).cast(pa.int32()), b.column(2), pa.array(raw, pa.binary())], ["object_id", "stripe_no", "base_offset", "payload"])

    return packs.where("kind = 'frame'").select("object_id", "part", "raw_start", "codec", "blob").mapInArrow(run, "object_id string, stripe_no int, base_offset bigint, payload binary")


def write_pack(packs: DataFrame, path: str, cfg: Config | None = None) -> None:
    """One header row with magic, version and settings; then, by object, recipe rows before frames. Blobs are compressed already."""
    told = json.dumps({"magic": MAGIC, "version": VERSION} | ({} if cfg is None else asdict(cfg))).encode()
    head = packs.sparkSession.createDataFrame([("", "header", -1, 0, "json", len(told), len(told), bytearray(told))], PACKS)
    body = packs.repartition("object_id").sortWithinPartitions("object_id", F.col("kind").desc(), "part")
    head.coalesce(1).union(body).write.option("compression", "uncompressed").parquet(path)


def pack_header(spark: SparkSession, path: str) -> dict:
    """The header of a pack; an error if it is none, or of a version that is not known."""
    row = spark.read.schema(PACKS).parquet(path).where("kind = 'header'").first()
    told = json.loads(bytes(row.blob)) if row else {}
    if told.get("magic") != MAGIC or told.get("version") != VERSION:
        raise ValueError(f"{path} holds no pack of version {VERSION}")
    return told


def read_pack(spark: SparkSession, path: str) -> DataFrame:
    pack_header(spark, path)
    return spark.read.schema(PACKS).parquet(path).where("kind <> 'header'")


def write_meta(df: DataFrame, path: str, by: list[str]) -> None:
    df.write.partitionBy(*by).parquet(path)


__all__ = ["MOVED", "compress_plain", "decode_frames", "decompress_plain", "encode_frames", "pack_header", "read_pack", "write_meta", "write_pack"]
