"""SQL surface: functions over bytes, aggregates over groups of them, table functions of chunks and of recipes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from regroup.config import ChunkSpec
from regroup.functions import kernels, varint
from regroup.functions.codecs import Codec, bwt_blocks, ibwt_blocks
from regroup.functions.delta import delta_decode, delta_encode


@F.pandas_udf(T.LongType())
def gz_len(body: pd.Series, level: pd.Series) -> pd.Series:
    return pd.Series([None if b is None else len(Codec("gzip", int(n)).encode(b)) for b, n in zip(body, level, strict=True)], dtype="Int64")


@F.pandas_udf(T.BinaryType())
def compress(body: pd.Series, codec: pd.Series) -> pd.Series:
    return pd.Series([None if b is None else Codec(c).encode(b) for b, c in zip(body, codec, strict=True)])


@F.pandas_udf(T.BinaryType())
def decompress(body: pd.Series, codec: pd.Series) -> pd.Series:
    return pd.Series([None if b is None else Codec(c).decode(b) for b, c in zip(body, codec, strict=True)])


@F.pandas_udf(T.BinaryType())
def delta(base: pd.Series, target: pd.Series) -> pd.Series:
    return pd.Series([delta_encode(a, b) for a, b in zip(base, target, strict=True)])


@F.pandas_udf(T.BinaryType())
def patch(base: pd.Series, script: pd.Series) -> pd.Series:
    return pd.Series([delta_decode(a, b) for a, b in zip(base, script, strict=True)])


@F.pandas_udf(T.BinaryType())
def bwt_bytes(body: pd.Series) -> pd.Series:
    """The sorted blocks of a value: for each, its length and row index, then its bytes."""

    def one(data):
        return b"".join(len(last).to_bytes(4, "little") + at.to_bytes(4, "little") + last for last, at in bwt_blocks(data))

    return pd.Series([None if b is None else one(b) for b in body])


@F.pandas_udf(T.BinaryType())
def unbwt_bytes(body: pd.Series) -> pd.Series:
    def one(data):
        blocks, at = [], 0
        while at < len(data):
            n, row = int.from_bytes(data[at : at + 4], "little"), int.from_bytes(data[at + 4 : at + 8], "little")
            blocks.append((data[at + 8 : at + 8 + n], row))
            at += 8 + n
        return ibwt_blocks(blocks)

    return pd.Series([None if b is None else one(b) for b in body])


@F.pandas_udf(T.ArrayType(T.LongType()))
def sf_bytes(body: pd.Series, slots: pd.Series) -> pd.Series:
    """Super-features of a value as one chunk, of four features each."""

    def one(data, n):
        raw = np.frombuffer(data, np.uint8)
        f = kernels.features(kernels.window_hashes(raw)[0], np.array([0]), np.array([len(raw)]), 4 * n)
        return kernels.super_features(f, n)[0].view(np.int64).tolist()

    return pd.Series([None if not b else one(b, int(n)) for b, n in zip(body, slots, strict=True)])


@F.pandas_udf(T.BinaryType())
def varint_bytes(values: pd.Series) -> pd.Series:
    return pd.Series([None if v is None else varint.encode(varint.zigzag(np.asarray(v, np.int64))) for v in values])


@F.pandas_udf(T.ArrayType(T.LongType()))
def unvarint_bytes(body: pd.Series) -> pd.Series:
    return pd.Series([None if b is None else varint.unzigzag(varint.decode(b)).tolist() for b in body])


# aggregates: a group meets in one task, so groups must be of a bounded size


@F.pandas_udf(T.LongType())
def compressed_size(body: pd.Series) -> int:
    """Bytes of a group's values, in the order of their bytes, as one gzip stream."""
    return len(Codec("gzip").encode(b"".join(sorted(b for b in body if b is not None))))


@F.pandas_udf(T.BinaryType())
def concat_ordered(body: pd.Series, place: pd.Series) -> bytes:
    """A group's values one after another, by place."""
    return b"".join(b for _, b in sorted(zip(place, body, strict=True), key=lambda x: x[0]) if b is not None)


@F.pandas_udf(T.BinaryType())
def bloom_bits(value: pd.Series) -> bytes:
    """A filter of 4096 bits with four probes over a group's values: groups of some hundreds."""
    bits = np.zeros(4096, bool)
    bits[kernels.bloom_places(value.dropna().to_numpy(np.int64), len(bits), 4).ravel()] = True
    return np.packbits(bits).tobytes()


@F.pandas_udf(T.BooleanType())
def bloom_has(bits: pd.Series, value: pd.Series) -> pd.Series:
    def one(b, v):
        held = np.unpackbits(np.frombuffer(b, np.uint8)).astype(bool)
        return bool(held[kernels.bloom_places(np.array([v], np.int64), len(held), 4)].all())

    return pd.Series([None if b is None or v is None else one(b, v) for b, v in zip(bits, value, strict=True)])


@F.udtf(returnType="off int, len int, fp string, sf array<bigint>")
class ChunkTable:
    """chunk_udtf(payload, avg): content-defined chunks of a value, with four super-features each."""

    def eval(self, payload: bytes, avg: int):
        import hashlib

        import numpy as np

        spec, raw = ChunkSpec(avg=avg), np.frombuffer(payload or b"", np.uint8)
        if not len(raw):
            return
        short, long = kernels.window_hashes(raw)
        ends = kernels.cuts_variable(long, spec.low, spec.avg, spec.high).astype(np.int64)
        begins = np.concatenate(([0], ends[:-1]))
        sf = kernels.super_features(kernels.features(short, begins, ends, 16), 4).view(np.int64)
        for a, b, own in zip(begins.tolist(), ends.tolist(), sf.tolist(), strict=True):
            yield a, b - a, hashlib.sha256(payload[a:b]).hexdigest(), own


@F.udtf(returnType="chunk_no bigint, stripe_no bigint, out_off bigint, byte_len bigint")
class RecipeTable:
    """recipe_udtf(codec, blob): the rows of one recipe segment of a pack."""

    def eval(self, codec: str, blob: bytes):
        import zlib

        from regroup.operators.recipe import unpack_recipe

        yield from zip(*(c.tolist() for c in unpack_recipe(codec, zlib.decompress(blob))), strict=True)


_FUNCTIONS = {
    "gz_len": gz_len, "compress_bytes": compress, "decompress_bytes": decompress, "delta_bytes": delta, "patch_bytes": patch, "bwt_bytes": bwt_bytes, "unbwt_bytes": unbwt_bytes, "sf_bytes": sf_bytes,
    "varint_bytes": varint_bytes, "unvarint_bytes": unvarint_bytes, "compressed_size": compressed_size, "concat_ordered": concat_ordered, "bloom_bits": bloom_bits, "bloom_has": bloom_has,
}


def register_all(spark: SparkSession) -> None:
    for name, f in _FUNCTIONS.items():
        spark.udf.register(name, f)
    spark.udtf.register("chunk_udtf", ChunkTable)
    spark.udtf.register("recipe_udtf", RecipeTable)


__all__ = ["ChunkTable", "RecipeTable", "register_all"]
