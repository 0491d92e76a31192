"""Objects as files in a folder that all executors reach: written stripe by stripe, read by ranges, never as a whole."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from regroup.plans.staging import stage
from regroup.schema import MOVED, STRIPES


def open_store(uri: str):
    """The file system of an address and the path in it: any that Arrow knows; file:/x and plain paths are local."""
    from pyarrow import fs

    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri.removeprefix("file:").lstrip("/")
    return fs.FileSystem.from_uri(uri) if "://" in uri else (fs.LocalFileSystem(), uri)


def export_objects(stripes: DataFrame, folder: str) -> DataFrame:
    """Write every stripe as a file folder/object_id/stripe_no; returns (object_id, stripe_no, path, length). A task that is run again writes the same."""

    def run(batches):
        store, base = open_store(folder)
        for b in batches:
            paths, sizes = [], []
            for o, s, x in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                store.create_dir(f"{base}/{o}", recursive=True)
                with store.open_output_stream(f"{base}/{o}/{s:08d}") as f:
                    f.write(x or b"")
                paths.append(f"{folder}/{o}/{s:08d}")
                sizes.append(len(x or b""))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(paths, pa.string()), pa.array(sizes, pa.int64())], ["object_id", "stripe_no", "path", "length"])

    return stage(stripes.select("object_id", "stripe_no", "payload").mapInArrow(run, "object_id string, stripe_no int, path string, length bigint"), "exported")


def list_files(spark: SparkSession, path: str) -> DataFrame:
    """(path, length) of the files below a path; their bytes are not read."""
    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("path", "length")


def read_stripes(files: DataFrame, stripe_bytes: int) -> DataFrame:
    """files(path, length) of any length -> stripes, each read by one seek in the task that needs it; an object is a file."""
    ranges = files.where("length > 0").select("path", "length", F.posexplode(F.sequence(F.lit(0).cast("long"), F.col("length") - 1, F.lit(stripe_bytes).cast("long"))).alias("no", "off"))
    spread = ranges.repartition("path", "no")

    def run(batches):
        for b in batches:
            body = []
            for path, length, off in zip(*(b.column(i).to_pylist() for i in (0, 1, 3)), strict=True):
                store, at = open_store(path)
                with store.open_input_file(at) as f:
                    f.seek(off)
                    body.append(f.read(min(stripe_bytes, length - off)))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2).cast(pa.int32()), b.column(3), pa.array(body, pa.binary())], ["object_id", "stripe_no", "base_offset", "payload"])

    return spread.select("path", "length", "no", "off").mapInArrow(run, STRIPES)


def move_by_seek(files: DataFrame, layout: DataFrame) -> DataFrame:
    """files(object_id, stripe_no, path) and a layout -> its chunks, one positioned read each, in layout order inside a task."""
    where = layout.join(files.select("object_id", "stripe_no", "path"), ["object_id", "stripe_no"])

    def run(batches):
        held: dict = {}
        for b in batches:
            body = []
            for path, at, n in zip(*(b.column(i).to_pylist() for i in (3, 4, 5)), strict=True):
                if path not in held:
                    if len(held) >= 64:
                        held.pop(next(iter(held))).close()
                    store, place = open_store(path)
                    held[path] = store.open_input_file(place)
                held[path].seek(at)
                body.append(held[path].read(n))
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(3)), pa.array(body, pa.binary())], ["object_id", "out_no", "out_off", "payload"])

    rows = where.select("object_id", "out_no", "out_off", "path", "in_stripe", "byte_len").repartitionByRange("object_id", "out_no").sortWithinPartitions("object_id", "out_no")
    return rows.mapInArrow(run, MOVED)
