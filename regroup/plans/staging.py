"""Stage tables: cut a lineage by writing Parquet where every executor can read it.

A stage table survives the loss of executors (unlike a local checkpoint), is columnar, so later readers prune
columns, and has a known size, so Spark can choose its joins from real statistics.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own_folder: str | None = None
#: Stage tables written since stage_last() began, if it did.
_made: list[DataFrame] | None = None


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; a temporary one only where none is set (tests)."""
    global _own_folder
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    if _own_folder is None:
        _own_folder = "file://" + tempfile.mkdtemp(prefix="regroup-stage-")
    return _own_folder


#: Removes a query's shuffle files when it ends: a stage table never runs its plan again.
_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def setting(spark: SparkSession, values: dict[str, str]):
    """The session's settings for what runs inside."""
    before = {k: spark.conf.get(k, None) for k in values}
    try:
        for k, v in values.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def stage(df: DataFrame, name: str = "stage", **options) -> DataFrame:
    """Write df as a stage table, with options of the writer, and read it back. Deleted by release(), or when the driver's JVM ends."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/regroup/{name}-{uuid.uuid4().hex}"
    schema = df.schema
    with setting(spark, {_CLEAN: "true"}):
        df.write.options(compression="zstd", **options).parquet(path)
    where, files = _located(spark, path)
    files.deleteOnExit(where)
    out = spark.read.schema(schema).parquet(path)
    out._stage_path = path
    if _made is not None:
        _made.append(out)
    return out


def stage_last(build: Callable[[], DataFrame], name: str = "stage") -> DataFrame:
    """Stage what build() returns, then release the stage tables that were written on the way."""
    global _made
    outer, _made = _made, []
    try:
        out = stage(build(), name)
    finally:
        made, _made = _made, outer
    release(*(t for t in made if t is not out))
    if outer is not None:
        outer.append(out)
    return out


@contextmanager
def scratch():
    """Stage tables written inside are released at the end."""
    global _made
    outer, _made = _made, []
    try:
        yield
    finally:
        made, _made = _made, outer
        release(*made)


def _located(spark: SparkSession, path: str):
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where, where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def release(*tables: DataFrame) -> None:
    """Delete stage tables that nothing will read again."""
    for t in tables:
        drop_folder(t.sparkSession, t._stage_path)


def drop_folder(spark: SparkSession, path: str) -> None:
    where, files = _located(spark, path)
    files.delete(where, True)


def narrow_side(df: DataFrame, max_rows: int) -> DataFrame:
    """df with a broadcast hint if a count shows at most max_rows rows; else df as it is, for a shuffled join.

    df should be a stage table, whose count reads footers only.
    """
    return F.broadcast(df) if df.count() <= max_rows else df
