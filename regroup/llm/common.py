"""What several operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, as a class for regular expressions.
SPACE = r"\x20\x09-\x0D"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def normal_space(text: Column) -> Column:
    """Each run of white space as one space; null as empty. Single spaces are left alone, which spares most replacements."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), rf"[\x09-\x0D][{SPACE}]*|\x20[{SPACE}]+", " ")


def held_out(doc_id: Column) -> Column:
    """Rows that no model may learn from."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0


#: Bytes of rows that Spark and a Python worker hand each other at once.
BATCH_BYTES = 4 << 20
_BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


def bound_batches(spark: SparkSession) -> None:
    """Arrow batches of about BATCH_BYTES in this session (a row is never cut): by default only their rows are bounded, so long texts make batches of tens of
    megabytes, of which the executor and its Python workers hold several copies. Left set, since a plan reads it when it runs."""
    if not 0 < spark._jsparkSession.sessionState().conf().arrowMaxBytesPerBatch() <= BATCH_BYTES:
        spark.conf.set(_BATCH, str(BATCH_BYTES))


def free_name(name: str, taken: list[str], prefix: str = "mix_") -> str:
    """name, or with as many prefixes as it takes to clash with no other column (letter case does not count)."""
    known = {c.lower() for c in taken}
    while name.lower() in known:
        name = prefix + name
    return name
