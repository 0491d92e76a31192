"""Dense numbers and running totals over a global order, without a window that gathers all rows in one task."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructField, StructType

from regroup.plans.staging import narrow_side, stage

#: Scopes (three short columns each) that a broadcast may hold.
SCOPE_ROWS = 1 << 16


def running_totals(df: DataFrame, order: list[str], size: str, scope: str | None = None) -> DataFrame:
    """df with row_no (from 0) and start (sum of size before) in the given order; both begin anew in each scope, whose column leads the order.

    Rows are ranged by the order and written once, so ranges cannot change on a second reading. Each range is numbered on its own as it is
    written, so rows are shuffled once; one row per range, not per row, goes through a global window; scopes begin where their first row does.
    """
    at, kinds = df.columns.index(size), StructType([*df.schema.fields, StructField("__range", IntegerType()), StructField("__n", LongType()), StructField("__s", LongType())])

    def number(batches):
        rows = total = 0
        for b in batches:
            own = b.column(at).cast(pa.int64())
            after = pc.add(pc.cumulative_sum(pc.fill_null(own, 0)), total)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.arange(rows, rows + b.num_rows)), pc.subtract(after, own)], [*b.schema.names, "__n", "__s"])
            rows, total = rows + b.num_rows, after[-1].as_py() if b.num_rows else total

    ranged = stage(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__range", F.spark_partition_id()).mapInArrow(number, kinds), "ranged")
    sums = ranged.groupBy("__range").agg(F.count("*").alias("n"), F.sum(size).alias("s"))
    earlier = Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    base = sums.select(F.col("__range").alias("__r"), F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("n0"), F.coalesce(F.sum("s").over(earlier), F.lit(0)).alias("s0"))
    out = ranged.join(F.broadcast(base), F.col("__range") == F.col("__r")).withColumns({"row_no": F.col("__n") + F.col("n0"), "start": F.col("__s") + F.col("s0")}).drop("__range", "__r", "__n", "__s", "n0", "s0")
    if scope is None:
        return out
    first = stage(out.groupBy(F.col(scope).alias("__scope")).agg(F.min("row_no").alias("n0"), F.min("start").alias("s0")), "scopes")
    joined = out.join(narrow_side(first, SCOPE_ROWS), F.col(scope).eqNullSafe(F.col("__scope")))
    return joined.withColumns({"row_no": F.col("row_no") - F.col("n0"), "start": F.col("start") - F.col("s0")}).drop("__scope", "n0", "s0")
