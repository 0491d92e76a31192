"""Memory of a Python worker."""

from __future__ import annotations

import tracemalloc

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from regroup.llm import language_id as li


def _model() -> li.ByteCnn:
    rng = np.random.default_rng(1)
    tables = {w: rng.normal(0, 1, (w, 256, li.FILTERS)).astype(np.float32) for w in li.WIDTHS}
    n = li.FILTERS * len(li.WIDTHS)
    return li.ByteCnn(["a", "b"], tables, np.zeros(n, np.float32), rng.normal(0, 1, (n, 2)).astype(np.float32), np.zeros(2, np.float32))


def test_the_fused_table_needs_little_beside_itself():
    model = _model()
    tracemalloc.start()
    got, scale = model.fused()
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 2 * got.nbytes
    two, three, four = (model.tables[w] for w in li.WIDTHS)
    pair = lambda t, i: (t[i][:, None, :] + t[i + 1][None, :, :]).reshape(65536, -1)
    whole = np.concatenate([pair(two, 0), pair(three, 0), pair(four, 0), np.repeat(three[2], 256, axis=0), pair(four, 2)], axis=1)
    assert scale == 12_000 / float(np.abs(whole).max()) and np.array_equal(got, np.round(whole * scale).astype(np.int16))


def test_batches_of_long_texts_are_bounded(spark):
    docs = spark.range(0, 400, 1, 1).select(F.col("id").alias("doc_id"), F.repeat(F.lit("some words "), 4000).alias("text"))
    assert li.predict(docs, _model()).count() == 400

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.nbytes], pa.int64())], ["n"])

    assert docs.mapInArrow(sizes, "n long").agg(F.max("n")).first()[0] < 8 << 20
