"""Reading the given tables and the corpora made of them, and cutting objects into stripes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from regroup.config import STRIPE_BYTES
from regroup.operators.positions import running_totals


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_objects(spark: SparkSession, path: str, glob: str = "*") -> DataFrame:
    """Files of less than 2 GB as objects of one stripe, with their change time for tier selection."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", glob).load(path)
    return files.select(F.col("path").alias("object_id"), F.lit(0).alias("stripe_no"), F.lit(0).cast("bigint").alias("base_offset"), F.col("content").alias("payload"), "modificationTime", F.col("length").alias("n_bytes"))


def object_from_rows(df: DataFrame, object_id: Column | str, order_by: list[Column | str], body: Column, stripe_bytes: int = STRIPE_BYTES) -> DataFrame:
    """Rows in order, joined without a separator, as stripes. A row is not cut, so a stripe is stripe_bytes and one row at most.

    Places come from running totals in two phases, so no task sees an object as a whole.
    """
    keys = [F.col(c) if isinstance(c, str) else c for c in order_by]
    rows = df.select((F.lit(object_id) if isinstance(object_id, str) else object_id).alias("object_id"), *[k.alias(f"k{i}") for i, k in enumerate(keys)], body.alias("body"))
    names = ["object_id", *[f"k{i}" for i in range(len(keys))]]
    placed = running_totals(rows.withColumn("size", F.octet_length("body").cast("bigint")), names, "size", scope="object_id")
    striped = placed.withColumn("stripe_no", F.floor(F.col("start") / F.lit(stripe_bytes)).cast("int"))
    parts = striped.groupBy("object_id", "stripe_no").agg(F.min("start").alias("base_offset"), F.sort_array(F.collect_list(F.struct("row_no", "body"))).alias("parts"))
    return parts.select("object_id", "stripe_no", "base_offset", F.concat_ws("", F.transform("parts", lambda p: p.body)).cast("binary").alias("payload"))


def object_from_lines(df: DataFrame, object_id: str, cols: list[str], order_by: list[str], sep: str = "|", **more) -> DataFrame:
    """Each row as one line of its columns' text; null is empty."""
    line = F.concat(F.concat_ws(sep, *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in cols]), F.lit("\n"))
    return object_from_rows(df, object_id, order_by, line, **more)


def object_from_json(df: DataFrame, object_id: str, order_by: list[str], **more) -> DataFrame:
    return object_from_rows(df, object_id, order_by, F.concat(F.to_json(F.struct(*df.columns)), F.lit("\n")), **more)


def object_from_fixed_width(df: DataFrame, object_id: str, widths: dict[str, int], order_by: list[str], **more) -> DataFrame:
    """Rows of one length: each column's text, padded with spaces or cut to its width; null is blank."""
    cells = [F.rpad(F.coalesce(F.col(c).cast("string"), F.lit("")), n, " ") for c, n in widths.items()]
    return object_from_rows(df, object_id, order_by, F.concat(*cells), **more)


def object_from_floats(df: DataFrame, object_id: str, order_by: list[str], col: str) -> DataFrame:
    """Arrays of floats as little-endian bytes, one stripe per row."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for b in batches:
            body = [np.asarray(x, "<f4").tobytes() for x in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(body, pa.binary())], ["row_no", "payload"])

    rows = running_totals(df.select(*order_by, col).withColumn("size", F.size(col) * 4), order_by, "size").select("row_no", col)
    packed = rows.mapInArrow(run, "row_no bigint, payload binary")
    return packed.select(F.lit(object_id).alias("object_id"), F.col("row_no").cast("int").alias("stripe_no"), (F.col("row_no") * F.octet_length("payload")).alias("base_offset"), "payload")


def generations(docs: DataFrame, n: int) -> DataFrame:
    """Backups of the documents: generation 0 as given; later ones drop some, prefix some and edit some."""
    g = F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("generation")
    many = docs.select("*", g)
    turn = F.col("doc_id") + F.col("generation")
    later = F.col("generation") > 0
    kept = many.where(~later | (turn % 10 != 0))
    text = F.when(later & (turn % 7 == 0), F.concat(F.lit("rev "), F.col("generation"), F.lit("\n"), F.col("text"))).when(later & (turn % 7 == 1), F.replace("text", F.lit(". "), F.lit("; "))).otherwise(F.col("text"))
    return kept.withColumn("text", text)


LINEITEM = "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate".split()


def corpus(spark: SparkSession, sf_dir: str, name: str, stripe_bytes: int = STRIPE_BYTES) -> DataFrame:
    """Stripes of one of the corpora: c_docs, c_docs_gen2, c_conv, c_pages, c_lineitem, c_orders_events, c_embed."""
    t = lambda x: load_table(spark, sf_dir, x)
    end = F.lit("\n")
    line = lambda c: F.concat(F.coalesce(F.col(c), F.lit("")), end)
    if name == "c_docs":
        return object_from_rows(t("documents"), name, ["doc_id"], line("text"), stripe_bytes)
    if name == "c_docs_gen2":
        return object_from_rows(generations(t("documents"), 2), name, ["generation", "doc_id"], line("text"), stripe_bytes)
    if name == "c_conv":
        return object_from_rows(t("conversations"), name, ["conv_id", "turn"], F.concat(F.coalesce("role", F.lit("")), F.lit(": "), F.coalesce("text", F.lit("")), end), stripe_bytes)
    if name == "c_pages":
        return object_from_rows(t("pages"), name, ["page_id"], line("html"), stripe_bytes)
    if name == "c_lineitem":
        return object_from_lines(t("lineitem"), name, LINEITEM, LINEITEM, stripe_bytes=stripe_bytes)
    if name == "c_orders_events":
        orders, events = t("orders"), t("events")
        text = lambda df: F.concat(F.concat_ws(",", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in df.columns]), end)
        both = orders.select(F.lit(0).alias("part"), F.col("o_orderkey").alias("id"), text(orders).alias("body")).union(events.select(F.lit(1), "event_id", text(events)))
        return object_from_rows(both, name, ["part", "id"], F.col("body"), stripe_bytes)
    if name == "c_embed":
        return object_from_floats(t("embeddings"), name, ["vec_id"], "embedding")
    raise KeyError(name)


CORPORA = ("c_docs", "c_docs_gen2", "c_conv", "c_pages", "c_lineitem", "c_orders_events")
