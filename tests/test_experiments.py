"""Every sweep covers the corpora that the survey lists."""

from __future__ import annotations

import datetime
import os

import pytest
from pyspark.sql import functions as F

from regroup.queries import archive, experiments
from regroup.sources.tables import CORPORA


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    """All tables of the corpora, of a few rows."""
    base = str(tmp_path_factory.mktemp("tables"))
    text = F.concat_ws(" ", F.transform(F.sequence(F.lit(1), F.lit(80)), lambda i: F.substring(F.sha1(((F.col("id") * i) % 50).cast("string")), 1, 5)))
    rows = spark.range(40).repartition(2)
    rows.select(F.col("id").alias("doc_id"), text.alias("text"), F.lit("s").alias("source")).write.parquet(f"{base}/documents.parquet")
    rows.select(F.col("id").alias("page_id"), F.concat(F.lit("http://h"), F.col("id") % 3, F.lit(".org/x")).alias("url"), F.concat(F.lit("<p>"), text).alias("html")).write.parquet(f"{base}/pages.parquet")
    rows.select(F.floor(F.col("id") / 4).alias("conv_id"), (F.col("id") % 4).alias("turn"), F.lit("user").alias("role"), text.alias("text")).write.parquet(f"{base}/conversations.parquet")
    rows.select(*[(F.col("id") % 7).alias(c) for c in "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate".split()]).write.parquet(f"{base}/lineitem.parquet")
    rows.select(F.col("id").alias("o_orderkey"), text.alias("o_comment")).write.parquet(f"{base}/orders.parquet")
    ts = F.lit(datetime.datetime(2024, 1, 1)).cast("timestamp_ntz") + F.make_dt_interval(F.col("id").cast("int") % 30)
    rows.select(F.col("id").alias("event_id"), ts.alias("ts"), (F.col("id") % 5).alias("user_id"), F.lit("view").alias("event_type")).write.parquet(f"{base}/events.parquet")
    assert len(os.listdir(base)) == 6
    return base


def test_archive_datasets_are_whole(spark, tables):
    for name, table in zip(archive.ARCHIVES[1:], ("conversations", "pages", "events"), strict=True):
        rows = archive.archive_files(spark, tables, name).collect()
        assert len({r.pos for r in rows}) == len(rows) and len({(r.file_id, r.seq) for r in rows}) == len(rows)
        assert sum(r.body.count("\n") or 1 for r in rows) == spark.read.parquet(f"{tables}/{table}.parquet").count()
    assert {r.dataset for r in archive.archive_summary(spark, tables).collect()} == set(archive.ARCHIVES)


def test_sweeps_cover_their_corpora(spark, tables, monkeypatch):
    asked = []
    monkeypatch.setattr(experiments, "_stages", lambda spark, sf_dir, names, configs, together=False: asked.append(set(names)))
    for q in (experiments.cf_chunk_size, experiments.cf_chunk_kind, experiments.cf_slots):
        q(spark, tables)
    assert asked == [{"c_docs", "c_pages", "c_docs_gen2"}] * 2 + [set(CORPORA)]


def test_movers_cover_the_corpora_and_one_that_nearly_fits(spark, tables, monkeypatch):
    monkeypatch.setattr(experiments, "timed", lambda action: (0.0, 0.0, None))
    rows = experiments.movers_under_memory(spark, tables).collect()
    assert {r.dataset for r in rows} == set(CORPORA) and len(rows) == 5 * (len(CORPORA) + 1)
    near = {(r.mover, r.medium): r for r in rows if r.dataset == "c_docs"}
    assert near["multipass", "disk"].passes == 2
