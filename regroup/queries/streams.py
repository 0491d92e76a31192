"""Streaming queries over events, each run to the end of what is there."""

from __future__ import annotations

import uuid
from datetime import timedelta

from pyspark.sql import functions as F

from regroup.operators import cluster
from regroup.plans.staging import shared_folder, stage
from regroup.queries.archive import event_chunks
from regroup.queries.registry import query
from regroup.sources.tables import load_table
from regroup.streaming import streams as st


@query("SELECT DISTINCT user_id FROM events")
def stream_dedup(spark, sf_dir):
    return st.run_once(st.dedup_stream(st.read_events_stream(spark, sf_dir), "user_id").select("user_id"))


@query("SELECT event_type, time_bucket(INTERVAL 1 DAY, ts) AS start, time_bucket(INTERVAL 1 DAY, ts) + INTERVAL 1 DAY AS \"end\", count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    return st.run_once(st.windowed_counts(st.read_events_stream(spark, sf_dir), "tumbling", "1 day", by=["event_type"]), "complete")


@query("SELECT start, start + INTERVAL 2 DAYS AS \"end\", count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY])::TIMESTAMP AS start FROM events) GROUP BY start")
def stream_sliding(spark, sf_dir):
    return st.run_once(st.windowed_counts(st.read_events_stream(spark, sf_dir), "sliding", "2 days", "1 day"), "complete")


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 12 HOURS THEN 0 ELSE 1 END AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    s AS (SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
    SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 12 HOURS AS "end", count(*) AS n FROM s GROUP BY user_id, k""")
def stream_session(spark, sf_dir):
    return st.run_once(st.windowed_counts(st.read_events_stream(spark, sf_dir), "session", "12 hours", by=["user_id"]), "complete")


@query("SELECT event_id FROM events WHERE user_id NOT IN (SELECT c_custkey FROM customer WHERE c_nationkey < 12)")
def stream_static_anti(spark, sf_dir):
    known = load_table(spark, sf_dir, "customer").where("c_nationkey < 12").select(F.col("c_custkey").alias("user_id"))
    return st.run_once(st.stream_new_chunks(st.read_events_stream(spark, sf_dir), known, "user_id").select("event_id"))


@query()
def stream_stateful_cluster(spark, sf_dir):
    """Clusters of the stream by two independent slots (user; type and hour), and the share of cluster_greedy's followers that the shards find a leader for:
    a match through the second slot with a leader of another shard is lost."""
    slots = F.array(F.xxhash64("user_id"), F.xxhash64("event_type", F.date_trunc("hour", "ts")))
    rows = st.read_events_stream(spark, sf_dir).select(F.col("event_id").alias("pos"), slots.alias("sf"))
    found = st.run_once(st.stateful_cluster(rows))
    events = load_table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    greedy = cluster.METHODS["greedy"](events.select(F.lit("").alias("scope"), F.col("event_id").alias("pos"), slots.alias("sf")), 2)
    wanted = greedy.where("leader <> pos").select("pos")
    hits = found.where("leader <> pos").select("pos", F.lit(1).alias("hit"))
    recall = wanted.join(hits, "pos", "left").agg((F.count("hit") / F.count("*")).alias("recall"))
    return found.groupBy("leader").agg(F.count("*").alias("members")).join(F.broadcast(recall))


@query("SELECT count(*) AS events, TRUE AS led FROM events")
def stream_cluster_facts(spark, sf_dir):
    """Clusters with state that expires after 40 days: every event is in one, led by itself or an event that leads itself."""
    slots = F.array(F.xxhash64("user_id"), F.xxhash64("event_type", F.date_trunc("hour", "ts")))
    rows = st.read_events_stream(spark, sf_dir).select(F.col("event_id").alias("pos"), slots.alias("sf"), "ts")
    found = stage(st.run_once(st.stateful_cluster(rows, ttl=timedelta(days=40))), "found")
    heads = found.where("leader = pos").select(F.col("pos").alias("head"))
    return found.join(heads, F.col("leader") == F.col("head"), "left").agg(F.count("*").alias("events"), (F.count("head") == F.count("*")).alias("led"))


@query("""SELECT a.event_id AS first, b.event_id AS then_ FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOURS
    WHERE a.event_id % 2 = 0 AND b.event_id % 2 = 1""")
def stream_stream_join(spark, sf_dir):
    """Events of even number with the odd ones of their user in the six hours after, as two streams."""
    one = lambda odd: st.read_events_stream(spark, sf_dir).where(F.col("event_id") % 2 == odd).select("event_id", "user_id", "ts")
    return st.run_once(st.join_streams(one(0), one(1), "user_id", "6 HOURS", "40 days").select(F.col("a_event_id").alias("first"), F.col("b_event_id").alias("then_")))


@query("SELECT count(*) AS moved FROM events")
def stream_migration(spark, sf_dir):
    """Each micro-batch is moved to the archive tier under its id; counted are the events whose chunks the archive's index and regions hold."""
    path = f"{shared_folder(spark)}/migration-{uuid.uuid4().hex}"
    st.run_migration(st.read_events_stream(spark, sf_dir), lambda batch, batch_id: st.migrate_batch(batch, batch_id, path, event_chunks), path)
    files, index, regions = (spark.read.parquet(f"{path}/{name}") for name in ("files", "index", "regions"))
    held = regions.select("batch", "iteration", (F.col("phase").cast("long") * (1 << 40) + F.col("region_no")).alias("region_id"))
    there = index.where("tier = 'archive'").join(held, ["batch", "iteration", "region_id"], "left_semi")
    return files.join(there.select("batch", "iteration", "fp"), ["batch", "iteration", "fp"], "left_semi").agg(F.coalesce(F.sum("events"), F.lit(0)).alias("moved"))
