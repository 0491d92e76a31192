"""Structured Streaming: ingest dedup, windows, new chunks against an archive, stateful clustering, periodic migration."""

from __future__ import annotations

import uuid
from datetime import timedelta

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from regroup.operators import archive
from regroup.plans.staging import shared_folder, stage


def read_events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream of files, with ts as an instant so that it can carry a watermark."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    name = "events.parquet"
    return spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def run_once(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there, and read the result: a table in the shared folder."""
    spark = df.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        df.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{base}/out")

    def keep(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out")

    df.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{base}/out")


def dedup_stream(df: DataFrame, key: str, delay: str = "40 days") -> DataFrame:
    """Drop repeats of a key inside the watermark."""
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def windowed_counts(df: DataFrame, kind: str, size: str, slide: str | None = None, delay: str = "1 day", by: list[str] | None = None) -> DataFrame:
    """Counts by tumbling, sliding or session windows."""
    w = F.session_window("ts", size) if kind == "session" else F.window("ts", size, slide or size)
    return df.withWatermark("ts", delay).groupBy(*(by or []), w.alias("w")).agg(F.count("*").alias("n")).select(*(by or []), F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "n")


def stream_new_chunks(df: DataFrame, index: DataFrame, key: str = "fp") -> DataFrame:
    """Rows of the stream whose key the static index lacks."""
    return df.join(index.select(key), key, "left_anti")


def stateful_cluster(df: DataFrame, shards: int = 64, ttl: timedelta | None = None, delay: str = "1 day") -> DataFrame:
    """df(pos, sf, ts): greedy first match inside each shard, whose tables live in the stream's state. Sharded by the first slot, so matches through
    other slots are found inside a shard only.

    With ttl, a name that no chunk of the last ttl (by ts) has shown is forgotten, and a shard that stays silent so long after the
    watermark loses its state; so state is bounded by what arrives within ttl.
    """

    kept = None if ttl is None else int(ttl.total_seconds() * 1000)

    def step(key, frames, state):
        if state.hasTimedOut:
            state.remove()
            return
        names, leaders, seen = state.get if state.exists else ([], [], [])
        tables = {n: (lead, at) for n, lead, at in zip(names, leaders, seen, strict=True)}
        pos, lead, now = [], [], max(seen, default=0)
        for pdf in frames:
            times = pdf.ms.tolist() if "ms" in pdf else [0] * len(pdf)
            for p, sf, at in zip(pdf.pos, pdf.sf, times, strict=True):
                own = [f"{k}:{v}" for k, v in enumerate(sf)]
                alive = [n for n in own if n in tables and (kept is None or tables[n][1] >= at - kept)]
                hit = tables[alive[0]][0] if alive else int(p)
                tables.update({n: (tables[n][0], max(at, tables[n][1])) for n in alive} if alive else {n: (hit, at) for n in own})
                now = max(now, at)
                pos.append(int(p))
                lead.append(int(hit))
        if kept is not None:
            tables = {n: x for n, x in tables.items() if x[1] >= now - kept}
            state.setTimeoutTimestamp(max(now, state.getCurrentWatermarkMs() + 1) + kept)
        state.update((list(tables), [x[0] for x in tables.values()], [x[1] for x in tables.values()]))
        yield pd.DataFrame({"pos": pos, "leader": lead})

    keyed = df.withColumn("shard", F.pmod(F.get("sf", F.lit(0)), F.lit(shards)))
    if ttl is not None:
        keyed = keyed.withWatermark("ts", delay).select("shard", "pos", "sf", "ts", F.unix_millis("ts").alias("ms"))
    else:
        keyed = keyed.select("shard", "pos", "sf")
    return keyed.groupBy("shard").applyInPandasWithState(step, "pos long, leader long", "names array<string>, leaders array<long>, seen array<long>", "append", "NoTimeout" if ttl is None else "EventTimeTimeout")


def join_streams(left: DataFrame, right: DataFrame, key: str, within: str, delay: str = "1 day") -> DataFrame:
    """left(key, ts, ...) with the rows of right(key, ts, ...) that follow it within an interval; both sides' state ends with the watermark."""
    a = left.withWatermark("ts", delay).withColumnsRenamed({c: f"a_{c}" for c in left.columns})
    b = right.withWatermark("ts", delay).withColumnsRenamed({c: f"b_{c}" for c in right.columns})
    return a.join(b, (F.col(f"a_{key}") == F.col(f"b_{key}")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {within}")))


def run_migration(stream: DataFrame, migrate_batch, path: str) -> None:
    """Call migrate_batch(batch, batch_id) once per micro-batch; a batch that was done before a failure is not done again under another id."""
    stream.writeStream.foreachBatch(migrate_batch).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()


def migrate_batch(batch: DataFrame, batch_id: int, path: str, chunks, span_days: int = 14, ts: str = "ts") -> None:
    """Move one micro-batch to the archive tier: candidates of each span up to the batch's end, then rows without a time; each iteration clusters, phases,
    packs, compresses and indexes what it moves.

    chunks(rows) -> files(file_id, generation, seq, pos, body, events). Written under the batch's id, which a repeated batch overwrites: regions, files
    (with the events of each chunk) and index, whose version is the batch's.
    """
    rows = stage(batch.withColumn(ts, F.col(ts).cast("timestamp_ntz")), "batch")
    first, last = rows.agg(F.min(ts), F.max(ts)).first()
    parts = [rows.where(F.col(ts).isNull())]
    end = None if last is None else last + timedelta(microseconds=1)
    while end is not None and end > first:
        parts.append(archive.select_candidates(rows, end.isoformat(), span_days, ts))
        end -= timedelta(days=span_days)
    tables: dict[str, DataFrame] = {}
    for turn, part in enumerate(parts):
        files = stage(chunks(part), "chunks")
        if turn and files.isEmpty():
            continue
        store = archive.build_store(files)
        moved = archive.migrate(store)
        own = store.file_chunks.join(files.select("file_id", "seq", "events"), ["file_id", "seq"])
        for name, one in (("regions", moved.regions), ("files", own), ("index", moved.index.withColumn("version", F.lit(batch_id + 1).cast("long")))):
            one = one.withColumn("iteration", F.lit(turn))
            tables[name] = tables[name].union(one) if name in tables else one
    for name, one in tables.items():
        one.write.mode("overwrite").parquet(f"{path}/{name}/batch={batch_id}")
