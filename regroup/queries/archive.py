"""Tier migration over the documents: a file is a source's generation, a chunk is a document."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.config import ARCHIVE, REPEATS
from regroup.functions.codecs import Codec
from regroup.operators import archive as ar
from regroup.operators.metrics import mean_error, phase_factors, timed
from regroup.operators.positions import running_totals
from regroup.plans.staging import scratch, setting, stage
from regroup.queries.core import _sql_features, _sql_sorted, text_chunks
from regroup.queries.registry import query
from regroup.sources.tables import generations, load_table

GENERATIONS = 3
ARCHIVES = ("a_docs", "a_conv", "a_pages", "a_events")
EVENTS_A_CHUNK = 8


def files(spark, sf_dir, n: int = GENERATIONS) -> DataFrame:
    """a_docs: one row per document of each backup, which arrives file by file."""
    docs = generations(load_table(spark, sf_dir, "documents"), n)
    own = docs.select(F.col("source").alias("file_id"), F.col("generation").cast("int").alias("generation"), F.col("doc_id").alias("seq"), F.col("text").alias("body"))
    return _numbered(own, ["generation", "file_id", "seq", "body"]).select("file_id", "generation", "seq", "pos", "body")


def event_chunks(events: DataFrame) -> DataFrame:
    """Events as files of a day and chunks of up to EVENTS_A_CHUNK lines in order of time: file_id, generation, seq, pos, body, events."""
    body = F.concat(F.concat_ws(",", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in events.columns]), F.lit("\n"))
    lines = events.select(F.coalesce(F.date_format("ts", "yyyy-MM-dd"), F.lit("")).alias("file_id"), "ts", "event_id", body.alias("line"))
    placed = running_totals(lines.withColumn("size", F.octet_length("line").cast("long")), ["file_id", "ts", "event_id", "line"], "size", scope="file_id")
    blocks = placed.groupBy("file_id", F.floor(F.col("row_no") / EVENTS_A_CHUNK).alias("seq")).agg(F.array_sort(F.collect_list(F.struct("row_no", "line"))).alias("x"))
    chunks = blocks.select("file_id", "seq", F.concat_ws("", F.transform("x", lambda v: v.line)).alias("body"), F.size("x").cast("long").alias("events"))
    return _numbered(chunks, ["file_id", "seq"]).select("file_id", F.lit(0).alias("generation"), "seq", "pos", "body", "events")


def _numbered(rows: DataFrame, order: list[str]) -> DataFrame:
    """rows with pos, their place in the order."""
    return running_totals(rows.withColumn("size", F.lit(1).cast("long")), order, "size").withColumnRenamed("row_no", "pos").drop("size", "start")


def archive_files(spark, sf_dir, name: str) -> DataFrame:
    """One of the datasets of ARCHIVES as files(file_id, generation, seq, pos, body): documents of backups; turns, files by conversation; pages, files by
    host; blocks of events, files by day."""
    if name == "a_docs":
        return files(spark, sf_dir)
    if name == "a_events":
        return event_chunks(load_table(spark, sf_dir, "events")).drop("events")
    if name == "a_conv":
        t = load_table(spark, sf_dir, "conversations")
        own = t.select(F.coalesce(F.pmod("conv_id", F.lit(8)), F.lit(-1)).cast("string").alias("file_id"), "conv_id", "turn", F.concat(F.coalesce("role", F.lit("")), F.lit(": "), F.coalesce("text", F.lit("")), F.lit("\n")).alias("body"))
        rows = _numbered(own, ["file_id", "conv_id", "turn", "body"])
    elif name == "a_pages":
        t = load_table(spark, sf_dir, "pages")
        host = F.coalesce(F.lower(F.regexp_extract("url", "^[a-zA-Z]+://([^/:?#]+)", 1)), F.lit(""))
        own = t.select(F.pmod(F.xxhash64(host), F.lit(8)).cast("string").alias("file_id"), "page_id", F.coalesce("html", F.lit("")).alias("body"))
        rows = _numbered(own, ["file_id", "page_id", "body"])
    else:
        raise KeyError(name)
    return rows.select("file_id", F.lit(0).alias("generation"), F.col("pos").alias("seq"), "pos", "body")


def store(spark, sf_dir, region_bytes: int = 32 << 10, name: str = "a_docs") -> ar.Store:
    return ar.build_store(archive_files(spark, sf_dir, name), ARCHIVE, region_bytes)


def each_archive(spark, sf_dir, measure) -> DataFrame:
    """measure(store) of every dataset, one below the other, with the dataset's name."""
    out = None
    for name in ARCHIVES:
        one = measure(store(spark, sf_dir, name=name)).select(F.lit(name).alias("dataset"), "*")
        out = one if out is None else out.union(one)
    return out


_FILES = f"""g AS (SELECT doc_id, source, unnest(range(0, {GENERATIONS})) AS generation, text AS raw FROM documents),
    a_docs AS (SELECT source AS file_id, CAST(generation AS INT) AS generation, doc_id AS seq, CASE WHEN generation > 0 AND (doc_id + generation) % 7 = 0 THEN 'rev ' || generation || chr(10) || raw
        WHEN generation > 0 AND (doc_id + generation) % 7 = 1 THEN replace(raw, '. ', '; ') ELSE raw END AS text FROM g WHERE generation = 0 OR (doc_id + generation) % 10 <> 0)"""
_SQL = f"{_sql_features(12, 3)}, {_sql_sorted(3)}, m AS (SELECT c3.pos, coalesce(leader, c3.pos) AS leader, CAST(strlen(t.text) AS BIGINT) AS n FROM c3 JOIN t ON c3.pos = t.pos)"
_PHASES = f"""{_SQL}, k AS (SELECT leader, CAST(sum(n) AS BIGINT) AS bytes, CASE WHEN count(*) = 1 THEN 1 ELSE 0 END AS single FROM m GROUP BY leader),
    q AS (SELECT leader, row_number() OVER w - 1 AS cluster_no, least(3, 1 + CAST(floor((sum(bytes) OVER w - bytes) * 3.0 / (SELECT sum(bytes) FROM k)) AS INT)) AS phase FROM k WINDOW w AS (ORDER BY single, bytes DESC, leader))"""


@query("SELECT event_id FROM events WHERE ts < TIMESTAMP '2024-01-31' AND ts >= TIMESTAMP '2024-01-17'")
def archive_candidates(spark, sf_dir):
    return ar.select_candidates(load_table(spark, sf_dir, "events"), "2024-01-31", 14).select("event_id")


def text_members(spark, sf_dir) -> DataFrame:
    """Distinct texts as chunks of a store: fp, pos, byte_len, sf (12 features in 3 slots)."""
    sizes = load_table(spark, sf_dir, "documents").groupBy("text").agg(F.min("doc_id").alias("pos")).select("pos", F.sha2(F.col("text").cast("binary"), 256).alias("fp"), F.octet_length("text").cast("bigint").alias("byte_len"))
    return stage(text_chunks(spark, sf_dir, 12, 3).join(sizes, "pos").select("fp", "pos", "byte_len", "sf"), "members")


@query(f"WITH {_SQL} SELECT pos, leader FROM m")
def archive_clusters(spark, sf_dir):
    return ar.clusters_of(text_members(spark, sf_dir)).select("pos", "leader")


@query(f"WITH {_PHASES} SELECT pos, m.leader, cluster_no, phase FROM m JOIN q ON m.leader = q.leader")
def archive_phases(spark, sf_dir):
    return ar.assign_phase(ar.clusters_of(text_members(spark, sf_dir))).select("pos", "leader", "cluster_no", "phase")


@query(f"WITH {_PHASES} SELECT pos, phase, CAST(floor((sum(n) OVER (PARTITION BY phase ORDER BY cluster_no, pos) - n) / 131072) AS BIGINT) AS region_no FROM m JOIN q ON m.leader = q.leader")
def archive_region_assignment(spark, sf_dir):
    return ar.pack_regions(ar.assign_phase(ar.clusters_of(text_members(spark, sf_dir)))).select("pos", "phase", "region_no")


@query(f"WITH {_SQL} SELECT count(*) AS wanted, count(*) AS passed FROM m WHERE pos % 3 = 0")
def archive_bloom_no_false_negatives(spark, sf_dir):
    """All wanted chunks pass the filters that were built from them."""
    members = text_members(spark, sf_dir)
    wanted = members.where("pos % 3 = 0")
    filters = [ar.bloom_build(wanted.select(F.get("sf", F.lit(s)).alias("v")), 0.01) for s in range(3)]
    passed = ar.bloom_might_contain(members.select("pos", "sf"), filters).where("pos % 3 = 0")
    return wanted.agg(F.count("*").alias("wanted")).join(passed.agg(F.count("*").alias("passed")))


_PIECES = f"WITH {_FILES} SELECT file_id, generation, seq // {ar.PIECE} AS piece, CAST(sum(strlen(text)) AS BIGINT) AS n_bytes, sha256(string_agg(text, '' ORDER BY seq)) AS sha256 FROM a_docs GROUP BY ALL"


@query(_PIECES)
def archive_rebuild_all_files(spark, sf_dir):
    """Every file, from decoded regions through the new index, after a full migration."""
    s = store(spark, sf_dir)
    m = ar.migrate(s, fpp=0.01)
    return ar.read_back(s, m.regions, m.index)


@query(_PIECES)
def archive_rebuild_partial(spark, sf_dir):
    """The same where only the top third was regrouped."""
    s = store(spark, sf_dir)
    m = ar.migrate(s, phases=(1,))
    return ar.read_back(s, m.regions, m.index)


@query(_PIECES)
def archive_rebuild_packed(spark, sf_dir):
    """The same where regions are closed one by one, by the fast codec."""
    s = store(spark, sf_dir)
    m = ar.migrate(s, policy="packed", codec=Codec("lz"), cap=32 << 10)
    return ar.read_back(s, m.regions, m.index)


@query(_PIECES)
def archive_rebuild_plain(spark, sf_dir):
    """The same after a plain copy, and the index as it was."""
    s = store(spark, sf_dir)
    return ar.read_back(s, stage(ar.copy_tier(s), "regions"), s.index)


@query(_PIECES)
def archive_read_active(spark, sf_dir):
    """The same before any migration."""
    return ar.read_back(store(spark, sf_dir))


@query(f"WITH {_FILES} SELECT 'archive' AS tier, 1 AS version, count(DISTINCT sha256(text)) AS chunks FROM a_docs")
def archive_index_delta(spark, sf_dir):
    m = ar.migrate(store(spark, sf_dir))
    return m.index.groupBy("tier", "version").agg(F.count("*").alias("chunks"))


@query(f"WITH {_FILES} SELECT DISTINCT sha256(text) AS fp FROM a_docs WHERE sha256(text) NOT IN (SELECT sha256(text) FROM a_docs WHERE generation = {GENERATIONS - 1})")
def archive_gc(spark, sf_dir):
    s = store(spark, sf_dir)
    return ar.collect_garbage(s, s.file_chunks.where(F.col("generation") == GENERATIONS - 1).select("file_id", "generation").distinct())


@query(f"WITH {_FILES} SELECT DISTINCT sha256(text) AS fp FROM a_docs WHERE substr(sha256(text), 1, 1) = 'a'")
def archive_scrub(spark, sf_dir):
    """The chunks that a scrub finds where those whose fingerprint begins with a were damaged."""
    s = store(spark, sf_dir)
    hurt = F.concat(F.col("payload"), F.lit(b"!"))
    s.containers = s.containers.withColumn("payload", F.when(F.substring("fp", 1, 1) == "a", hurt).otherwise(F.col("payload")))
    return ar.scrub(s).select("fp")


@query(f"WITH {_FILES}, u AS (SELECT DISTINCT sha256(text) AS fp FROM a_docs) SELECT count(*) AS chunks, CAST(0 AS BIGINT) AS damaged FROM u")
def archive_scrub_regions(spark, sf_dir):
    """Chunks that regions hold, and those that they no longer give back."""
    regions = ar.migrate(store(spark, sf_dir)).regions
    return regions.agg(F.sum(F.size("directory")).cast("long").alias("chunks")).join(ar.scrub_regions(regions).agg(F.count("*").alias("damaged")))


@query()
def archive_summary(spark, sf_dir):
    """Logical, dedup, fast-codec and gzip bytes of each archive dataset."""

    def measure(s: ar.Store) -> DataFrame:
        logical = s.file_chunks.join(s.containers.select("fp", "byte_len"), "fp").agg(F.sum("byte_len").alias("logical"))
        sizes = None
        for name in ("lz", "gzip"):
            one = ar.copy_tier(s, Codec(name)).agg(F.sum("raw_len").alias("dedup"), F.sum("comp_len").alias("out")).withColumn("codec", F.lit(name))
            sizes = one if sizes is None else sizes.union(one)
        return sizes.join(logical).withColumn("cf", F.col("dedup") / F.col("out"))

    return each_archive(spark, sf_dir, measure)


@query()
def archive_cf_by_phase(spark, sf_dir):
    def measure(s: ar.Store) -> DataFrame:
        regrouped = phase_factors(ar.migrate(s, fpp=0.01).regions).withColumn("way", F.lit("regrouped"))
        return regrouped.union(phase_factors(ar.copy_tier(s)).withColumn("way", F.lit("plain")))

    return each_archive(spark, sf_dir, measure)


@query()
def archive_saved_cumulative(spark, sf_dir):
    """Share of the bytes after dedup that is saved: by the codec alone, with the top third regrouped, two thirds, and all."""

    def measure(s: ar.Store) -> DataFrame:
        ways = {"codec alone": ar.copy_tier(s)} | {f"{k} of {ar.PHASES} phases": ar.migrate(s, phases=tuple(range(1, k + 1))).regions for k in range(1, ar.PHASES + 1)}
        out = None
        for step, (way, regions) in enumerate(ways.items()):
            one = regions.agg(F.sum("raw_len").alias("dedup_bytes"), F.sum("comp_len").alias("out_bytes")).select(F.lit(step).alias("step"), F.lit(way).alias("way"), "*")
            out = one if out is None else out.union(one)
        return out.withColumn("saved", 1 - F.col("out_bytes") / F.col("dedup_bytes"))

    return each_archive(spark, sf_dir, measure)


@query()
def migration_by_workers(spark, sf_dir):
    """Seconds to move the archive with 1, 2, 4 and 8 tasks of the codec at once: plain, and regrouped with its scan, clusters and phases. What no worker
    count changes (the plan, and chunks gathered to regions) is done once for each way, and its seconds count in every run of it."""
    s, took = store(spark, sf_dir), {}

    def gather(way: str) -> DataFrame:
        if way == "plain":
            return ar.gather_regions(ar.source_order(s, "fp", "payload"))
        return ar.gather_regions(ar.placed_chunks(s.containers, ar.layout_regions(s)[1]))

    for way, repeat in (("plain", REPEATS), ("regrouped", 1)):
        with scratch():
            once_s, _, gathered = timed(lambda w=way: gather(w))
            for workers in (1, 2, 4, 8):
                each = []
                for _ in range(repeat):
                    with scratch(), setting(spark, ar.FEW_REGIONS):  # staged, so the shuffle files of a run go when it is done
                        each.append(once_s + timed(lambda w=workers, g=gathered: stage(ar.encode_gathered(g, Codec("gzip"), w), "regions"))[0])
                took[workers, way] = mean_error(each)
    rows = [(workers, way, *took[workers, way]) for workers in (1, 2, 4, 8) for way in ("plain", "regrouped")]
    return spark.createDataFrame(rows, "workers int, way string, seconds double, relative_error double")


@query()
def archive_packed_regions(spark, sf_dir):
    m = ar.migrate(store(spark, sf_dir), policy="packed", cap=32 << 10)
    return m.regions.select("phase", "region_no", "raw_len", "comp_len")


@query(f"""WITH {_FILES}, o AS (SELECT *, row_number() OVER (ORDER BY generation, file_id, seq) AS pos, sha256(text) AS fp FROM a_docs),
    u AS (SELECT fp, min(pos) AS pos, any_value(strlen(text)) AS n FROM o GROUP BY fp),
    r AS (SELECT fp, floor((sum(n) OVER (ORDER BY pos) - n) / 32768) AS region FROM u)
    SELECT file_id, generation, count(DISTINCT region) AS regions FROM o JOIN r ON o.fp = r.fp GROUP BY ALL""")
def readback_regions_touched(spark, sf_dir):
    """Regions that each file touches in the layout as it was."""
    s = store(spark, sf_dir)
    lengths = s.index.select("region_id").distinct().withColumn("region_len", F.lit(1))
    return ar.readback_cost(s.file_chunks, s.index, lengths).select("file_id", "generation", "regions")


@query()
def readback_slowdown(spark, sf_dir):
    """Reading back everything and the last generation: layout as it was, wholly regrouped, top third only; seconds modelled, and their ratio to the
    first layout."""
    s = store(spark, sf_dir)
    plain = stage(ar.copy_tier(s), "plain")
    layouts = {"original": (s.index, ar.region_lengths(plain))}
    for name, phases in (("regrouped", (1, 2, 3)), ("top third", (1,))):
        m = ar.migrate(s, phases=phases, cap=32 << 10)
        layouts[name] = (m.index, ar.region_lengths(m.regions))
    out = None
    for name, (index, lengths) in layouts.items():
        cost = ar.readback_cost(s.file_chunks, index, lengths, cache_regions=16)
        for scope, rows in (("all", cost), ("last", cost.where(F.col("generation") == GENERATIONS - 1))):
            one = rows.agg(*[F.sum(c).alias(c) for c in ("regions", "fetches", "seeks", "bytes", "seconds")]).select(F.lit(name).alias("layout"), F.lit(scope).alias("scope"), "*")
            out = one if out is None else out.union(one)
    out = stage(out, "slowdown")
    return out.join(out.where("layout = 'original'").select("scope", F.col("seconds").alias("first")), "scope").withColumn("slowdown", F.col("seconds") / F.col("first")).drop("first")


@query()
def migration_frequency(spark, sf_dir):
    """The same events moved at once, in 14 days and in 7: fewer chunks meet, so the factor falls."""
    events = load_table(spark, sf_dir, "events")
    body = F.concat_ws(",", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in events.columns], F.lit("\n"))
    lines = events.withColumn("line", body).withColumn("block", F.floor(F.col("event_id") / 8))
    chunks = lines.groupBy("block").agg(F.min("ts").alias("ts"), F.array_sort(F.collect_list(F.struct("event_id", "line"))).alias("x")).select("block", "ts", F.concat_ws("", F.transform("x", lambda v: v.line)).alias("body"))
    chunks = stage(chunks, "chunks")
    out = None
    for span in (31, 14, 7):
        for first in range(0, 31, span):
            begin = F.lit("2024-01-01").cast("timestamp_ntz") + F.make_dt_interval(F.lit(first))
            own = chunks.where((F.col("ts") >= begin) & (F.col("ts") < begin + F.make_dt_interval(F.lit(span))))
            f = own.select(F.lit("events").alias("file_id"), F.lit(0).alias("generation"), F.col("block").alias("seq"), F.col("block").alias("pos"), "body")
            regions = ar.migrate(ar.build_store(f)).regions.agg(F.sum("raw_len").alias("raw"), F.sum("comp_len").alias("out")).withColumn("span", F.lit(span))
            out = regions if out is None else out.union(regions)
    return out.groupBy("span").agg((F.sum("raw") / F.sum("out")).alias("cf"))
