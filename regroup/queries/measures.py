"""Measures and models with SQL of their own, and what SQL can say of queries whose sizes depend on codec bytes."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.config import DEFAULT_SCALED, LARGE_SCALED, SMALL_SCALED, ChunkSpec, Config
from regroup.operators import archive as ar
from regroup.operators import cluster
from regroup.operators.dedup import dedup_estimate
from regroup.operators.metrics import memory_footprint, sample_gain
from regroup.operators.movers import object_digests, same_bytes
from regroup.operators.recipe import layout_recipe, recipe_overhead
from regroup.operators.relational import param_grid
from regroup.operators.segment import chunk_auto, segment_stripes
from regroup.plans import codec as plans
from regroup.plans import costmodel
from regroup.plans.staging import shared_folder, stage
from regroup.queries.archive import _FILES, store
from regroup.queries.core import CFG, SOURCE_BYTES, STRIPE, _line_chunks, _sql_features, source_bytes, text_chunks
from regroup.queries.experiments import _RAW
from regroup.queries.registry import QUERIES, query
from regroup.sources.files import export_objects, list_files, read_stripes
from regroup.sources.tables import corpus, load_table, object_from_fixed_width


@query(f"""SELECT source, p, f, tasks, round(p * size / 104857600.0::DOUBLE * (1 - f), 6) AS broken_s, CAST(greatest(1, ceil(size / 5164698624.0::DOUBLE)) AS BIGINT) AS passes, round((size / 1048576.0::DOUBLE / 100.0::DOUBLE + 2 * (size / 1048576.0::DOUBLE) / 400.0::DOUBLE) / tasks, 6) AS shuffle_s
    FROM {SOURCE_BYTES} a, (VALUES (2), (3)) b(p), (VALUES (0.0::DOUBLE), (0.016::DOUBLE), (0.5::DOUBLE)) c(f), (VALUES (8), (1000)) d(tasks)""")
def cost_model_streams(spark, sf_dir):
    """For the documents of each source: passes that skip the dispersed share, the passes that bands of 4.81 GB need, and one shuffle."""
    g = source_bytes(spark, sf_dir).crossJoin(F.broadcast(param_grid(spark, p=[2, 3], f=[0.0, 0.016, 0.5], tasks=[8, 1000])))
    size = F.col("size")
    return g.select("source", F.col("p").cast("int"), "f", F.col("tasks").cast("int"), F.round(costmodel.cost_broken_stream(size, F.col("p"), 100 * 2.0**20, F.col("f")), 6).alias("broken_s"), costmodel.passes(size, F.lit(5164698624.0)).cast("long").alias("passes"), F.round(costmodel.cost_shuffle(size, 100.0, 400.0, F.col("tasks")), 6).alias("shuffle_s"))


@query("""SELECT source, chunks, dictionary, CAST(49152 AS BIGINT) * 131072 AS regions, chunks * 64 AS features, CAST(dictionary AS BIGINT) * 10 AS codec
    FROM (SELECT source, count(DISTINCT text) AS chunks FROM documents GROUP BY source) a, (VALUES (0), (67108864)) b(dictionary)""")
def memory_footprint_grid(spark, sf_dir):
    """Bytes of open regions, of features and of a codec's dictionary, with the distinct texts of each source as chunks."""
    chunks = load_table(spark, sf_dir, "documents").groupBy("source").agg(F.count_distinct("text").alias("chunks"))
    out = None
    for d in (0, 64 << 20):
        m = memory_footprint(F.col("chunks"), dictionary=d)
        one = chunks.select("source", "chunks", F.lit(d).alias("dictionary"), F.lit(m["regions"]).cast("long").alias("regions"), m["features"].alias("features"), F.lit(m["codec"]).cast("long").alias("codec"))
        out = one if out is None else out.union(one)
    return out


@query("""SELECT CAST(link AS DOUBLE) AS link, CAST(r AS BIGINT) AS raw_bytes, round(r / 1048576.0 / link, 6) AS raw_s, round(r / 2 / 1048576.0 / link, 6) AS plain_s, round(r / 4 / 1048576.0 / link + r / 1048576.0 / 50.0, 6) AS regrouped_s, r / 4 / 1048576.0 / link + r / 1048576.0 / 50.0 < r / 2 / 1048576.0 / link AS worth
    FROM (SELECT sum(strlen(text)) AS r FROM documents), (VALUES (1.0::DOUBLE), (10.0), (100.0)) v(link)""")
def wire_saving_by_link(spark, sf_dir):
    """Sending the documents over links of three speeds: as they are, compressed to a half, regrouped to a quarter at 50 MB a second."""
    raw = int(load_table(spark, sf_dir, "documents").agg(F.sum(F.octet_length("text"))).first()[0] or 0)
    rows = []
    for link in (1.0, 10.0, 100.0):
        s = ar.wire_saving(raw, raw / 2, raw / 4, link, 50.0)
        rows.append((link, raw, *(round(s[k], 6) for k in ("raw", "plain", "regrouped")), s["regrouped"] < s["plain"]))
    return spark.createDataFrame(rows, "link double, raw_bytes long, raw_s double, plain_s double, regrouped_s double, worth boolean")


@query("SELECT dataset, 'variable' AS kind FROM (VALUES ('c_docs'), ('c_docs_gen2')) v(dataset)")
def chunk_auto_choice(spark, sf_dir):
    """How a sample of stripes says that objects with shifted copies should be cut."""
    rows = [(name, chunk_auto(corpus(spark, sf_dir, name, STRIPE), CFG.but(chunks=ChunkSpec(avg=512)), 1.0)) for name in ("c_docs", "c_docs_gen2")]
    return spark.createDataFrame(rows, "dataset string, kind string")


@query(f"WITH {_sql_features()} SELECT count(*) AS chunks, count(*) - count(DISTINCT sf[1]) AS similar FROM s WHERE sf[1] % 10 < 3")
def sample_gain_docs(spark, sf_dir):
    """Chunks that would follow another, in a sample of whole groups of one super-feature."""
    return sample_gain(text_chunks(spark, sf_dir), 3)


@query("SELECT chunk, out_no FROM (VALUES (0, 0), (2, 1), (4, 2), (1, 3), (3, 4), (6, 5)) v(chunk, out_no)")
def figure_one_layout(spark, sf_dir):
    """Chunks A B A' B' A'' with a chunk twice between them: similar ones come together, the second copy has no place of its own."""
    sf = {0: [1, 21], 1: [7, 22], 2: [1, 23], 3: [7, 24], 4: [1, 25], 6: [9, 26]}
    rows = spark.createDataFrame([("", i, s) for i, s in sf.items()], "scope string, pos long, sf array<bigint>")
    leaders = cluster.cluster_greedy(rows, 2).select(F.lit("toy").alias("object_id"), F.col("pos").alias("chunk_no"), F.col("leader").alias("leader_no"), F.lit(1).alias("byte_len"))
    return layout_recipe(leaders).select(F.col("chunk_no").cast("int").alias("chunk"), F.col("out_no").cast("int").alias("out_no"))


@query(f"WITH {_sql_features()}, u AS (SELECT pos, unnest(f) AS v, unnest(range(0, 16)) AS j FROM s) SELECT a.pos AS a, b.pos AS b FROM u a JOIN u b ON a.j = b.j AND a.v = b.v AND a.pos < b.pos GROUP BY a.pos, b.pos HAVING count(*) >= 8")
def detection_truth(spark, sf_dir):
    """Pairs that agree in half their features: what detection is held against."""
    return cluster.all_feature_matches(text_chunks(spark, sf_dir), 8).select("a", "b")


@query(f"WITH {_sql_features()} SELECT count(*) AS chunks, TRUE AS led FROM s")
def cluster_joining_facts(spark, sf_dir):
    """The cascade in which chunks may join clusters of earlier slots: every chunk is in one, whose first chunk leads itself."""
    found = stage(cluster.cluster_sorted(text_chunks(spark, sf_dir), 4, join_existing=True), "found")
    heads = found.where("leader = pos").select("scope", F.col("pos").alias("head"))
    both = found.join(heads, (found["scope"] == heads["scope"]) & (F.col("leader") == F.col("head")), "left")
    return both.agg(F.count("*").alias("chunks"), ((F.count("head") == F.count("*")) & F.min(F.col("leader") <= F.col("pos"))).alias("led"))


@query(f"SELECT raw_bytes AS bytes, target, TRUE AS within FROM ({_RAW}), (VALUES (512), (2048), (8192)) v(target) WHERE dataset = 'c_docs'")
def chunk_variable_facts(spark, sf_dir):
    """Bytes that content-defined chunks cover, and whether all but the ends of stripes keep to their bounds."""
    out = None
    for c in (SMALL_SCALED, DEFAULT_SCALED, LARGE_SCALED):
        meta = segment_stripes(corpus(spark, sf_dir, "c_docs", STRIPE), CFG.but(chunks=c))
        last = F.max("in_stripe").over(_stripe())
        kept = (F.col("byte_len") <= c.high) & ((F.col("byte_len") >= c.low) | (F.col("in_stripe") == last))
        one = meta.withColumn("kept", kept).agg(F.sum("byte_len").alias("bytes"), F.min("kept").alias("within")).select("bytes", F.lit(c.avg).alias("target"), "within")
        out = one if out is None else out.union(one)
    return out


def _stripe():
    from pyspark.sql import Window

    return Window.partitionBy("object_id", "stripe_no")


@query("SELECT TRUE AS close")
def dedup_approx_facts(spark, sf_dir):
    """The approximate factor is within a tenth of the exact one."""
    chunks = _line_chunks(spark, sf_dir)
    near = dedup_estimate(chunks).first()["factor_estimate"]
    exact = chunks.agg(F.count("*") / F.count_distinct("fp")).first()[0]
    return spark.createDataFrame([(abs(near / exact - 1) < 0.1,)], "close boolean")


@query("SELECT TRUE AS half")
def recipe_blocks_facts(spark, sf_dir):
    """Recipes of block numbers take at most six tenths of the bytes of recipes of offsets, for the same chunks."""
    stripes, cfg = corpus(spark, sf_dir, "c_docs", STRIPE), CFG.but(chunks=ChunkSpec("fixed", 2048))
    restore = plans.plan(plans.analyse(stripes, cfg), cfg).restore
    from regroup.operators.recipe import recipe_packs

    size = lambda block: recipe_overhead(recipe_packs(restore, block=block)).first()["recipe_raw"]
    return spark.createDataFrame([(size(2048) <= 0.6 * size(None),)], "half boolean")


_ARCHIVE_BYTES = f"""WITH {_FILES}, all_ AS (SELECT 'a_docs' AS dataset, text AS body FROM a_docs
    UNION ALL SELECT 'a_conv', coalesce(role, '') || ': ' || coalesce(text, '') || chr(10) FROM conversations UNION ALL SELECT 'a_pages', coalesce(html, '') FROM pages)
    SELECT dataset, CAST(sum(strlen(body)) AS BIGINT) AS logical, CAST((SELECT sum(strlen(body)) FROM (SELECT DISTINCT dataset, body FROM all_) u WHERE u.dataset = a.dataset) AS BIGINT) AS dedup FROM all_ a GROUP BY dataset"""


def _archives(spark, sf_dir, measure) -> DataFrame:
    out = None
    for name in ("a_docs", "a_conv", "a_pages"):
        s = store(spark, sf_dir, name=name)
        logical = s.file_chunks.join(s.containers.select("fp", "byte_len"), "fp").agg(F.sum("byte_len").alias("logical"))
        one = measure(s).agg(F.sum("raw_len").alias("dedup")).join(logical).select(F.lit(name).alias("dataset"), "logical", "dedup")
        out = one if out is None else out.union(one)
    return out


@query(_ARCHIVE_BYTES)
def archive_summary_facts(spark, sf_dir):
    """Bytes of each archive dataset as stored by files, and after dedup in the regions of a plain copy."""
    return _archives(spark, sf_dir, ar.copy_tier)


@query(_ARCHIVE_BYTES)
def archive_phase_facts(spark, sf_dir):
    """The same from the regions of a migration whose phases read the containers that their filters name."""
    return _archives(spark, sf_dir, lambda s: ar.migrate(s, fpp=0.01).regions)


@query("SELECT 'last' AS scope, TRUE AS slower_when_regrouped, TRUE AS top_third_between")
def readback_facts(spark, sf_dir):
    """The newest backup is slower to read when all is regrouped than as it was, and less so when only the top third is."""
    r = {(x.layout, x.scope): x.slowdown for x in QUERIES["readback_slowdown"](spark, sf_dir).collect()}
    return spark.createDataFrame([("last", r["regrouped", "last"] > 1, r["top third", "last"] < r["regrouped", "last"])], "scope string, slower_when_regrouped boolean, top_third_between boolean")





@query("SELECT 'nation' AS object_id, CAST(count(*) * 36 AS BIGINT) AS n_bytes, sha256(string_agg(rpad(CAST(n_nationkey AS VARCHAR), 6, ' ') || rpad(n_name, 20, ' ') || rpad(CAST(n_regionkey AS VARCHAR), 10, ' '), '' ORDER BY n_nationkey)) AS sha256 FROM nation")
def serialize_fixed_width_digest(spark, sf_dir):
    rows = object_from_fixed_width(load_table(spark, sf_dir, "nation"), "nation", {"n_nationkey": 6, "n_name": 20, "n_regionkey": 10}, ["n_nationkey"])
    return object_digests(rows)


@query("SELECT 'c_embed' AS object_id, CAST(sum(len(embedding)) * 4 AS BIGINT) AS raw_bytes, TRUE AS lossless FROM embeddings")
def serialize_floats_facts(spark, sf_dir):
    """Embeddings as little-endian floats: their bytes, which come back from the codec though they hardly shrink."""
    stripes = stage(corpus(spark, sf_dir, "c_embed"), "floats")
    return same_bytes(stripes, plans.regroup_decompress(stage(plans.regroup_compress(stripes, CFG), "packs"), CFG))


@query(f"WITH {_sql_features()}, d AS (SELECT source, min(doc_id) AS pos, text FROM documents GROUP BY source, text) SELECT d.source AS scope, d.pos, min(d.pos) OVER (PARTITION BY d.source, s.sf[1]) AS leader FROM d JOIN t ON d.text = t.text JOIN s ON s.pos = t.pos")
def cluster_scoped(spark, sf_dir):
    """Clusters by one slot that stay inside a source: the scope of matching."""
    docs = load_table(spark, sf_dir, "documents").groupBy("source", "text").agg(F.min("doc_id").alias("pos"))
    firsts = docs.groupBy("text").agg(F.min("pos").alias("first"))
    sf = text_chunks(spark, sf_dir).select(F.col("pos").alias("first"), "sf")
    rows = docs.join(firsts, "text").join(sf, "first").select(F.col("source").alias("scope"), "pos", "sf")
    return cluster.cluster_sorted(rows, 1).select("scope", "pos", "leader")


def _byte_features(name: str, cfg: Config):
    @query("SELECT count(DISTINCT text) AS texts, TRUE AS same FROM documents WHERE text IS NOT NULL", name=name)
    def run(spark, sf_dir):
        rows = load_table(spark, sf_dir, "documents").where("text IS NOT NULL").select("doc_id", F.col("text").cast("binary").alias("payload"))
        per = ar.byte_sf(rows, "payload", cfg).groupBy("payload").agg(F.count_distinct("sf").alias("kinds"))
        return per.agg(F.count("*").alias("texts"), (F.max("kinds") == 1).alias("same"))

    run.__doc__ = "Equal chunks have equal super-features by the byte kernels, very short and empty ones too."


_byte_features("byte_features_facts", CFG)
_byte_features("sampled_features_facts", CFG.but(sample_bits=4))


@query(f"SELECT dataset, seam, raw_bytes, TRUE AS lossless FROM ({_RAW}), (VALUES ('cut'), ('halo')) v(seam) WHERE dataset IN ('c_docs', 'c_pages')")
def seam_facts(spark, sf_dir):
    """Both ways of cutting at the edges of stripes give every byte back."""
    stripes, out = None, None
    for name in ("c_docs", "c_pages"):
        one = corpus(spark, sf_dir, name, STRIPE)
        stripes = one if stripes is None else stripes.union(one)
    stripes = stage(stripes, "stripes")
    for seam in ("cut", "halo"):
        cfg = CFG.but(seam=seam)
        back = plans.regroup_decompress(stage(plans.regroup_compress(stripes, cfg), "packs"), cfg)
        one = same_bytes(stripes, back).select(F.col("object_id").alias("dataset"), F.lit(seam).alias("seam"), "raw_bytes", "lossless")
        out = one if out is None else out.union(one)
    return out


@query(f"WITH {_FILES} SELECT workers, CAST((SELECT sum(strlen(text)) FROM (SELECT DISTINCT text FROM a_docs)) AS BIGINT) AS dedup FROM (VALUES (1), (2), (4), (8)) v(workers)")
def migration_workers_facts(spark, sf_dir):
    """A plain copy moves the same bytes whatever the number of its tasks."""
    s, out = store(spark, sf_dir), None
    for n in (1, 2, 4, 8):
        one = ar.copy_tier(s, workers=n).agg(F.sum("raw_len").alias("dedup")).select(F.lit(n).alias("workers"), "dedup")
        out = one if out is None else out.union(one)
    return out


@query("SELECT CAST(sum(strlen(coalesce(role, '')) + strlen(coalesce(text, '')) + 3) AS BIGINT) AS bytes, TRUE AS same FROM conversations")
def files_by_stripes_facts(spark, sf_dir):
    """Stripes written as files, and the files read again in ranges of 10,000 bytes: all bytes, and the same in each file."""
    stripes = stage(corpus(spark, sf_dir, "c_conv", STRIPE), "stripes")
    folder = f"{shared_folder(spark)}/objects-{uuid.uuid4().hex}"
    export_objects(stripes, folder)
    back = object_digests(read_stripes(list_files(spark, folder), 10_000))
    name = F.regexp_extract("object_id", "([0-9]+)$", 1).cast("int")
    both = stripes.select("stripe_no", F.sha2("payload", 256).alias("a")).join(back.select(name.alias("stripe_no"), "n_bytes", F.col("sha256").alias("b")), "stripe_no", "full_outer")
    return both.agg(F.sum("n_bytes").alias("bytes"), F.min(F.col("a").eqNullSafe(F.col("b"))).alias("same"))
