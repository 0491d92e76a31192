"""The paper's methods over the given tables: chunks, features, clusters, recipes, movers, round trips, the cost model."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.config import DEFAULT_SCALED, LARGE_SCALED, SMALL_SCALED, ChunkSpec, Config
from regroup.functions.sqlfeatures import features_sql, match_probability, permutation_constants, superfeatures
from regroup.operators import cluster
from regroup.operators.dedup import dedup_estimate, dedup_factor, first_copies
from regroup.operators.metrics import chunk_sizes, fragmentation, pair_quality
from regroup.operators.movers import move, object_digests, same_bytes
from regroup.operators.packing import compress_plain, decompress_plain
from regroup.operators.positions import running_totals
from regroup.operators.recipe import layout_recipe, recipe_overhead, restore_recipe, validate_recipes
from regroup.operators.relational import chunks_in_range
from regroup.operators.segment import chunk_fixed, chunk_records, number_chunks, segment_stripes
from regroup.plans import codec as plans
from regroup.plans import costmodel
from regroup.plans.staging import shared_folder, stage
from regroup.queries.registry import query
from regroup.sources.files import export_objects, move_by_seek
from regroup.sources.tables import corpus, load_table, object_from_rows

STRIPE = 1 << 18
CFG = Config(chunks=DEFAULT_SCALED)


def _docs(spark, sf_dir) -> DataFrame:
    return load_table(spark, sf_dir, "documents")


# chunks


@query("""SELECT doc_id, i AS chunk_no, i * 512 AS off, least(512, n - i * 512) AS len, md5(b[i * 512 + 1:i * 512 + 512]) AS fp
    FROM (SELECT doc_id, b, n, unnest(range(0, CAST(ceil(n / 512.0) AS BIGINT))) AS i FROM (SELECT doc_id, encode(text) AS b, octet_length(encode(text)) AS n FROM documents))""")
def chunk_fixed_docs(spark, sf_dir):
    cut = chunk_fixed(_docs(spark, sf_dir), ["doc_id"], F.col("text").cast("binary"), 512)
    return cut.select("doc_id", "chunk_no", "off", "len", F.md5("payload").alias("fp"))


@query("SELECT doc_id, unnest(range(0, len(ls))) AS chunk_no, md5(unnest(ls)) AS fp FROM (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents)")
def chunk_lines_docs(spark, sf_dir):
    return chunk_records(_docs(spark, sf_dir), ["doc_id"], "text", "\n").select("doc_id", "chunk_no", F.md5(F.col("chunk").cast("binary")).alias("fp"))


def _doc_objects(spark, sf_dir) -> DataFrame:
    """Each document as an object of one stripe."""
    return _docs(spark, sf_dir).select(F.col("doc_id").cast("string").alias("object_id"), F.lit(0).alias("stripe_no"), F.lit(0).cast("bigint").alias("base_offset"), F.col("text").cast("binary").alias("payload"))


@query("SELECT CAST(doc_id AS VARCHAR) AS object_id, CAST(octet_length(encode(text)) AS BIGINT) AS covered, CAST(0 AS BIGINT) AS first, CAST(0 AS BIGINT) AS gaps FROM documents WHERE octet_length(encode(text)) > 0")
def chunk_variable_cover(spark, sf_dir):
    """Content-defined chunks tile every object."""
    from pyspark.sql import Window

    meta = number_chunks(segment_stripes(_doc_objects(spark, sf_dir), CFG.but(chunks=ChunkSpec(avg=512))))
    w = Window.partitionBy("object_id").orderBy("chunk_no")
    gap = F.coalesce((F.lead("byte_off").over(w) != F.col("byte_off") + F.col("byte_len")).cast("bigint"), F.lit(0))
    return meta.withColumn("gap", gap).groupBy("object_id").agg(F.sum("byte_len").alias("covered"), F.min("byte_off").alias("first"), F.sum("gap").alias("gaps"))


@query()
def chunk_variable_stats(spark, sf_dir):
    sizes = [chunk_sizes(segment_stripes(corpus(spark, sf_dir, "c_docs", STRIPE), CFG.but(chunks=c))).withColumn("target", F.lit(c.avg)) for c in (SMALL_SCALED, DEFAULT_SCALED, LARGE_SCALED)]
    return sizes[0].union(sizes[1]).union(sizes[2])


def _line_chunks(spark, sf_dir) -> DataFrame:
    lines = chunk_records(_docs(spark, sf_dir), ["doc_id", "source"], "text", "\n")
    return lines.select("source", (F.col("doc_id") * 1_000_000 + F.col("chunk_no")).alias("pos"), F.md5(F.col("chunk").cast("binary")).alias("fp"), F.octet_length("chunk").cast("bigint").alias("byte_len"))


@query("SELECT pos, min(pos) OVER (PARTITION BY fp) AS first_no FROM (SELECT doc_id * 1000000 + unnest(range(0, len(ls))) AS pos, md5(unnest(ls)) AS fp FROM (SELECT doc_id, string_split(text, chr(10)) AS ls FROM documents))")
def dedup_first_copies(spark, sf_dir):
    return first_copies(_line_chunks(spark, sf_dir), "pos")[1]


@query("""SELECT source, CAST(sum(a) AS BIGINT) AS logical_bytes, CAST(sum(o) AS BIGINT) AS unique_bytes, round(sum(a) / sum(o), 9) AS factor FROM (
    SELECT source, fp, sum(n) AS a, max(n) AS o FROM (
        SELECT source, md5(b[i * 512 + 1:i * 512 + 512]) AS fp, least(512, n - i * 512) AS n
        FROM (SELECT source, b, n, unnest(range(0, CAST(ceil(n / 512.0) AS BIGINT))) AS i FROM (SELECT source, encode(text) AS b, octet_length(encode(text)) AS n FROM documents))) GROUP BY ALL) GROUP BY source""")
def dedup_factor_by_source(spark, sf_dir):
    cut = chunk_fixed(_docs(spark, sf_dir), ["source"], F.col("text").cast("binary"), 512).withColumn("fp", F.md5("payload"))
    return dedup_factor(cut, ["source"], "len").withColumn("factor", F.round("factor", 9))


@query()
def dedup_approx(spark, sf_dir):
    return dedup_estimate(_line_chunks(spark, sf_dir))


# features in SQL


def _sql_features(n: int = 16, slots: int = 4) -> str:
    """WITH parts: t (distinct texts, pos the first document), f (features), s (super-features)."""
    fs = ", ".join(f"list_max(list_transform(hs, lambda h: (h * {m} + {a}) % 4294967296))" for m, a in permutation_constants(n))
    per = n // slots
    ss = ", ".join(f"('0x' || substr(md5('{k + 1},' || array_to_string(list_transform(f[{k * per + 1}:{k * per + per}], lambda x: CAST(x AS VARCHAR)), ',')), 1, 15))::BIGINT" for k in range(slots))
    return f"""t AS (SELECT min(doc_id) AS pos, text FROM documents GROUP BY text),
        w AS (SELECT pos, text, string_split(text, ' ') AS ws FROM t),
        h AS (SELECT pos, list_distinct(CASE WHEN len(ws) < 4 THEN [('0x' || substr(md5(text), 1, 8))::BIGINT]
            ELSE list_transform(range(1, len(ws) - 2), lambda i: ('0x' || substr(md5(array_to_string(ws[i:i + 3], ' ')), 1, 8))::BIGINT) END) AS hs FROM w),
        f AS (SELECT pos, [{fs}] AS f FROM h),
        s AS (SELECT pos, f, [{ss}] AS sf FROM f)"""


def text_chunks(spark, sf_dir, n: int = 16, slots: int = 4) -> DataFrame:
    """Distinct texts as chunks: scope, pos (first document), features, sf."""
    one = _docs(spark, sf_dir).groupBy("text").agg(F.min("doc_id").alias("pos")).select(F.lit("").alias("scope"), "pos", "text")
    return superfeatures(features_sql(one, ["scope", "pos"], "text", n=n), slots, n // slots)


def _joined(c: str):
    return F.array_join(F.transform(c, lambda x: x.cast("string")), ",")


@query(f"WITH {_sql_features()} SELECT pos, array_to_string(list_transform(f, lambda x: CAST(x AS VARCHAR)), ',') AS features FROM s")
def sql_features(spark, sf_dir):
    return text_chunks(spark, sf_dir).select("pos", _joined("features").alias("features"))


@query(f"WITH {_sql_features()} SELECT pos, array_to_string(list_transform(sf, lambda x: CAST(x AS VARCHAR)), ',') AS sf FROM s")
def sql_superfeatures(spark, sf_dir):
    return text_chunks(spark, sf_dir).select("pos", _joined("sf").alias("sf"))


@query("""WITH w AS (SELECT doc_id, list_distinct(string_split(coalesce(text, ''), ' ')) AS ws FROM documents), c AS (SELECT a.doc_id, len(a.ws) + len(b.ws) AS both_, len(list_intersect(a.ws, b.ws)) AS common FROM w a JOIN w b ON b.doc_id = a.doc_id + 1)
    SELECT doc_id, n, 4 AS g, round(common / (both_ - common), 9) AS r, round(1 - (1 - (common / (both_ - common)) ** 4) ** n, 9) AS p FROM c, (VALUES (1), (2), (3), (4)) v(n)""")
def match_probability_grid(spark, sf_dir):
    """The chance of a match in 1 to 4 slots for the resemblance of each document's words to the next one's."""
    words = _docs(spark, sf_dir).select("doc_id", F.array_distinct(F.split(F.coalesce("text", F.lit("")), " ", -1)).alias("ws"))
    pairs = words.join(words.select((F.col("doc_id") - 1).alias("doc_id"), F.col("ws").alias("next")), "doc_id")
    common = pairs.select("doc_id", F.size(F.array_intersect("ws", "next")).alias("common"), (F.size("ws") + F.size("next")).alias("both"))
    r = common.select("doc_id", (F.col("common") / (F.col("both") - F.col("common"))).alias("r"), F.explode(F.array(*map(F.lit, (1, 2, 3, 4)))).alias("n"))
    return r.select("doc_id", "n", F.lit(4).alias("g"), F.round("r", 9).alias("r"), F.round(match_probability(F.col("r"), F.lit(4), F.col("n")), 9).alias("p"))


# clusters


def _sql_greedy(slots: int = 4) -> str:
    """WITH parts up to r: pos, leader, via of the sequential rule."""
    hits = ", ".join(f"list_filter(r.heads, lambda x: x.v[{k}] = o.sf[{k}])[1].p AS h{k}" for k in range(1, slots + 1))
    all_ = ", ".join(f"h{k}" for k in range(1, slots + 1))
    via = " ".join(f"WHEN h{k} IS NOT NULL THEN {k}" for k in range(1, slots + 1))
    return f"""{_sql_features()},
        o AS MATERIALIZED (SELECT row_number() OVER (ORDER BY pos) AS i, pos, sf FROM s),
        r AS (
            SELECT CAST(0 AS BIGINT) AS i, CAST(NULL AS BIGINT) AS pos, CAST(NULL AS BIGINT) AS leader, CAST(NULL AS INT) AS via, CAST([] AS STRUCT(p BIGINT, v BIGINT[])[]) AS heads
            UNION ALL
            SELECT i, pos, coalesce({all_}, pos), CASE {via} END, CASE WHEN coalesce({all_}) IS NULL THEN list_append(heads, {{'p': pos, 'v': sf}}) ELSE heads END
            FROM (SELECT o.i, o.pos, o.sf, r.heads, {hits} FROM r JOIN o ON o.i = r.i + 1))"""


def _greedy_query(slots: int):
    @query(f"WITH RECURSIVE {_sql_greedy(slots)} SELECT pos, leader, via AS via_slot FROM r WHERE i > 0", name=f"cluster_greedy_docs_{slots}")
    def run(spark, sf_dir):
        return cluster.cluster_greedy(text_chunks(spark, sf_dir).select("scope", "pos", "sf"), slots).drop("scope")

    return run


for _n in (1, 2, 3, 4):
    _greedy_query(_n)


@query(f"WITH RECURSIVE {_sql_greedy()} SELECT pos, leader, via AS via_slot FROM r WHERE i > 0")
def cluster_greedy_rounds(spark, sf_dir):
    """The same, with the parallel rounds down to the last chunk."""
    return cluster.cluster_greedy(text_chunks(spark, sf_dir).select("scope", "pos", "sf"), 4, finish_rows=0).drop("scope")


@query(f"WITH RECURSIVE {_sql_greedy()} SELECT pos, leader, via AS via_slot FROM r WHERE i > 0")
def cluster_greedy_single_task(spark, sf_dir):
    return cluster.cluster_greedy_seq(text_chunks(spark, sf_dir), 4).drop("scope")


def _sql_sorted(slots: int) -> str:
    parts = ["c0 AS (SELECT pos, sf, CAST(NULL AS BIGINT) AS leader, CAST(NULL AS INT) AS via FROM s)"]
    for k in range(1, slots + 1):
        w = f"(PARTITION BY leader IS NULL, sf[{k}])"
        parts.append(f"c{k} AS (SELECT pos, sf, CASE WHEN leader IS NOT NULL THEN leader WHEN count(*) OVER {w} > 1 THEN min(pos) OVER {w} END AS leader, CASE WHEN leader IS NOT NULL THEN via WHEN count(*) OVER {w} > 1 AND pos > min(pos) OVER {w} THEN {k} END AS via FROM c{k - 1})")
    return ", ".join(parts)


@query(f"WITH {_sql_features()}, {_sql_sorted(4)} SELECT pos, coalesce(leader, pos) AS leader, via AS via_slot FROM c4")
def cluster_sorted_docs(spark, sf_dir):
    return cluster.cluster_sorted(text_chunks(spark, sf_dir), 4).drop("scope")


@query()
def cluster_sorted_joining(spark, sf_dir):
    return cluster.cluster_stats(cluster.cluster_sorted(text_chunks(spark, sf_dir), 4, join_existing=True))


@query(f"""WITH RECURSIVE {_sql_greedy()}, l AS (SELECT s.pos, s.sf FROM r JOIN s ON r.pos = s.pos WHERE r.leader = r.pos),
    m AS (SELECT s.pos, l.pos AS leader, CAST((s.sf[1] = l.sf[1])::INT + (s.sf[2] = l.sf[2])::INT + (s.sf[3] = l.sf[3])::INT + (s.sf[4] = l.sf[4])::INT AS INT) AS common FROM s JOIN l ON l.pos < s.pos WHERE s.pos NOT IN (SELECT pos FROM l)),
    b AS (SELECT pos, arg_max(leader, (common, -leader)) AS leader, max(common) AS common FROM m WHERE common > 0 GROUP BY pos)
    SELECT pos, pos AS leader, CAST(NULL AS INT) AS via_slot FROM l UNION ALL SELECT pos, leader, common FROM b""")
def cluster_best_match_docs(spark, sf_dir):
    return cluster.cluster_best_match(text_chunks(spark, sf_dir), 4).drop("scope")


_COMMON = " + ".join(f"(a.f[{j}] = b.f[{j}])::INT" for j in range(1, 17))


@query(f"""WITH {_sql_features()}, p AS (SELECT a.pos AS a, b.pos AS b, CAST({_COMMON} AS INT) AS common FROM s a JOIN s b ON a.pos < b.pos),
    m AS (SELECT b AS pos, arg_max(a, (common, -a)) AS leader, max(common) AS common FROM p WHERE common >= 8 GROUP BY b)
    SELECT s.pos, coalesce(m.leader, s.pos) AS leader, m.common AS via_slot FROM s LEFT JOIN m ON s.pos = m.pos""")
def cluster_all_features_docs(spark, sf_dir):
    return cluster.cluster_all_features(text_chunks(spark, sf_dir), 8).drop("scope")


@query(f"""WITH RECURSIVE {_sql_features()}, e AS (SELECT DISTINCT a.pos AS x, b.pos AS y FROM s a JOIN s b ON a.pos <> b.pos AND (a.sf[1] = b.sf[1] OR a.sf[2] = b.sf[2] OR a.sf[3] = b.sf[3] OR a.sf[4] = b.sf[4])),
    c AS (SELECT pos, pos AS root FROM s UNION SELECT e.y, c.root FROM c JOIN e ON e.x = c.pos)
    SELECT pos, min(root) AS leader FROM c GROUP BY pos""")
def cluster_components_docs(spark, sf_dir):
    return cluster.cluster_components(text_chunks(spark, sf_dir), 4).select("pos", "leader")


@query(f"WITH RECURSIVE {_sql_greedy()} SELECT members, count(*) AS clusters, CAST(sum(members) AS BIGINT) AS chunks FROM (SELECT leader, count(*) AS members FROM r WHERE i > 0 GROUP BY leader) GROUP BY members")
def cluster_size_histogram(spark, sf_dir):
    return cluster.cluster_stats(cluster.cluster_greedy(text_chunks(spark, sf_dir), 4))


@query(f"WITH RECURSIVE {_sql_greedy()} SELECT leader, count(*) AS members FROM r WHERE i > 0 GROUP BY leader ORDER BY members DESC, leader LIMIT 10")
def cluster_top_k(spark, sf_dir):
    a = cluster.cluster_greedy(text_chunks(spark, sf_dir), 4)
    return a.groupBy("leader").agg(F.count("*").alias("members")).orderBy(F.desc("members"), "leader").limit(10)


@query(f"WITH RECURSIVE {_sql_greedy()} SELECT via AS via_slot, count(*) AS followers FROM r WHERE i > 0 AND via IS NOT NULL GROUP BY via")
def cluster_slot_shares(spark, sf_dir):
    return cluster.slot_shares(cluster.cluster_greedy(text_chunks(spark, sf_dir), 4))


@query()
def detection_quality(spark, sf_dir):
    """Pairs (leader, follower) against pairs that agree in half their features."""
    chunks = stage(text_chunks(spark, sf_dir), "chunks")
    matches = stage(cluster.all_feature_matches(chunks, 8), "truth")
    truth, out = matches.select("scope", "a", "b"), None
    methods = cluster.METHODS | {"features": lambda rows, _: cluster.cluster_all_features(rows, 8, matches)}
    for name, f in methods.items():
        found = f(chunks, 4).where("leader <> pos").select("scope", F.col("leader").alias("a"), F.col("pos").alias("b"))
        one = pair_quality(stage(found, "found"), truth).withColumn("method", F.lit(name))
        out = one if out is None else out.union(one)
    return out


# recipes and movers


def doc_plan(spark, sf_dir):
    """Documents as chunks of one object: layout and restore recipe by greedy clusters of their texts."""
    docs = _docs(spark, sf_dir).select(F.lit("c_docs").alias("object_id"), F.col("doc_id").alias("chunk_no"), "text")
    firsts = docs.groupBy("text").agg(F.min("chunk_no").alias("first_no"))
    refs = docs.join(firsts, "text").select("object_id", "chunk_no", "first_no")
    assign = cluster.cluster_greedy(text_chunks(spark, sf_dir), 4)
    unique = docs.join(firsts, (docs.chunk_no == firsts.first_no) & (docs.text == firsts.text), "left_semi").select("object_id", "chunk_no", F.col("chunk_no").cast("int").alias("stripe_no"), F.lit(0).alias("in_stripe"), F.octet_length("text").alias("byte_len"))
    layout = stage(layout_recipe(unique.join(assign.select(F.col("pos").alias("chunk_no"), F.col("leader").alias("leader_no")), "chunk_no")), "layout")
    return docs, refs, layout


_LAYOUT = f"""{_sql_greedy()}, y AS (SELECT r.pos AS chunk_no, r.leader AS leader_no, CAST(strlen(t.text) AS BIGINT) AS byte_len, row_number() OVER w - 1 AS out_no, CAST(sum(strlen(t.text)) OVER w - strlen(t.text) AS BIGINT) AS out_off
    FROM r JOIN t ON r.pos = t.pos WHERE i > 0 WINDOW w AS (ORDER BY r.leader, r.pos))"""


@query(f"WITH RECURSIVE {_LAYOUT} SELECT chunk_no, leader_no, byte_len, out_no, out_off FROM y")
def layout_recipe_docs(spark, sf_dir):
    return doc_plan(spark, sf_dir)[2].select("chunk_no", "leader_no", F.col("byte_len").cast("bigint").alias("byte_len"), "out_no", "out_off")


@query(f"WITH RECURSIVE {_LAYOUT} SELECT d.doc_id AS chunk_no, out_no, out_off FROM documents d JOIN t ON d.text = t.text JOIN y ON y.chunk_no = t.pos")
def restore_recipe_docs(spark, sf_dir):
    _, refs, layout = doc_plan(spark, sf_dir)
    return restore_recipe(layout, refs).select("chunk_no", "out_no", "out_off")


@query("SELECT 'c_docs' AS object_id, CAST(0 AS BIGINT) AS not_dense, CAST(0 AS BIGINT) AS gaps, CAST(0 AS BIGINT) AS not_inverse")
def recipe_inverse_check(spark, sf_dir):
    _, refs, layout = doc_plan(spark, sf_dir)
    return validate_recipes(layout, restore_recipe(layout, refs))


@query(f"WITH RECURSIVE {_LAYOUT}, z AS (SELECT out_no, CASE WHEN chunk_no = lag(chunk_no) OVER (ORDER BY out_no) + 1 THEN 0 ELSE 1 END AS b FROM y) SELECT 'c_docs' AS object_id, count(*) AS chunks, CAST(sum(b) AS BIGINT) AS runs FROM z")
def fragmentation_runs(spark, sf_dir):
    return fragmentation(doc_plan(spark, sf_dir)[2]).select("object_id", "chunks", "runs")


def _mover_query(mover: str):
    @query(f"WITH RECURSIVE {_LAYOUT} SELECT out_no, out_off, md5(t.text) AS fp FROM y JOIN t ON t.pos = y.chunk_no", name=f"regrouped_bytes_{mover}")
    def run(spark, sf_dir):
        docs, _, layout = doc_plan(spark, sf_dir)
        stripes = docs.select("object_id", F.col("chunk_no").cast("int").alias("stripe_no"), F.lit(0).cast("bigint").alias("base_offset"), F.col("text").cast("binary").alias("payload"))
        if mover == "seek":
            moved = move_by_seek(export_objects(stripes, f"{shared_folder(spark)}/objects-{uuid.uuid4().hex}"), layout)
        else:
            moved = move(stripes, layout, mover, 1 << 20)
        return moved.select("out_no", "out_off", F.md5("payload").alias("fp"))

    return run


for _m in ("memory", "per_chunk", "multipass", "shuffle", "seek"):
    _mover_query(_m)


@query("SELECT chunk, layout, restore FROM (VALUES (0, 0, 0), (1, 3, 2), (2, 1, 4), (3, 5, 1), (4, 2, 5), (5, 4, 3)) v(chunk, layout, restore)")
def figure_two_recipes(spark, sf_dir):
    """Six chunks, of which the fourth is like the first and the sixth like the second."""
    sf = [[1, 11], [2, 12], [3, 13], [1, 14], [5, 15], [2, 16]]
    rows = spark.createDataFrame([("", i, s) for i, s in enumerate(sf)], "scope string, pos long, sf array<bigint>")
    leaders = cluster.cluster_greedy(rows, 2)
    unique = leaders.select(F.lit("toy").alias("object_id"), F.col("pos").alias("chunk_no"), F.col("leader").alias("leader_no"), F.lit(1).alias("byte_len"))
    layout = stage(layout_recipe(unique), "layout")
    restore = restore_recipe(layout, unique.select("object_id", "chunk_no", F.col("chunk_no").alias("first_no")))
    a = layout.select(F.col("out_no").cast("int").alias("chunk"), F.col("chunk_no").cast("int").alias("layout"))
    return a.join(restore.select(F.col("chunk_no").cast("int").alias("chunk"), F.col("out_no").cast("int").alias("restore")), "chunk")


@query("""WITH d AS (SELECT doc_id, CAST(strlen(text) AS BIGINT) AS n, CAST(sum(strlen(text)) OVER (ORDER BY doc_id) - strlen(text) AS BIGINT) AS off FROM documents)
    SELECT range_id, doc_id AS chunk_no FROM d JOIN (VALUES (1, 0, 1), (2, 1000, 90000), (3, 250000, 250001), (4, 400000, 700000)) r(range_id, lo, hi) ON off < hi AND off + n > lo WHERE n > 0""")
def byte_range_lookup(spark, sf_dir):
    docs = _docs(spark, sf_dir).select(F.lit("c_docs").alias("object_id"), F.col("doc_id").alias("chunk_no"), F.octet_length("text").cast("bigint").alias("byte_len"))
    layout = running_totals(docs, ["object_id", "chunk_no"], "byte_len").withColumnRenamed("start", "byte_off")
    ranges = spark.createDataFrame([(1, "c_docs", 0, 1), (2, "c_docs", 1000, 90000), (3, "c_docs", 250000, 250001), (4, "c_docs", 400000, 700000)], "range_id int, object_id string, lo bigint, hi bigint")
    return chunks_in_range(layout, ranges).select("range_id", "chunk_no")


# round trips


def _source_objects(spark, sf_dir, stripe: int = 1 << 16) -> DataFrame:
    """The documents of each source as one object."""
    return stage(object_from_rows(_docs(spark, sf_dir), F.col("source"), ["doc_id"], F.concat("text", F.lit("\n")), stripe), "objects")


_SOURCES = "SELECT source AS object_id, CAST(sum(strlen(text) + 1) AS BIGINT) AS n_bytes, sha256(string_agg(text || chr(10), '' ORDER BY doc_id)) AS sha256 FROM documents GROUP BY source"
_PAGES = "SELECT 'c_pages' AS object_id, CAST(sum(strlen(html) + 1) AS BIGINT) AS n_bytes, sha256(string_agg(html || chr(10), '' ORDER BY page_id)) AS sha256 FROM pages"
_CONV = "SELECT 'c_conv' AS object_id, CAST(sum(strlen(role) + strlen(text) + 3) AS BIGINT) AS n_bytes, sha256(string_agg(role || ': ' || text || chr(10), '' ORDER BY conv_id, turn)) AS sha256 FROM conversations"


def roundtrip(stripes: DataFrame, cfg: Config) -> DataFrame:
    packs = stage(plans.regroup_compress(stripes, cfg), "packs")
    return object_digests(plans.regroup_decompress(packs, cfg))


def _roundtrip_query(codec: str):
    @query(_SOURCES, name=f"roundtrip_{codec}")
    def run(spark, sf_dir):
        return roundtrip(_source_objects(spark, sf_dir), CFG.but(codec=codec))

    return run


for _c in ("gzip", "bzip2", "lzma", "longrange", "lz", "zstd", "none"):
    _roundtrip_query(_c)


def _chunk_query(name: str, spec: ChunkSpec):
    @query(_PAGES, name=f"roundtrip_{name}")
    def run(spark, sf_dir):
        return roundtrip(corpus(spark, sf_dir, "c_pages", STRIPE), CFG.but(chunks=spec))

    return run


for _name, _spec in {"fixed": ChunkSpec("fixed", 2048), "variable_2k": ChunkSpec(avg=2048), "variable_8k": ChunkSpec(avg=8192), "variable_32k": ChunkSpec(avg=32768)}.items():
    _chunk_query(_name, _spec)


@query(_CONV)
def roundtrip_multipass(spark, sf_dir):
    return roundtrip(corpus(spark, sf_dir, "c_conv", STRIPE), CFG.but(mover="multipass", band_bytes=100_000, frame_bytes=50_000))


def _delta_query(name: str, primed: bool):
    @query(_SOURCES, name=name)
    def run(spark, sf_dir):
        packs = stage(plans.delta_compress(_source_objects(spark, sf_dir), CFG, primed=primed), "packs")
        return object_digests(plans.delta_decompress(packs, primed))

    return run


_delta_query("roundtrip_delta", False)
_delta_query("roundtrip_delta_primed", True)


@query(_SOURCES)
def roundtrip_plain(spark, sf_dir):
    from regroup.functions.codecs import Codec

    return object_digests(decompress_plain(stage(compress_plain(_source_objects(spark, sf_dir), Codec("gzip"), 1 << 16), "packs")))


@query(_SOURCES)
def roundtrip_dedup_only(spark, sf_dir):
    packs = stage(plans.compress_dedup_only(_source_objects(spark, sf_dir), CFG), "packs")
    return object_digests(plans.regroup_decompress(packs, CFG))


@query("SELECT sha256(encode(string_agg(text || chr(10), '' ORDER BY doc_id))[10001:20000]) AS sha256 FROM documents WHERE source = 'src3'")
def read_range_digest(spark, sf_dir):
    packs = stage(plans.regroup_compress(_source_objects(spark, sf_dir), CFG.but(frame_bytes=30_000)), "packs")
    return plans.read_range(packs, CFG.but(frame_bytes=30_000), "src3", 10_000, 20_000).select(F.sha2("payload", 256).alias("sha256"))


@query(_CONV)
def pack_roundtrip(spark, sf_dir):
    """Through pack files."""
    from regroup.operators.packing import read_pack, write_pack

    path = f"{shared_folder(spark)}/pack-{uuid.uuid4().hex}"
    write_pack(plans.regroup_compress(corpus(spark, sf_dir, "c_conv", STRIPE), CFG), path, CFG)
    return object_digests(plans.regroup_decompress(read_pack(spark, path), CFG))


@query()
def recipe_overhead_docs(spark, sf_dir):
    """Recipes of block numbers and of offsets: bytes as written and before compression, and their share."""
    out = None
    for spec in (ChunkSpec("fixed", 2048), ChunkSpec(avg=2048), ChunkSpec(avg=8192)):
        stripes = corpus(spark, sf_dir, "c_docs", STRIPE)
        one = recipe_overhead(plans.regroup_compress(stripes, CFG.but(chunks=spec))).select(F.lit(f"{spec.kind} {spec.avg}").alias("chunks"), "recipe_bytes", "recipe_raw", (F.col("recipe_bytes") / F.col("frame_bytes")).alias("share"))
        out = one if out is None else out.union(one)
    return out


# the cost model


#: Bytes of the documents of each source.
SOURCE_BYTES = "(SELECT source, CAST(sum(strlen(coalesce(text, ''))) AS DOUBLE) AS size FROM documents GROUP BY source)"


def source_bytes(spark, sf_dir) -> DataFrame:
    return _docs(spark, sf_dir).groupBy("source").agg(F.sum(F.octet_length(F.coalesce("text", F.lit("")))).cast("double").alias("size"))


@query(f"""SELECT source, p, mb, q, kb, round(p * size / (mb * 1048576.0::DOUBLE), 6) AS multipass_s, round(size / (kb * 1024) / q, 6) AS per_chunk_s, round((p - 1) * q * (kb * 1024) / (mb * 1048576.0::DOUBLE), 9) AS breakeven
    FROM {SOURCE_BYTES} a, (VALUES (2), (3)) b(p), (VALUES (100.0::DOUBLE), (264.0::DOUBLE)) c(mb), (VALUES (100.0::DOUBLE), (22000.0::DOUBLE)) d(q), (VALUES (2), (8), (32)) e(kb)""")
def cost_model_grid(spark, sf_dir):
    """What moving the documents of each source costs in passes and by positioned reads."""
    from regroup.operators.relational import param_grid

    g = source_bytes(spark, sf_dir).crossJoin(F.broadcast(param_grid(spark, p=[2, 3], mb=[100.0, 264.0], q=[100.0, 22000.0], kb=[2, 8, 32])))
    size, band, chunk = F.col("size"), F.col("mb") * 2.0**20, F.col("kb") * 1024
    return g.select("source", F.col("p").cast("int"), "mb", "q", F.col("kb").cast("int"), F.round(costmodel.cost_multipass(size, F.col("p"), band), 6).alias("multipass_s"), F.round(costmodel.cost_per_chunk(size, chunk, F.col("q")), 6).alias("per_chunk_s"), F.round(costmodel.breakeven_fraction(F.col("p"), F.col("q"), chunk, band), 9).alias("breakeven"))


def flagship(spark, sf_dir) -> DataFrame:
    """The regroup codec over c_docs: bytes, factors and whether the way back is exact, one row an object."""
    from regroup.functions.codecs import Codec

    cfg = CFG.but(frame_bytes=1 << 20)
    stripes = stage(corpus(spark, sf_dir, "c_docs", STRIPE), "stripes")
    p = plans.plan(plans.analyse(stripes, cfg), cfg)
    packs = stage(plans.regroup_compress(stripes, cfg, p), "packs")
    plain = compress_plain(stripes, Codec("gzip"), cfg.frame_bytes).groupBy("object_id").agg(F.sum("comp_len").alias("plain_bytes"))
    sizes = p.layout.groupBy("object_id").agg(F.sum("byte_len").alias("unique_bytes"))
    out = packs.groupBy("object_id").agg(F.sum("comp_len").alias("regrouped_bytes"), F.sum(F.when(F.col("kind") == "recipe", F.col("comp_len"))).alias("recipe_bytes"))
    joined = same_bytes(stripes, plans.regroup_decompress(packs, cfg)).join(sizes, "object_id").join(plain, "object_id").join(out, "object_id")
    return joined.select("object_id", "raw_bytes", "unique_bytes", "plain_bytes", "regrouped_bytes", "recipe_bytes", (F.col("raw_bytes") / F.col("plain_bytes")).alias("cf_plain"), (F.col("raw_bytes") / F.col("regrouped_bytes")).alias("cf_regrouped"), "lossless")


@query()
def regroup_codec(spark, sf_dir):
    return flagship(spark, sf_dir)
