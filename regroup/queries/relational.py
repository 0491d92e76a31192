"""The surrounding operators that a user of the methods needs, over the given tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from regroup.plans.staging import shared_folder
from regroup.queries.registry import query
from regroup.sources.tables import load_table


def _t(spark: SparkSession, sf_dir: str, *names: str):
    got = [load_table(spark, sf_dir, n) for n in names]
    return got[0] if len(got) == 1 else got


def _cents(c: str):
    return F.round(F.col(c) * 100).cast("bigint")


def _path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


# sources and sinks


@query("SELECT 'documents' AS t, count(*) AS n FROM documents UNION ALL SELECT 'pages', count(*) FROM pages UNION ALL SELECT 'events', count(*) FROM events UNION ALL SELECT 'lineitem', count(*) FROM lineitem")
def scan_parquet_counts(spark, sf_dir):
    parts = [_t(spark, sf_dir, n).groupBy(F.lit(n).alias("t")).agg(F.count("*").alias("n")) for n in ("documents", "pages", "events", "lineitem")]
    return parts[0].union(parts[1]).union(parts[2]).union(parts[3])


@query("SELECT l_returnflag, CAST(sum(l_quantity) AS BIGINT) AS qty FROM lineitem WHERE l_shipdate < TIMESTAMP '1995-01-01' GROUP BY l_returnflag")
def scan_pruned_columns(spark, sf_dir):
    """Reads three columns; the date reaches the scan as a pushed filter."""
    t = _t(spark, sf_dir, "lineitem").where(F.col("l_shipdate") < F.lit("1995-01-01").cast("timestamp_ntz"))
    return t.groupBy("l_returnflag").agg(F.sum("l_quantity").cast("bigint").alias("qty"))


@query("SELECT c_custkey, c_name, c_nationkey, c_mktsegment FROM customer")
def csv_roundtrip(spark, sf_dir):
    t, path = _t(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_nationkey", "c_mktsegment"), _path(spark, "csv")
    t.write.option("header", True).csv(path)
    return spark.read.schema(t.schema).option("header", True).csv(path)


@query("SELECT event_id, user_id, event_type, props FROM events")
def json_roundtrip(spark, sf_dir):
    t, path = _t(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "props"), _path(spark, "json")
    t.write.json(path)
    return spark.read.schema(t.schema).json(path)


@query("SELECT md5(n_name) AS digest, length(n_name) AS n FROM nation")
def text_lines_roundtrip(spark, sf_dir):
    path = _path(spark, "text")
    _t(spark, sf_dir, "nation").select(F.col("n_name").alias("value")).write.text(path)
    return spark.read.text(path).select(F.md5(F.col("value").cast("binary")).alias("digest"), F.length("value").cast("bigint").alias("n"))


@query()
def binaryfile_digest(spark, sf_dir):
    """Files as objects."""
    from regroup.sources.tables import read_objects

    return read_objects(spark, f"{sf_dir}/nation.parquet").select(F.sha2("payload", 256).alias("sha256"), "n_bytes")


@query("SELECT o_orderstatus, count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders GROUP BY o_orderstatus")
def parquet_partitioned_roundtrip(spark, sf_dir):
    path = _path(spark, "parts")
    _t(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus").write.partitionBy("o_orderstatus").parquet(path)
    return spark.read.parquet(path).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum("o_orderkey").alias("keys"))


@query("SELECT sha256(string_agg(line, '' ORDER BY o_orderkey)) AS sha256, CAST(sum(strlen(line)) AS BIGINT) AS n_bytes FROM (SELECT o_orderkey, o_orderkey || '|' || o_custkey || '|' || o_orderstatus || '|' || o_orderpriority || chr(10) AS line FROM orders)")
def serialize_orders_digest(spark, sf_dir):
    from regroup.operators.movers import object_digests
    from regroup.sources.tables import object_from_lines

    cols = ["o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority"]
    return object_digests(object_from_lines(_t(spark, sf_dir, "orders"), "orders", cols, ["o_orderkey"], stripe_bytes=1 << 16)).select("sha256", "n_bytes")


@query("""SELECT sha256(string_agg(line, '' ORDER BY event_id)) AS sha256, CAST(sum(strlen(line)) AS BIGINT) AS n_bytes FROM (SELECT event_id, '{"event_id":' || event_id || ',"user_id":' || user_id || ',"event_type":"' || event_type || '"}' || chr(10) AS line FROM events)""")
def serialize_events_json_digest(spark, sf_dir):
    from regroup.operators.movers import object_digests
    from regroup.sources.tables import object_from_json

    return object_digests(object_from_json(_t(spark, sf_dir, "events").select("event_id", "user_id", "event_type"), "events", ["event_id"], stripe_bytes=1 << 16)).select("sha256", "n_bytes")


# filters


@query("SELECT doc_id, source FROM documents WHERE lang = 'de' AND source IN ('src1', 'src2', 'src3')")
def filter_documents_lang(spark, sf_dir):
    return _t(spark, sf_dir, "documents").where((F.col("lang") == "de") & F.col("source").isin("src1", "src2", "src3")).select("doc_id", "source")


@query("SELECT event_id FROM events WHERE ts < TIMESTAMP '2024-01-15' AND ts >= TIMESTAMP '2024-01-08'")
def filter_events_age(spark, sf_dir):
    from regroup.operators.archive import select_candidates

    return select_candidates(_t(spark, sf_dir, "events"), "2024-01-15", 7).select("event_id")


@query("SELECT p_partkey, p_name FROM part WHERE p_type LIKE '%STEEL%' OR p_brand LIKE 'Brand#1_'")
def like_predicates(spark, sf_dir):
    return _t(spark, sf_dir, "part").where(F.col("p_type").like("%STEEL%") | F.col("p_brand").like("Brand#1_")).select("p_partkey", "p_name")


# joins


@query("SELECT n_name, r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def join_broadcast_nation_customer(spark, sf_dir):
    """nation and region are fixed lists of 25 and 5 rows."""
    c, n, r = _t(spark, sf_dir, "customer", "nation", "region")
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).groupBy("n_name", "r_name").agg(F.count("*").alias("customers"))


@query("SELECT o_orderpriority, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority")
def join_shuffle_orders_lineitem(spark, sf_dir):
    o, li = _t(spark, sf_dir, "orders", "lineitem")
    both = o.select("o_orderkey", "o_orderpriority").join(li.select("l_orderkey", "l_extendedprice"), F.col("o_orderkey") == F.col("l_orderkey"))
    return both.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(_cents("l_extendedprice")).alias("cents"))


@query("SELECT a.doc_id AS a, b.doc_id AS b FROM documents a JOIN documents b ON md5(a.text) = md5(b.text) AND a.doc_id < b.doc_id AND a.lang = 'de'")
def join_merge_fp(spark, sf_dir):
    d = _t(spark, sf_dir, "documents").select("doc_id", "lang", F.md5(F.col("text").cast("binary")).alias("fp"))
    left = d.where("lang = 'de'").select(F.col("doc_id").alias("a"), "fp")
    return left.hint("merge").join(d.select(F.col("doc_id").alias("b"), "fp"), "fp").where("a < b").select("a", "b")


@query("SELECT lang, quality, count(*) AS n FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id GROUP BY ALL")
def join_left_outer_labels(spark, sf_dir):
    d, lab = _t(spark, sf_dir, "documents", "labels")
    return d.select("doc_id", "lang").join(lab, "doc_id", "left").groupBy("lang", "quality").agg(F.count("*").alias("n"))


@query("WITH a AS (SELECT DISTINCT md5(text) AS fp FROM documents WHERE lang = 'en'), b AS (SELECT DISTINCT md5(text) AS fp FROM documents WHERE source = 'src0') SELECT coalesce(a.fp, b.fp) AS fp, a.fp IS NOT NULL AS in_a, b.fp IS NOT NULL AS in_b FROM a FULL JOIN b ON a.fp = b.fp")
def join_full_outer_generations(spark, sf_dir):
    d = _t(spark, sf_dir, "documents").withColumn("fp", F.md5(F.col("text").cast("binary")))
    a, b = d.where("lang = 'en'").select("fp", F.lit(True).alias("in_a")).distinct(), d.where("source = 'src0'").select("fp", F.lit(True).alias("in_b")).distinct()
    return a.join(b, "fp", "full_outer").select("fp", F.coalesce("in_a", F.lit(False)).alias("in_a"), F.coalesce("in_b", F.lit(False)).alias("in_b"))


@query("SELECT doc_id FROM documents WHERE EXISTS (SELECT 1 FROM documents b WHERE b.source = 'src0' AND md5(b.text) = md5(documents.text)) AND source <> 'src0'")
def semi_archived(spark, sf_dir):
    """Chunks that the archive has already."""
    d = _t(spark, sf_dir, "documents").select("doc_id", "source", F.md5(F.col("text").cast("binary")).alias("fp"))
    return d.where("source <> 'src0'").join(d.where("source = 'src0'").select("fp"), "fp", "left_semi").select("doc_id")


@query("SELECT doc_id FROM documents WHERE md5(text) NOT IN (SELECT md5(text) FROM documents WHERE source = 'src0')")
def anti_new_chunks(spark, sf_dir):
    d = _t(spark, sf_dir, "documents").select("doc_id", "source", F.md5(F.col("text").cast("binary")).alias("fp"))
    return d.join(d.where("source = 'src0'").select("fp"), "fp", "left_anti").select("doc_id")


@query("SELECT w.o_orderkey, count(e.event_id) AS hits FROM orders w JOIN events e ON e.user_id = w.o_custkey AND e.ts >= w.o_orderdate GROUP BY w.o_orderkey")
def range_join_events_windows(spark, sf_dir):
    """A range condition beside an equality, which carries the join."""
    o, e = _t(spark, sf_dir, "orders", "events")
    return o.join(e, (e.user_id == o.o_custkey) & (e.ts >= o.o_orderdate)).groupBy("o_orderkey").agg(F.count("event_id").alias("hits"))


@query("SELECT e.event_id, (SELECT max(o_orderdate) FROM orders o WHERE o.o_custkey = e.user_id AND o.o_orderdate <= e.ts) AS latest FROM events e")
def asof_events_orders(spark, sf_dir):
    """As-of join by one union and a running last value: no pair of rows is ever formed."""
    from regroup.operators.relational import asof_latest

    o, e = _t(spark, sf_dir, "orders", "events")
    left = e.select("event_id", F.col("user_id").alias("k"), F.col("ts").alias("at"))
    right = o.select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("at"), F.col("o_orderdate").alias("latest"))
    return asof_latest(left, right, "k", "at", "latest").select("event_id", "latest")


@query("WITH g AS (SELECT source, doc_id % 4 AS generation, max(doc_id) AS newest FROM documents GROUP BY ALL) SELECT source, p.t, (SELECT max(generation) FROM g WHERE g.source = s.source AND g.newest <= p.t) AS generation FROM (SELECT DISTINCT source FROM documents) s, (VALUES (100), (500), (999)) p(t)")
def asof_generation(spark, sf_dir):
    """The newest generation of each source at several times."""
    d = _t(spark, sf_dir, "documents")
    g = d.groupBy("source", (F.col("doc_id") % 4).alias("generation")).agg(F.max("doc_id").alias("newest"))
    probes = spark.createDataFrame([(100,), (500,), (999,)], "t int")
    grid = d.select("source").distinct().crossJoin(F.broadcast(probes))
    hit = grid.join(g, "source", "left").groupBy("source", "t").agg(F.max(F.when(F.col("newest") <= F.col("t"), F.col("generation"))).alias("generation"))
    return hit


@query("""SELECT source, codec, size, slots, CAST(sum(ceil(strlen(coalesce(text, '')) / size)) AS BIGINT) AS chunks FROM documents, (VALUES ('gzip'), ('bzip2'), ('lzma'), ('longrange')) c(codec), (VALUES (2048), (8192), (32768)) s(size), (VALUES (1), (2), (3), (4)) n(slots)
    GROUP BY source, codec, size, slots""")
def cross_param_grid(spark, sf_dir):
    """A grid of parameters, three short lists, over the sources of the documents: the fixed chunks that each setting makes of them."""
    from regroup.operators.relational import param_grid

    sizes = [2048, 8192, 32768]
    n = F.octet_length(F.coalesce("text", F.lit("")))
    per = _t(spark, sf_dir, "documents").groupBy("source").agg(*[F.sum(F.ceil(n / s)).alias(str(s)) for s in sizes])
    grid = param_grid(spark, codec=["gzip", "bzip2", "lzma", "longrange"], size=sizes, slots=[1, 2, 3, 4])
    both = per.crossJoin(F.broadcast(grid))
    return both.select("source", "codec", "size", "slots", F.coalesce(*[F.when(F.col("size") == s, F.col(str(s))) for s in sizes]).alias("chunks"))


@query("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal > b.s_acctbal + 5000")
def theta_acctbal_pairs(spark, sf_dir):
    s = _t(spark, sf_dir, "supplier")
    a, b = s.alias("a"), s.alias("b")
    return a.join(b, (F.col("a.s_nationkey") == F.col("b.s_nationkey")) & (F.col("a.s_acctbal") > F.col("b.s_acctbal") + 5000)).select(F.col("a.s_suppkey").alias("a"), F.col("b.s_suppkey").alias("b"))


# aggregates


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS qty, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem GROUP BY ALL")
def agg_hash_lineitem(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("bigint").alias("qty"), F.sum(_cents("l_extendedprice")).alias("cents"))


@query("SELECT source, count(DISTINCT md5(text)) AS n FROM documents GROUP BY source")
def agg_distinct_fp(spark, sf_dir):
    return _t(spark, sf_dir, "documents").groupBy("source").agg(F.count_distinct(F.md5(F.col("text").cast("binary"))).alias("n"))


@query("SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def agg_rollup_lang_source(spark, sf_dir):
    return _t(spark, sf_dir, "documents").rollup("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube_flags(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def agg_grouping_sets(spark, sf_dir):
    t = _t(spark, sf_dir, "orders")
    return t.groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@query("SELECT source, arg_min(doc_id, (n_chars, doc_id)) AS shortest, arg_max(doc_id, (n_chars, doc_id)) AS longest FROM documents GROUP BY source")
def agg_minmax_by(spark, sf_dir):
    key = F.struct("n_chars", "doc_id")
    return _t(spark, sf_dir, "documents").groupBy("source").agg(F.min_by("doc_id", key).alias("shortest"), F.max_by("doc_id", key).alias("longest"))


@query("SELECT event_type, count(*) FILTER (WHERE value > 50) AS high, count(*) FILTER (WHERE value <= 50) AS low FROM events GROUP BY event_type")
def agg_filter_clause(spark, sf_dir):
    return _t(spark, sf_dir, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("high"), F.count_if(F.col("value") <= 50).alias("low"))


@query()
def agg_approx(spark, sf_dir):
    t = _t(spark, sf_dir, "lineitem")
    return t.agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5).alias("median"), F.count("*").alias("n"))


@query("SELECT l_returnflag, round(quantile_cont(l_quantity, 0.25), 6) AS q1, round(median(l_quantity), 6) AS q2 FROM lineitem GROUP BY l_returnflag")
def agg_percentile_exact(spark, sf_dir):
    return _t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", 0.25), 6).alias("q1"), F.round(F.percentile("l_quantity", 0.5), 6).alias("q2"))


# windows


@query("SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS rn FROM orders")
def win_row_number(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return _t(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(w).cast("bigint").alias("rn"))


@query("SELECT doc_id, rank() OVER (PARTITION BY source ORDER BY lang) AS r, dense_rank() OVER (PARTITION BY source ORDER BY lang) AS d, ntile(3) OVER (PARTITION BY source ORDER BY n_chars, doc_id) AS third FROM documents")
def win_rank_dense_ntile(spark, sf_dir):
    w, v = Window.partitionBy("source").orderBy("lang"), Window.partitionBy("source").orderBy("n_chars", "doc_id")
    return _t(spark, sf_dir, "documents").select("doc_id", F.rank().over(w).cast("bigint").alias("r"), F.dense_rank().over(w).cast("bigint").alias("d"), F.ntile(3).over(v).cast("bigint").alias("third"))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_lead(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _t(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@query("SELECT doc_id, CAST(sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto FROM documents")
def win_running_sum_rows(spark, sf_dir):
    w = Window.partitionBy("source").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return _t(spark, sf_dir, "documents").select("doc_id", F.sum("n_chars").over(w).alias("upto"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAYS PRECEDING AND CURRENT ROW) AS week FROM events")
def win_range_frame_days(spark, sf_dir):
    _t(spark, sf_dir, "events").createOrReplaceTempView("rg_events")
    return spark.sql("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAYS PRECEDING AND CURRENT ROW) AS week FROM rg_events")


@query("SELECT doc_id, first_value(doc_id) OVER w AS f, last_value(doc_id) OVER w AS l FROM documents WINDOW w AS (PARTITION BY source, lang ORDER BY n_chars, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(spark, sf_dir):
    w = Window.partitionBy("source", "lang").orderBy("n_chars", "doc_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _t(spark, sf_dir, "documents").select("doc_id", F.first("doc_id").over(w).alias("f"), F.last("doc_id").over(w).alias("l"))


@query("SELECT s_suppkey, round(cume_dist() OVER w, 9) AS c, round(percent_rank() OVER w, 9) AS p FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_suppkey)")
def win_cume_percent_rank(spark, sf_dir):
    w = Window.partitionBy("s_nationkey").orderBy("s_suppkey")
    return _t(spark, sf_dir, "supplier").select("s_suppkey", F.round(F.cume_dist().over(w), 9).alias("c"), F.round(F.percent_rank().over(w), 9).alias("p"))


# order, sets


@query("SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 25")
def topk_global(spark, sf_dir):
    return _t(spark, sf_dir, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(25)


@query("SELECT source, doc_id FROM documents QUALIFY row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) <= 3")
def topk_per_group(spark, sf_dir):
    from regroup.operators.relational import top_per_group

    return top_per_group(_t(spark, sf_dir, "documents"), ["source"], [F.desc("n_chars"), F.col("doc_id")], 3).select("source", "doc_id")


@query("SELECT o_orderkey FROM orders ORDER BY o_orderpriority, o_orderdate DESC, o_orderkey LIMIT 100")
def sort_multi_key_limit(spark, sf_dir):
    return _t(spark, sf_dir, "orders").orderBy("o_orderpriority", F.desc("o_orderdate"), "o_orderkey").select("o_orderkey").limit(100)


def _prints(spark, sf_dir, lang):
    d = _t(spark, sf_dir, "documents").where(F.col("lang") == lang).select(F.explode(F.split("text", "\n", -1)).alias("line"))
    return d.select(F.md5(F.col("line").cast("binary")).alias("fp"))


_EN, _DE = ("SELECT md5(unnest(string_split(text, chr(10)))) AS fp FROM documents WHERE lang = '%s'" % x for x in ("en", "de"))


@query(f"{_EN} UNION {_DE}")
def set_union_distinct(spark, sf_dir):
    return _prints(spark, sf_dir, "en").union(_prints(spark, sf_dir, "de")).distinct()


@query(f"{_EN} INTERSECT {_DE}")
def set_intersect(spark, sf_dir):
    return _prints(spark, sf_dir, "en").intersect(_prints(spark, sf_dir, "de"))


@query(f"{_EN} EXCEPT {_DE}")
def set_except(spark, sf_dir):
    return _prints(spark, sf_dir, "en").subtract(_prints(spark, sf_dir, "de"))


@query(f"{_EN} INTERSECT ALL {_DE}")
def set_intersect_all(spark, sf_dir):
    return _prints(spark, sf_dir, "en").intersectAll(_prints(spark, sf_dir, "de"))


@query(f"{_EN} EXCEPT ALL {_DE}")
def set_except_all(spark, sf_dir):
    return _prints(spark, sf_dir, "en").exceptAll(_prints(spark, sf_dir, "de"))


@query(f"WITH a AS ({_EN}), b AS ({_DE}), s AS (SELECT fp FROM a INTERSECT SELECT fp FROM b), x AS (SELECT fp FROM a EXCEPT SELECT fp FROM b), y AS (SELECT fp FROM b EXCEPT SELECT fp FROM a) SELECT 'shared' AS part, count(*) AS n FROM s UNION ALL SELECT 'new', count(*) FROM x UNION ALL SELECT 'dropped', count(*) FROM y")
def shared_content_sets(spark, sf_dir):
    """Shared, new and dropped content of two sets, from one grouping."""
    a, b = _prints(spark, sf_dir, "en").distinct(), _prints(spark, sf_dir, "de").distinct()
    side = a.withColumn("s", F.lit(1)).union(b.withColumn("s", F.lit(2))).groupBy("fp").agg(F.sum("s").alias("s"))
    names = spark.createDataFrame([(3, "shared"), (1, "new"), (2, "dropped")], "s bigint, part string")
    return F.broadcast(names).join(side.groupBy("s").agg(F.count("*").alias("k")), "s", "left").select("part", F.coalesce("k", F.lit(0)).alias("n"))


# functions


@query("SELECT doc_id, upper(lang) AS u, md5(text) AS m, substr(sha256(text), 1, 16) AS s, strlen(text) AS bytes, hex(lang) AS h, reverse(source) AS r, replace(source, 'src', 'S') AS x, lpad(CAST(doc_id AS VARCHAR), 8, '0') AS p FROM documents")
def fn_string(spark, sf_dir):
    b = F.col("text").cast("binary")
    return _t(spark, sf_dir, "documents").select("doc_id", F.upper("lang").alias("u"), F.md5(b).alias("m"), F.substring(F.sha2(b, 256), 1, 16).alias("s"), F.octet_length("text").cast("bigint").alias("bytes"), F.hex("lang").alias("h"), F.reverse("source").alias("r"), F.replace("source", F.lit("src"), F.lit("S")).alias("x"), F.lpad(F.col("doc_id").cast("string"), 8, "0").alias("p"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, date_trunc('month', o_orderdate)::TIMESTAMP AS m, date_diff('day', o_orderdate, TIMESTAMP '1999-01-01') AS age, o_orderdate + INTERVAL 14 DAYS AS due FROM orders")
def fn_date(spark, sf_dir):
    d = F.col("o_orderdate")
    return _t(spark, sf_dir, "orders").select("o_orderkey", F.year(d).cast("bigint").alias("y"), F.quarter(d).cast("bigint").alias("q"), F.date_trunc("month", d).cast("timestamp_ntz").alias("m"), F.datediff(F.lit("1999-01-01").cast("date"), d.cast("date")).cast("bigint").alias("age"), (d + F.make_dt_interval(F.lit(14))).alias("due"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, xor(l_partkey & 255, l_suppkey << 3) AS x, bit_count(l_partkey) AS b, CAST(ceil(l_quantity / 7) AS BIGINT) AS c, CAST(floor(log2(l_orderkey + 1)) AS BIGINT) AS f, CAST(l_extendedprice AS BIGINT) % 97 AS m FROM lineitem")
def fn_math_bits(spark, sf_dir):
    c = F.col
    return _t(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", c("l_partkey").bitwiseAND(255).bitwiseXOR(F.shiftleft("l_suppkey", 3)).alias("x"), F.bit_count("l_partkey").cast("bigint").alias("b"), F.ceil(c("l_quantity") / 7).cast("bigint").alias("c"), F.floor(F.log2(c("l_orderkey") + 1)).cast("bigint").alias("f"), (F.rint(c("l_extendedprice")).cast("bigint") % 97).alias("m"))


@query("SELECT doc_id, len(ws) AS n, list_max(list_transform(ws, lambda w: length(w))) AS longest, len(list_distinct(ws)) AS kinds, array_to_string(list_sort(ws)[1:3], '/') AS head FROM (SELECT doc_id, string_split(text, ' ') AS ws FROM documents)")
def fn_array_higher_order(spark, sf_dir):
    w = F.split("text", " ", -1)
    return _t(spark, sf_dir, "documents").withColumn("ws", w).select("doc_id", F.size("ws").cast("bigint").alias("n"), F.array_max(F.transform("ws", lambda x: F.length(x))).cast("bigint").alias("longest"), F.size(F.array_distinct("ws")).cast("bigint").alias("kinds"), F.array_join(F.slice(F.sort_array("ws"), 1, 3), "/").alias("head"))


@query("SELECT source, n_en, n_de FROM (SELECT source, count(*) FILTER (WHERE lang = 'en') AS n_en, count(*) FILTER (WHERE lang = 'de') AS n_de FROM documents GROUP BY source)")
def fn_map(spark, sf_dir):
    """Counts by language kept as a map and read by key."""
    per = _t(spark, sf_dir, "documents").groupBy("source", "lang").agg(F.count("*").alias("n"))
    maps = per.groupBy("source").agg(F.map_from_entries(F.collect_list(F.struct("lang", "n"))).alias("m"))
    get = lambda k: F.coalesce(F.try_element_at("m", F.lit(k)), F.lit(0)).alias(f"n_{k}")
    return maps.select("source", get("en"), get("de"))


@query("SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY event_type")
def fn_json_props(spark, sf_dir):
    return _t(spark, sf_dir, "events").select("event_type", F.from_json("props", "k int").alias("p")).groupBy("event_type").agg(F.sum("p.k").alias("k"))


@query("SELECT p_partkey, regexp_extract(p_type, '^([A-Z]+)', 1) AS head, regexp_replace(p_name, '[aeiou]', '', 'g') AS bare, regexp_matches(p_brand, '[13]$') AS odd FROM part")
def fn_regexp(spark, sf_dir):
    return _t(spark, sf_dir, "part").select("p_partkey", F.regexp_extract("p_type", "^([A-Z]+)", 1).alias("head"), F.regexp_replace("p_name", "[aeiou]", "").alias("bare"), F.col("p_brand").rlike("[13]$").alias("odd"))


# subqueries, shapes


@query("SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'F')")
def subq_exists(spark, sf_dir):
    c, o = _t(spark, sf_dir, "customer", "orders")
    return c.join(o.where("o_orderstatus = 'F'"), c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def subq_not_in(spark, sf_dir):
    _t(spark, sf_dir, "customer").createOrReplaceTempView("rg_customer")
    _t(spark, sf_dir, "orders").createOrReplaceTempView("rg_orders")
    return spark.sql("SELECT c_custkey FROM rg_customer WHERE c_custkey NOT IN (SELECT o_custkey FROM rg_orders)")


@query("SELECT source, round(sum(n_chars) / (SELECT sum(n_chars) FROM documents), 9) AS share FROM documents GROUP BY source")
def subq_scalar_share(spark, sf_dir):
    _t(spark, sf_dir, "documents").createOrReplaceTempView("rg_documents")
    return spark.sql("SELECT source, round(sum(n_chars) / (SELECT sum(n_chars) FROM rg_documents), 9) AS share FROM rg_documents GROUP BY source")


@query("SELECT l_linestatus, count(*) FILTER (WHERE l_returnflag = 'A') AS a, count(*) FILTER (WHERE l_returnflag = 'N') AS n, count(*) FILTER (WHERE l_returnflag = 'R') AS r FROM lineitem GROUP BY l_linestatus")
def pivot_flags(spark, sf_dir):
    p = _t(spark, sf_dir, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).count()
    return p.select("l_linestatus", *[F.coalesce(x, F.lit(0)).alias(x.lower()) for x in ("A", "N", "R")])


@query("SELECT s_suppkey, 'nation' AS what, s_nationkey AS v FROM supplier UNION ALL SELECT s_suppkey, 'cents', CAST(round(s_acctbal * 100) AS BIGINT) FROM supplier")
def unpivot_measures(spark, sf_dir):
    s = _t(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("bigint").alias("nation"), _cents("s_acctbal").alias("cents"))
    return s.unpivot("s_suppkey", ["nation", "cents"], "what", "v")


@query("SELECT o_custkey, CASE WHEN count(*) > 15 THEN 'many' ELSE 'some' END AS kind, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 8")
def having_case_when(spark, sf_dir):
    g = _t(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 8")
    return g.select("o_custkey", F.when(F.col("n") > 15, "many").otherwise("some").alias("kind"), "n")


@query("WITH m AS (SELECT source, avg(n_chars) AS a FROM documents GROUP BY source) SELECT x.source AS a, y.source AS b FROM m x JOIN m y ON x.a > y.a * 1.3")
def cte_reuse(spark, sf_dir):
    m = _t(spark, sf_dir, "documents").groupBy("source").agg(F.avg("n_chars").alias("a"))
    m.createOrReplaceTempView("rg_means")
    return spark.sql("SELECT x.source AS a, y.source AS b FROM rg_means x JOIN rg_means y ON x.a > y.a * 1.3")


@query("SELECT doc_id FROM documents WHERE ('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8))::BIGINT % 10 < 3")
def sample_by_key_hash(spark, sf_dir):
    """A sample by a hash of the key, the same in every run: a sampling operator."""
    from regroup.functions.sqlfeatures import u32_from_md5

    return _t(spark, sf_dir, "documents").where(u32_from_md5(F.col("doc_id").cast("string")) % 10 < 3).select("doc_id")


@query("SELECT quality, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM labels l JOIN documents d ON l.doc_id = d.doc_id GROUP BY quality")
def cf_inputs_by_label(spark, sf_dir):
    d, lab = _t(spark, sf_dir, "documents", "labels")
    return d.select("doc_id", "n_chars").join(lab, "doc_id").groupBy("quality").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query("WITH b AS (SELECT item_id, unnest(list_distinct(string_split(text, ' '))) AS w FROM benchmark), d AS (SELECT doc_id, unnest(list_distinct(string_split(text, ' '))) AS w FROM documents) SELECT item_id, count(DISTINCT doc_id) AS docs FROM b JOIN d ON b.w = d.w AND length(b.w) > 9 GROUP BY item_id")
def benchmark_containment(spark, sf_dir):
    """Documents that share a long word with a benchmark item."""
    b, d = _t(spark, sf_dir, "benchmark", "documents")
    words = lambda c: F.explode(F.array_distinct(F.filter(F.split(c, " ", -1), lambda w: F.length(w) > 9))).alias("w")
    return b.select("item_id", words("text")).join(d.select("doc_id", words("text")), "w").groupBy("item_id").agg(F.count_distinct("doc_id").alias("docs"))


