"""Results that once differed from the definition, and jobs that once did not fit."""

from __future__ import annotations

import os
import random
import tracemalloc

import numpy as np
from pyspark.sql import functions as F

from regroup.functions import codecs
from regroup.functions.codecs import Codec
from regroup.operators import archive, cluster, movers
from regroup.plans import staging
from regroup.plans.staging import stage
from regroup.queries import QUERIES, experiments


def test_a_chunk_that_joins_from_before_leads_the_cluster(spark):
    sf = {1: [10, 50, 1], 3: [7, 50, 2], 4: [7, 51, 3], 6: [11, 52, 1], 8: [12, 53, 9]}
    rows = spark.createDataFrame([("", i, s) for i, s in sf.items()], "scope string, pos long, sf array<bigint>")
    found = {r.pos: (r.leader, r.via_slot) for r in cluster.cluster_sorted(rows, 3, join_existing=True).collect()}
    assert found == {1: (1, None), 3: (1, 1), 4: (1, 1), 6: (1, 3), 8: (8, None)}


def test_passes_do_not_grow_with_the_bands(spark):
    stripes = stage(spark.createDataFrame([("o", i, i * 100, bytearray(b"%02d" % i * 50)) for i in range(40)], "object_id string, stripe_no int, base_offset bigint, payload binary"))
    layout = stage(stripes.select("object_id", (39 - F.col("stripe_no")).cast("long").alias("out_no"), ((39 - F.col("stripe_no")) * 100).cast("long").alias("out_off"), "stripe_no", F.lit(0).alias("in_stripe"), F.lit(100).alias("byte_len")))
    moved = movers.move_multipass(stripes, layout, 100)
    assert len(moved.inputFiles()) and len({os.path.dirname(f) for f in moved.inputFiles()}) == movers.PASSES
    assert [bytes(r.payload) for r in moved.orderBy("out_no").collect()] == [b"%02d" % i * 50 for i in reversed(range(40))]


def test_no_task_holds_an_object_over_the_bound(spark):
    stripes = stage(spark.createDataFrame([("o", i, i * 100, bytearray(b"%02d" % i * 50)) for i in range(40)], "object_id string, stripe_no int, base_offset bigint, payload binary"))
    layout = stage(stripes.select("object_id", (39 - F.col("stripe_no")).cast("long").alias("out_no"), ((39 - F.col("stripe_no")) * 100).cast("long").alias("out_off"), "stripe_no", F.lit(0).alias("in_stripe"), F.lit(100).alias("byte_len")))
    moved = movers.move_in_memory(stripes, layout, held_bytes=500)
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        assert moved.groupBy(F.spark_partition_id()).count().count() > 1
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert [bytes(r.payload) for r in moved.orderBy("out_no").collect()] == [b"%02d" % i * 50 for i in reversed(range(40))]


def test_breakdown_leaves_its_result_only(spark, tmp_path):
    folder = staging.shared_folder(spark).removeprefix("file://") + "/regroup"
    before = set(os.listdir(folder)) if os.path.isdir(folder) else set()
    spark.createDataFrame([(i, f"text {i} " * 40) for i in range(20)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    one = staging.stage_last(lambda: experiments._breakdown(experiments.corpora(spark, str(tmp_path), ("c_docs",))), "breakdown")
    assert one.first().raw_bytes > 0 and [x.split("-")[0] for x in set(os.listdir(folder)) - before] == ["breakdown"]


def test_grids_read_a_table(spark, tmp_path):
    rows = [(i, f"a b c{i} " * (i + 1), f"s{i % 2}") for i in range(6)]
    spark.createDataFrame(rows, "doc_id long, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    counts = {"cost_model_grid": 48, "cost_model_streams": 24, "memory_footprint_grid": 4, "cross_param_grid": 96, "match_probability_grid": 20}
    for name, n in counts.items():
        got = QUERIES[name](spark, str(tmp_path))
        assert got.inputFiles() and got.count() == n, name


def test_pairs_meet_by_two_features(spark, monkeypatch):
    r, made = random.Random(3), []
    base = [[r.randrange(9) for _ in range(16)] for _ in range(60)]
    rows = [("s" if i % 2 else "t", i, [1, *f[1:]]) for i, f in enumerate(base)] + [("s", 100, [1, *range(100, 114), None]), ("s", 101, [1, *range(100, 107), *range(900, 907), None])]
    chunks = spark.createDataFrame(rows, "scope string, pos long, features array<bigint>")
    common = lambda x, y: sum(a is not None and a == b for a, b in zip(x, y, strict=True))
    for least in (1, 2, 3, 8, 16):
        want = {(s, a, b, common(f, g)) for s, a, f in rows for t, b, g in rows if s == t and a < b and common(f, g) >= least}
        got = [tuple(x) for x in cluster.all_feature_matches(chunks, least).collect()]
        assert len(got) == len(want) and set(got) == want
    monkeypatch.setattr(cluster, "stage", lambda df, name: made.append(stage(df, name)) or made[-1])
    hot = spark.range(2000).select(F.lit("").alias("scope"), F.col("id").alias("pos"), F.transform(F.sequence(F.lit(0), F.lit(15)), lambda j: F.when(j == 0, F.lit(7)).otherwise(F.xxhash64("id", j))).alias("features"))
    assert cluster.all_feature_matches(hot, 8).count() == 0 and made[0].count() == 0
    assert len(cluster.agreeing_places(16, 8)) == 11


def test_facts_of_codecs_share_one_analysis(spark, tmp_path, monkeypatch):
    spark.createDataFrame([(i, f"text {i} " * 40) for i in range(20)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    analyse, made = experiments.plans.analyse, []
    monkeypatch.setattr(experiments.plans, "analyse", lambda *a: made.append(a) or analyse(*a))
    got = QUERIES["cf_max_levels_facts"](spark, str(tmp_path)).collect()
    assert len(got) == 3 and all(r.lossless for r in got) and len(made) == 1


def test_a_plain_copy_joins_nothing(spark):
    files = spark.createDataFrame([(f"f{i % 3}", 0, i, i, f"text {i % 15} " * 30) for i in range(40)], "file_id string, generation int, seq long, pos long, body string")
    s = archive.build_store(files, region_bytes=1000)
    key = lambda df: sorted((r.region_no, r.raw_len, bytes(r.blob), tuple(r.directory)) for r in df.collect())
    for workers in (None, 2):
        copy = archive.copy_tier(s, workers=workers)
        assert "Join" not in copy._jdf.queryExecution().optimizedPlan().toString()
        assert key(copy) == key(archive.encode_regions(s.containers, archive.source_order(s), workers=workers))


def test_codecs_of_a_frame_run_in_tasks_of_their_own(spark, monkeypatch):
    body, made = {"a": b"same " * 20, "b": b"same " * 20, "c": b"other" * 20}, []
    rows = [(k, i, i * 50, bytearray(v[i * 50 : i * 50 + 50])) for k, v in body.items() for i in (1, 0)]
    moved = spark.createDataFrame(rows, "object_id string, out_no long, out_off long, payload binary")
    monkeypatch.setattr(experiments, "stage", lambda df, name, **more: made.append(stage(df, name, **more)) or made[-1])
    apart = experiments.gathered(moved, True, 100)
    per_file = apart.groupBy(F.input_file_name()).agg(F.count("*").alias("n"), F.count_distinct("object_id").alias("objects"))
    assert [(r.n, r.objects) for r in per_file.collect()] == [(experiments.PIECES, 1)] * 3  # so that no row is as large as a frame
    three = [Codec("gzip"), Codec("lzma"), Codec("longrange")]
    got = {(r.object_id, r.regrouped, r.codec): r for r in experiments.coded_frames([experiments.gathered(moved, True, 100), experiments.gathered(moved.where("object_id <> 'b'"), False, 100)], three).collect()}
    assert len(got) == 5 * 3 and all(r.raw == 100 and r.out == len(Codec(c).encode(body[k])) for (k, _, c), r in got.items())
    assert made[-1].select(F.input_file_name()).distinct().count() == 2 * 3  # distinct frames by codec
    assert got["a", True, "lzma"].enc_s == got["b", True, "lzma"].enc_s == got["a", False, "lzma"].enc_s
    assert spark.conf.get("spark.sql.files.openCostInBytes") != experiments.FILE_A_TASK["spark.sql.files.openCostInBytes"]


def test_long_range_codec_holds_a_slice_of_its_places():
    r = random.Random(4)
    own = r.randbytes(70_001)
    data = own + r.randbytes(900_000) + own + r.randbytes(999) + own
    tracemalloc.start()
    blob = codecs.long_range_encode(data)
    held = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert codecs.long_range_decode(blob) == data and len(blob) < len(data) - 139_000 and held < 12 * len(data)
    raw = np.frombuffer(data, np.uint8)
    assert (codecs.aligned_values(raw, 64) == codecs.block_values(raw, 64)[::64]).all()


def test_sweep_of_codecs_holds_one_corpus_in_the_shuffle(spark, tmp_path, monkeypatch):
    folder = staging.shared_folder(spark).removeprefix("file://") + "/regroup"
    before, seen = set(os.listdir(folder)) if os.path.isdir(folder) else set(), []
    spark.createDataFrame([(i, f"text {i} " * 40) for i in range(20)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, f"<p>page {i} " * 40) for i in range(20)], "page_id long, html string").write.parquet(f"{tmp_path}/pages.parquet")
    gathered, left = experiments.gathered, lambda kind: [x for x in set(os.listdir(folder)) - before if x.startswith(kind)]
    monkeypatch.setattr(experiments, "gathered", lambda m, k: seen.append((len(left("corpora")), len(left("chunks")))) or gathered(m, k))
    rows = experiments.both_ways(experiments.corpus_tables(spark, str(tmp_path), ("c_docs", "c_pages")), [Codec("gzip")]).collect()
    assert {(r.object_id, r.regrouped) for r in rows} == {(o, k) for o in ("c_docs", "c_pages") for k in (True, False)}
    assert seen == [(2, 0), (2, 0), (1, 0), (1, 0)] and not left("corpora") and not left("frames")
    assert all(r.out_bytes > 0 and (r.recipe_bytes > 0) == r.regrouped for r in rows)


def test_a_run_of_throughput_plans_once(spark, tmp_path, monkeypatch):
    spark.createDataFrame([(i, f"text {i} " * 40) for i in range(20)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    plan, made, corpora = experiments.plans.plan, [], experiments.corpora
    monkeypatch.setattr(experiments.plans, "plan", lambda *a: made.append(a) or plan(*a))
    monkeypatch.setattr(experiments, "corpora", lambda spark, sf_dir: corpora(spark, sf_dir, ("c_docs",)))
    got = {r.way: r for r in experiments.throughput_end_to_end(spark, str(tmp_path)).collect()}
    assert set(got) == {"plain", "regrouped", "delta"} and len(made) == experiments.REPEATS
    assert all(r.cf > 1 and r.runs == experiments.REPEATS and r.compress_mb_s > 0 and r.decompress_error >= 0 for r in got.values())


def test_facts_of_codecs_move_the_bytes_once(spark, tmp_path, monkeypatch):
    spark.createDataFrame([(i, f"text {i} " * 40) for i in range(20)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    move, moves = experiments.move, []
    monkeypatch.setattr(experiments, "move", lambda *a: moves.append(a) or move(*a))
    monkeypatch.setattr(experiments.plans, "move", lambda *a: moves.append(a) or move(*a))
    got = {r.variant: (r.dataset, r.raw_bytes, r.lossless) for r in QUERIES["cf_max_levels_facts"](spark, str(tmp_path)).collect()}
    size = sum(len(f"text {i} " * 40) + 1 for i in range(20))
    assert got == {c: ("c_docs", size, True) for c in ("gzip", "lzma", "longrange")} and len(moves) == 1


def test_a_codec_that_loses_bytes_is_told_apart(spark):
    class Turned(Codec):
        def encode(self, data):
            return Codec.encode(self, data if data.startswith(b"00") else data[::-1])

    body = {i: b"%02d" % i * 50 for i in range(4)}
    stripes = stage(spark.createDataFrame([("o", i, i * 100, bytearray(x)) for i, x in body.items()], "object_id string, stripe_no int, base_offset bigint, payload binary"))
    moved = stripes.select("object_id", F.col("stripe_no").cast("long").alias("out_no"), F.col("base_offset").alias("out_off"), "payload")
    restore = stage(stripes.select("object_id", F.col("stripe_no").cast("long").alias("chunk_no"), "stripe_no", F.col("base_offset").alias("out_off"), F.lit(100).alias("byte_len")))
    variants = {c: experiments.CFG.but(codec=c, frame_bytes=100) for c in ("gzip", "bzip2", "lzma")}
    frames = stage(experiments.encode_each(moved, {"gzip": Codec("gzip"), "bzip2": Turned("bzip2"), "lzma": Codec("lzma")}, 100))
    assert {(r.variant, r.part) for r in frames.collect()} == {("gzip", i) for i in range(4)} | {("bzip2", i) for i in (1, 2, 3)}
    got = {r.variant: (r.raw_bytes, r.lossless) for r in experiments._came_back(stripes, frames, stage(experiments.recipe_packs(restore)), variants).collect()}
    assert got == {"gzip": (400, True), "bzip2": (400, False), "lzma": (400, True)}


def test_throughput_goes_by_groups_of_corpora(spark, tmp_path, monkeypatch):
    spark.createDataFrame([(i, f"text {i} " * 40) for i in range(20)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, f"<p>page {i} " * 40) for i in range(20)], "page_id long, html string").write.parquet(f"{tmp_path}/pages.parquet")
    folder = staging.shared_folder(spark).removeprefix("file://") + "/regroup"
    before, seen = set(os.listdir(folder)) if os.path.isdir(folder) else set(), []
    left = lambda: {x.split("-")[0] for x in set(os.listdir(folder)) - before}
    back, corpora = experiments.plans.delta_decompress, experiments.corpora
    monkeypatch.setattr(experiments.plans, "delta_decompress", lambda packs: seen.append((sorted(r[0] for r in packs.select("object_id").distinct().collect()), left() & {"payloads", "deltas"})) or back(packs))
    monkeypatch.setattr(experiments, "corpora", lambda spark, sf_dir: corpora(spark, sf_dir, ("c_docs", "c_pages")))
    monkeypatch.setattr(experiments, "REPEATS", 2)
    monkeypatch.setattr(experiments, "RUN_BYTES", 1)
    got = {r.way: r for r in experiments.throughput_end_to_end(spark, str(tmp_path)).collect()}
    assert seen == [(["c_pages"], set())] * 2 + [(["c_docs"], set())] * 2 and left() == {"corpora"}
    size = sum(len(f"text {i} " * 40) + len(f"<p>page {i} " * 40) + 2 for i in range(20))
    assert all(abs(r.mb - size / 2**20) < 1e-9 and r.runs == 2 and r.cf > 1 for r in got.values())


def test_groups_hold_each_corpus_once():
    assert experiments.run_groups({"a": 25, "b": 48, "c": 3, "d": 8, "e": 39, "f": 14}, 10) == [["b"], ["e", "d"], ["a", "f", "c"]]
    assert experiments.run_groups({"a": 25, "b": 48}, 100) == [["b", "a"]] and experiments.run_groups({}, 1) == [] and experiments.run_groups({"a": 5}, 1) == [["a"]]


def test_workers_share_a_plan_and_leave_no_files(spark, tmp_path, monkeypatch):
    spark.createDataFrame([(i, f"text {i % 9} " * 40, f"s{i % 2}") for i in range(20)], "doc_id long, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    clusters, made, encode, runs = archive.clusters_of, [], archive.encode_gathered, []
    monkeypatch.setattr(archive, "clusters_of", lambda *a: made.append(a) or clusters(*a))

    def seen(gathered, codec, workers):
        out = encode(gathered, codec, workers)
        runs.append((workers, gathered.count(), out.count(), gathered.agg(F.sum("raw_len")).first()[0], out.select(F.spark_partition_id().alias("p")).distinct().count() <= workers))
        return out

    monkeypatch.setattr(archive, "encode_gathered", seen)
    rows = QUERIES["migration_by_workers"](spark, str(tmp_path)).collect()
    assert [(r.workers, r.way) for r in rows] == [(w, k) for w in (1, 2, 4, 8) for k in ("plain", "regrouped")] and len(made) == 1
    assert [r[0] for r in runs] == [w for w in (1, 2, 4, 8) for _ in range(3)] + [1, 2, 4, 8]
    assert all(n == m and one for _, n, m, _, one in runs) and len({r[3] for r in runs}) == 1 and all(r.seconds > 0 for r in rows)


def test_gathered_regions_are_those_of_one_step(spark):
    files = spark.createDataFrame([("f", 0, i, i, f"chunk {i % 30} " * 50) for i in range(60)], "file_id string, generation int, seq long, pos long, body string")
    s = archive.build_store(files, region_bytes=3000)
    key = lambda df: sorted((r.phase, r.region_no, r.codec, r.raw_len, r.comp_len, bytes(r.blob), tuple(r.directory)) for r in df.collect())
    placed = archive.layout_regions(s, cap=3000)[1]
    want = key(archive.migrate(s, cap=3000).regions)
    gathered = archive.gather_regions(archive.placed_chunks(s.containers, placed))
    assert len(want) > 2 and all(key(archive.encode_gathered(gathered, Codec("gzip"), w)) == want for w in (1, 4))


def test_long_range_windows_that_do_not_matter_share_a_run(monkeypatch):
    rng = np.random.default_rng(5)
    near = rng.integers(0, 256, 5000, np.uint8).tobytes()
    for data, shared in ((near * 3, True), (near + rng.integers(0, 256, 40_000, np.uint8).tobytes() + near, False), (b"", True), (near, True)):
        wide, narrow = Codec("longrange", 9, 1 << 20), Codec("longrange", 6, 10_000)
        assert (codecs.long_range_reach(wide.encode(data)) <= narrow.window) == shared
        assert (wide.encode(data) == narrow.encode(data)) == shared
        plain, made = Codec.encode, []
        monkeypatch.setattr(Codec, "encode", lambda self, x, f=plain, m=made: m.append(self) or f(self, x))
        (run,) = experiments._runs([narrow, wide])
        got = list(experiments.codings(run, data))
        monkeypatch.setattr(Codec, "encode", plain)
        assert [(g["codec"], g["level"], g["window"], g["raw"], g["out"]) for g in got] == [("longrange", c.level, c.window, len(data), len(c.encode(data))) for c in (wide, narrow)]
        assert len(made) == (1 if shared else 2)
    every = [Codec("gzip"), Codec("gzip").max(), Codec("bzip2"), Codec("lzma"), Codec("lzma").max(), Codec("longrange"), Codec("longrange").max()]
    assert sorted(map(repr, (c for r in experiments._runs(every) for c in r))) == sorted(map(repr, every))
