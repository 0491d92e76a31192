"""The codec end to end on a small corpus with distant copies: exact way back, invariants of clusters and recipes."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from regroup.config import ChunkSpec, Config
from regroup.operators import cluster
from regroup.operators.components import connected_components
from regroup.operators.movers import move, object_digests, same_bytes
from regroup.operators.packing import pack_header, read_pack, write_pack
from regroup.operators.recipe import validate_recipes
from regroup.operators.segment import chunk_auto, segment_stripes
from regroup.plans import codec as plans
from regroup.plans.staging import stage
from regroup.sources.files import export_objects, list_files, move_by_seek, read_stripes

CFG = Config(chunks=ChunkSpec(avg=512), frame_bytes=1 << 20)


@pytest.fixture(scope="module")
def stripes(spark):
    r = random.Random(1)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(r.randint(2, 8)))
    base = [" ".join(word() for _ in range(150)) for _ in range(30)]
    near = [b.replace(" a", " Z", 2) for b in base]
    body = "\n".join(base + [" ".join(word() for _ in range(4000))] + near + base[:5]).encode()
    rows = [("big", i, i * 20_000, bytearray(body[i * 20_000 : (i + 1) * 20_000])) for i in range(-(-len(body) // 20_000))]
    rows += [("one byte", 0, 0, bytearray(b"x")), ("flat", 0, 0, bytearray(b"a" * 5000))]
    return stage(spark.createDataFrame(rows, "object_id string, stripe_no int, base_offset bigint, payload binary"))


@pytest.fixture(scope="module")
def ready(stripes):
    return plans.plan(plans.analyse(stripes, CFG), CFG)


def digests(df):
    return sorted(map(tuple, object_digests(df).collect()))


@pytest.mark.parametrize("cfg", [CFG, CFG.but(codec="longrange"), CFG.but(mover="multipass", band_bytes=9000, frame_bytes=7000), CFG.but(mover="memory", frame_bytes=7000), CFG.but(mover="per_chunk", frame_bytes=7000), CFG.but(mover="auto")])
def test_way_back_is_exact(stripes, ready, cfg):
    packs = stage(plans.regroup_compress(stripes, cfg, ready))
    assert digests(plans.regroup_decompress(packs, cfg)) == digests(stripes)


def test_delta_way_back_is_exact(stripes, ready):
    packs = stage(plans.delta_compress(stripes, CFG, ready))
    assert digests(plans.delta_decompress(packs)) == digests(stripes)


def test_regrouping_beats_dedup_alone(stripes, ready):
    size = lambda p: p.where("object_id = 'big'").agg(F.sum("comp_len")).first()[0]
    assert size(plans.regroup_compress(stripes, CFG, ready)) < 0.9 * size(plans.compress_dedup_only(stripes, CFG))


def test_recipes_are_inverse(ready):
    for row in validate_recipes(ready.layout, ready.restore).collect():
        assert (row.not_dense, row.gaps, row.not_inverse) == (0, 0, 0)


def test_movers_agree(stripes, ready):
    want = None
    for mover in ("shuffle", "memory", "per_chunk", "multipass"):
        got = sorted((r.object_id, r.out_no, bytes(r.payload)) for r in move(stripes, ready.layout, mover, 9000).collect())
        assert want is None or got == want
        want = got


def test_parallel_greedy_equals_the_rule(ready):
    rows = ready.unique.select(F.col("object_id").alias("scope"), F.col("chunk_no").alias("pos"), "sf")
    key = lambda df: sorted((s, p, lead, v or 0) for s, p, lead, v in df.collect())
    want = key(cluster.cluster_greedy_seq(rows))
    assert key(cluster.cluster_greedy(rows, finish_rows=0)) == want
    assert key(cluster.cluster_greedy(rows)) == want
    assert any(v for *_, v in want)


def test_distributed_components(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (10, 11), (12, 11), (5, 5), (3, 9)], "a long, b long")
    want = {1: 1, 2: 1, 3: 1, 9: 1, 10: 10, 11: 10, 12: 10}
    for few in (0, 100):
        assert {r.node: r.component for r in connected_components(edges, few=few).collect()} == want


def test_metadata_shuffles_carry_no_bytes(ready):
    plan = ready.unique._jdf.queryExecution().toString()
    assert "payload" not in plan and "CartesianProduct" not in plan


def test_fixed_chunks_have_recipes_of_block_numbers(stripes):
    cfg = CFG.but(chunks=ChunkSpec("fixed", 512))
    packs = stage(plans.regroup_compress(stripes, cfg))
    assert {r.codec for r in packs.where("kind = 'recipe'").collect()} == {"blocks"}
    assert digests(plans.regroup_decompress(packs, cfg)) == digests(stripes)


def test_same_bytes_tells_lost_and_changed_stripes(stripes):
    assert {r.lossless for r in same_bytes(stripes, stripes).collect()} == {True}
    lost = {r.object_id: r.lossless for r in same_bytes(stripes, stripes.where("NOT (object_id = 'big' AND stripe_no = 1)")).collect()}
    changed = {r.object_id: r.lossless for r in same_bytes(stripes, stripes.withColumn("payload", F.when(F.col("object_id") == "flat", F.lit(b"b")).otherwise(F.col("payload")))).collect()}
    assert lost["big"] is False and lost["flat"] is True and changed["flat"] is False and changed["big"] is True


def test_recipe_check_tells_broken_recipes(ready):
    broken = ready.layout.withColumn("out_off", F.when(F.col("out_no") == 2, F.col("out_off") + 1).otherwise(F.col("out_off")))
    row = [r for r in validate_recipes(broken, ready.restore).collect() if r.object_id == "big"][0]
    assert row.gaps > 0 and row.not_inverse > 0


def test_bytes_are_shuffled_once_where_the_recipe_is_broadcast(stripes, ready):
    """Reads the plan: between the stripes and the frames, the payload crosses one exchange."""
    plan = plans.encode_frames(move(stripes, ready.layout), plans.codec_of(CFG), CFG.frame_bytes)._jdf.queryExecution().executedPlan().toString()
    carrying = [line for line in plan.splitlines() if " Exchange hashpartitioning" in line]
    assert "BroadcastHashJoin" in plan and len(carrying) == 2  # the recipe's own grouping, and the frames'


def test_cut_by_a_sample(spark):
    r = random.Random(2)
    own = r.randbytes(40_000)
    as_stripes = lambda parts: spark.createDataFrame([("o", i, i * 41_000, bytearray(p)) for i, p in enumerate(parts)], "object_id string, stripe_no int, base_offset bigint, payload binary")
    assert chunk_auto(as_stripes([own, b"shift" + own, b"more" + own]), CFG, 1.0) == "variable"
    blocks = [r.randbytes(512) for _ in range(40)]
    assert chunk_auto(as_stripes([b"".join(r.sample(blocks, 40)) for _ in range(4)]), CFG, 1.0) == "fixed"


def test_positioned_reads_of_stored_objects(spark, stripes, ready, tmp_path):
    """Every chunk by seek and read, in layout order; and the files again by ranges that do not fit their stripes."""
    files = export_objects(stripes, str(tmp_path / "objects"))
    key = lambda df: sorted((r.object_id, r.out_no, bytes(r.payload)) for r in df.collect())
    assert key(move_by_seek(files, ready.layout)) == key(move(stripes, ready.layout))
    back = read_stripes(list_files(spark, str(tmp_path / "objects")), 777)
    assert sorted(r.sha256 for r in object_digests(back).collect()) == sorted(r.h for r in stripes.select(F.sha2("payload", 256).alias("h")).collect())


def test_packs_tell_what_they_are(spark, stripes, ready, tmp_path):
    write_pack(plans.regroup_compress(stripes, CFG, ready), f"{tmp_path}/pack", CFG)
    assert pack_header(spark, f"{tmp_path}/pack")["codec"] == "gzip"
    assert digests(plans.regroup_decompress(read_pack(spark, f"{tmp_path}/pack"), CFG)) == digests(stripes)
    plans.regroup_compress(stripes, CFG, ready).write.parquet(f"{tmp_path}/bare")
    with pytest.raises(ValueError):
        read_pack(spark, f"{tmp_path}/bare")


def test_halo_finds_the_cuts_of_the_whole_object(spark):
    """Cuts inside a stripe do not depend on where the stripe begins."""
    raw = random.Random(3).randbytes(60_000)
    cut = lambda size, seam: {r.byte_off for r in segment_stripes(spark.createDataFrame([("o", i, i * size, bytearray(raw[i * size : (i + 1) * size])) for i in range(-(-60_000 // size))], "object_id string, stripe_no int, base_offset bigint, payload binary"), Config(chunks=ChunkSpec(avg=64, least=1, most=9000), seam=seam)).collect()}
    whole = cut(60_000, "cut")
    assert cut(7_000, "halo") >= whole and not cut(7_000, "cut") >= whole
