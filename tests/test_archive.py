"""The archive tier: what goes in comes out, through decoded regions and the new index; damage is told; cost of reading back."""

from __future__ import annotations

import hashlib
import random

import pytest
from pyspark.sql import functions as F

from regroup.functions.codecs import Codec
from regroup.operators import archive as ar
from regroup.plans.staging import stage


@pytest.fixture(scope="module")
def made(spark):
    """Files of three generations, of which later ones edit a line."""
    r = random.Random(8)
    text = lambda: " ".join("".join(r.choice("abcdefgh") for _ in range(r.randint(2, 7))) for _ in range(80))
    base = {f: [text() for _ in range(90)] for f in ("one", "two")}
    rows, pos = [], 0
    for g in range(3):
        for f, lines in base.items():
            for i, t in enumerate(lines):
                rows.append((f, g, i, pos, t + (f" edit {g}" if i % 9 == g and g else "")))
                pos += 1
    files = spark.createDataFrame(rows, "file_id string, generation int, seq bigint, pos bigint, body string")
    return ar.build_store(stage(files, "made"), region_bytes=4096), rows


def want(rows):
    out = {}
    for f, g, i, _, t in rows:
        out.setdefault((f, g, i // ar.PIECE), []).append((i, t))
    return {k: hashlib.sha256("".join(t for _, t in sorted(v)).encode()).hexdigest() for k, v in out.items()}


@pytest.mark.parametrize("how", [{}, {"phases": (1,)}, {"phases": ()}, {"fpp": 0.01}, {"policy": "packed", "cap": 3000}, {"codec": Codec("lz"), "workers": 2}])
def test_files_come_back_from_regions(made, how):
    store, rows = made
    m = ar.migrate(store, cap=how.pop("cap", 8192), **how)
    back = {(x.file_id, x.generation, x.piece): x.sha256 for x in ar.read_back(store, m.regions, m.index).collect()}
    assert back == want(rows)
    assert {(x.tier, x.version) for x in m.index.collect()} == {("archive", 1)}
    assert ar.scrub_regions(m.regions).count() == 0


def test_one_file_reads_only_its_regions(made):
    store, rows = made
    m = ar.migrate(store, cap=4096)
    only = store.file_chunks.where("file_id = 'one' AND generation = 2").select("file_id", "generation").distinct()
    back = {(x.file_id, x.generation, x.piece): x.sha256 for x in ar.read_back(store, m.regions, m.index, only).collect()}
    assert back == {k: v for k, v in want(rows).items() if k[:2] == ("one", 2)}


def test_scrub_tells_damaged_regions(made):
    store, _ = made
    regions = stage(ar.migrate(store, codec=Codec("none")).regions, "regions")
    hit = regions.orderBy("phase", "region_no").first()
    flipped = F.when((F.col("phase") == hit.phase) & (F.col("region_no") == hit.region_no), F.concat(F.lit(bytes([hit.blob[0] ^ 1])), F.expr("substring(blob, 2)"))).otherwise(F.col("blob"))
    found = ar.scrub_regions(regions.withColumn("blob", flipped)).collect()
    assert [(x.fp, x.now is None) for x in found] == [(hit.directory[0].fp, False)]
    cut = ar.migrate(store).regions.withColumn("blob", F.expr("substring(blob, 1, 9)"))
    lost = ar.scrub_regions(cut).collect()
    assert len(lost) == store.containers.count() and {x.now for x in lost} == {None}


def test_filters_name_the_containers_of_a_phase(made):
    store, _ = made
    small = ar.Store(store.file_chunks, store.containers.withColumn("container_id", F.col("region_id")), store.index)
    members = ar.assign_phase(ar.clusters_of(ar.scan_meta(small)))
    for p in (1, 2, 3):
        own = members.where(F.col("phase") == p)
        named = {x[0] for x in ar.phase_containers(small, own, 3, 0.001).collect()}
        assert named >= {x[0] for x in own.select("container_id").distinct().collect()}


def test_packed_regions_keep_to_their_size(made):
    store, _ = made
    members = ar.assign_phase(ar.clusters_of(ar.scan_meta(store)))
    for buckets in (None, 5):
        placed = ar.pack_regions(members, 2500, "packed", buckets)
        sizes = placed.groupBy("phase", "region_no").agg(F.sum("byte_len").alias("n"), F.count("*").alias("k")).collect()
        assert placed.count() == members.count() and all(x.n <= 2500 or x.k == 1 for x in sizes)


def test_a_seek_is_paid_where_regions_are_not_neighbours(spark):
    chunks = spark.createDataFrame([("f", 0, i, f"c{i}") for i in range(6)], "file_id string, generation int, seq bigint, fp string")
    lengths = spark.createDataFrame([(i, 1 << 20) for i in range(9)], "region_id bigint, region_len bigint")
    cost = lambda at: ar.readback_cost(chunks, spark.createDataFrame([(f"c{i}", r) for i, r in enumerate(at)], "fp string, region_id bigint"), lengths, 2, 10.0, 100.0).first()
    line, far = cost([0, 0, 1, 1, 2, 2]), cost([0, 4, 8, 0, 4, 8])
    assert (line.regions, line.fetches, line.seeks) == (3, 3, 1) and (far.regions, far.fetches, far.seeks) == (3, 6, 6)
    assert abs(line.seconds - (0.1 + 0.03)) < 1e-9 and abs(far.seconds - (0.6 + 0.06)) < 1e-9
