"""Jobs that once did less than they said."""

from __future__ import annotations

import datetime
import random
import zlib

import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import functions as F

from regroup.functions import codecs
from regroup.queries import experiments
from regroup.queries import streams as query_streams
from regroup.queries.archive import event_chunks
from regroup.streaming import streams


def test_long_range_codec_finds_repeats_near_a_lost_first_one():
    r = random.Random(3)
    own = r.randbytes(512)
    data = own + r.randbytes(8192 - 512) + own + r.randbytes(512) + own
    blob = codecs.long_range_encode(data, window=2048)
    assert codecs.long_range_decode(blob) == data and len(blob) < len(data) - 450
    for data in (b"a" * 5000, b"ab" * 999, r.randbytes(700), own * 3 + b"x" + own[5:] * 2):
        assert codecs.long_range_decode(codecs.long_range_encode(data, window=300)) == data


def test_block_sorting_reads_whole_documents(spark, tmp_path):
    r = random.Random(5)
    texts = [None, "", "abab", "medium " * 300 + "é", "".join(r.choice("abcdé ") for _ in range(900_001))]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {x.doc_id: x for x in experiments.block_sort_context(spark, str(tmp_path)).collect()}
    assert set(got) == set(range(5)) and all(x.exact for x in got.values())
    assert [got[i].blocks for i in range(5)] == [0, 0, 1, 1, 2] and got[2].runs == 2


def test_bwt_against_sorted_rotations():
    r = random.Random(6)
    for n in range(1, 40):
        data = bytes(r.choice(b"ab\xff") for _ in range(n))
        turns = sorted(data[i:] + data[:i] for i in range(n))
        last, at = codecs.bwt(data)
        assert last == bytes(x[-1] for x in turns) and turns[at] == data


def test_stream_migration_moves_through_the_archive(spark, tmp_path):
    begin = datetime.datetime(2024, 1, 1)
    rows = [(i, None if i == 7 else begin + datetime.timedelta(hours=9 * i), i % 3, "view") for i in range(80)]
    batch = spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string")
    for _ in range(2):  # a repeated batch leaves one version
        streams.migrate_batch(batch, 4, str(tmp_path), event_chunks)
    files, index, regions = (spark.read.parquet(f"{tmp_path}/{x}") for x in ("files", "index", "regions"))
    assert files.agg(F.sum("events")).first()[0] == 80
    assert {(x.batch, x.tier, x.version) for x in index.collect()} == {(4, "archive", 5)}
    assert len({x.iteration for x in index.collect()}) == 4  # 29.6 days in spans of 14, and the row without a time
    bodies = sorted(line for x in regions.collect() for line in zlib.decompress(x.blob).decode().splitlines())
    assert sorted(int(line.split(",")[0]) for line in bodies) == list(range(80))


def test_stream_clusters_tell_their_recall(spark, tmp_path):
    begin = datetime.datetime(2024, 1, 1)
    rows = [(i, begin + datetime.timedelta(minutes=10 * i), i * 7 % 40, "view") for i in range(60)]
    columns = dict(zip(("event_id", "ts", "user_id", "event_type"), map(list, zip(*rows, strict=True)), strict=True))
    pq.write_table(pa.table(columns), f"{tmp_path}/events.parquet")
    got = query_streams.stream_stateful_cluster(spark, str(tmp_path)).collect()
    assert sum(r.members for r in got) == 60 and {r.recall < 1 for r in got} == {True} and got[0].recall > 0


def test_state_of_stream_clusters_expires(spark, tmp_path):
    """A chunk ten days later joins a leader only if state is kept so long."""
    begin = datetime.datetime(2024, 1, 1)
    for day in (0, 10):
        columns = {"pos": [day * 10 + i for i in range(4)], "sf": [[i % 2, 7 + i] for i in range(4)], "ts": [begin + datetime.timedelta(days=day, minutes=i) for i in range(4)]}
        pq.write_table(pa.table(columns), f"{tmp_path}/{day:02d}.parquet")
    schema = "pos long, sf array<bigint>, ts timestamp"
    found = {}
    for days in (2, 40):
        stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path))
        out = streams.run_once(streams.stateful_cluster(stream, ttl=datetime.timedelta(days=days)))
        found[days] = {r.pos: r.leader for r in out.collect()}
    assert found[40] == {0: 0, 1: 1, 2: 0, 3: 1, 100: 0, 101: 1, 102: 0, 103: 1}
    assert found[2] == {0: 0, 1: 1, 2: 0, 3: 1, 100: 100, 101: 101, 102: 100, 103: 101}
