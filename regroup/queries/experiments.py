"""The experiments over the corpora, one query each: factors, in-task codec speeds, stage seconds. Rows only: codec bytes have no SQL."""

from __future__ import annotations

import hashlib
import time
import uuid
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.config import BAND_SHARE, DEFAULT_SCALED, LARGE_SCALED, REPEATS, SMALL_SCALED, ChunkSpec, Config
from regroup.functions.codecs import RANGE_WINDOWS, Codec, long_range_reach
from regroup.operators.metrics import mean_error, timed
from regroup.operators.movers import move, same_bytes
from regroup.operators.packing import compress_plain, decompress_plain, encode_each
from regroup.operators.recipe import recipe_packs
from regroup.plans import codec as plans
from regroup.plans import costmodel
from regroup.plans.staging import drop_folder, release, scratch, setting, shared_folder, stage, stage_last
from regroup.queries.registry import query
from regroup.sources.files import export_objects, move_by_seek
from regroup.sources.tables import CORPORA, corpus

#: Frames of the codec itself, and of streams whose codecs look far back.
CFG, STREAM_FRAME = Config(chunks=DEFAULT_SCALED, frame_bytes=4 << 20), 64 << 20
STRIPE = 1 << 20
CODECS = ("gzip", "bzip2", "lzma", "longrange")
#: The codecs as tasks should begin, what is summed over frames, and how a scan is dealt out with a file in each task, up to 128 MB.
SLOW_FIRST, SUMS = ("lzma", "longrange", "bzip2", "gzip"), ("raw", "out", "enc_s", "dec_s")
FILE_A_TASK = {"spark.sql.files.maxPartitionBytes": "128m", "spark.sql.files.openCostInBytes": "128m"}
#: Rows that hold a gathered frame, and how a scan passes few of them at a time, so that Spark never holds a frame as a whole beside the codec.
PIECES, FEW_ROWS = 64, {"spark.sql.parquet.columnarReaderBatchSize": "2", "spark.sql.execution.arrow.maxRecordsPerBatch": "2"}
#: Bytes of the corpora that go through a run of throughput_end_to_end together; a larger corpus goes alone, or with others up to the largest one's bytes.
RUN_BYTES = 512 << 20
#: Corpora of the chunk sweeps: high, template-heavy and repeated data.
CHUNK_CORPORA = ("c_docs", "c_pages", "c_docs_gen2")
#: The corpus that is also moved under a memory that nearly holds it, and that memory's share of its bytes.
NEARLY_FITS, NEAR_SHARE = "c_docs", 0.95


def corpus_tables(spark, sf_dir, names=CORPORA) -> dict[str, DataFrame]:
    """Corpora, an object each, as stage tables, written one after another."""
    return {n: stage_last(lambda n=n: corpus(spark, sf_dir, n, STRIPE), "corpora") for n in names}


def together(parts) -> DataFrame:
    """Stage tables of one schema as one."""
    parts = list(parts)
    return parts[0] if len(parts) == 1 else parts[0].sparkSession.read.schema(parts[0].schema).parquet(*[p._stage_path for p in parts])


def corpora(spark, sf_dir, names=CORPORA) -> DataFrame:
    """Several corpora as objects of one table."""
    return together(corpus_tables(spark, sf_dir, names).values())


def coding(codec: Codec, raw: bytes) -> dict:
    """Sizes and seconds of one frame there and back."""
    return _coding(codec, raw)[0]


def _coding(codec: Codec, raw: bytes) -> tuple[dict, bytes]:
    a = time.perf_counter()
    blob = codec.encode(raw)
    b = time.perf_counter()
    codec.decode(blob)
    return _named(codec) | {"raw": len(raw), "out": len(blob), "enc_s": b - a, "dec_s": time.perf_counter() - b}, blob


def _named(codec: Codec) -> dict:
    return {"codec": codec.name, "level": codec.strength, "window": codec.window or 0}


def codings(codecs: list[Codec], raw: bytes):
    """coding of each codec. Long-range codecs come with the widest window first; one whose window no copy of the blob reaches past would make that blob
    again, so sizes and seconds of the one run are told for both."""
    told, reach = None, 0
    for codec in codecs:
        if told is None or (codec.window or RANGE_WINDOWS[0]) < reach:
            told, blob = _coding(codec, raw)
            reach = long_range_reach(blob) if len(codecs) > 1 else 0
        yield told | _named(codec)


def _runs(codecs: list[Codec]) -> list[list[Codec]]:
    """What one task codes a frame with: a codec, or all long-range ones, whose blobs may be the same; the slowest first."""
    wide = sorted((c for c in codecs if c.name == "longrange"), key=lambda c: -(c.window or RANGE_WINDOWS[0]))
    runs = [[c] for c in codecs if c.name != "longrange"] + ([wide] if wide else [])
    return sorted(runs, key=lambda r: (SLOW_FIRST.index(r[0].name), -r[0].strength))


def in_frames(moved: DataFrame, frame_bytes: int) -> DataFrame:
    return moved.withColumn("part", F.floor(F.col("out_off") / F.lit(frame_bytes)))


def coded(moved: DataFrame, codec: Codec, frame_bytes: int = STREAM_FRAME) -> DataFrame:
    """(object_id, raw, out, enc_s, dec_s): each object through the codec in frames of frame_bytes, timed inside the tasks. The shuffle files go before
    the next call."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("out_no")
        told = coding(codec, b"".join(table.column("payload").to_pylist()))
        return pa.table({"object_id": table.column("object_id").slice(0, 1)} | {c: pa.array([told[c]]) for c in SUMS})

    frames = in_frames(moved, frame_bytes).select("object_id", "out_no", "part", "payload").groupBy("object_id", "part").applyInArrow(run, "object_id string, raw bigint, out bigint, enc_s double, dec_s double")
    return stage(frames.groupBy("object_id").agg(*[F.sum(c).alias(c) for c in SUMS]), "coded")


def gathered(moved: DataFrame, regrouped: bool, frame_bytes: int = STREAM_FRAME) -> DataFrame:
    """(object_id, regrouped, part, digest, no, payload): the frames of objects, each in PIECES rows in order and in a file of its own."""

    def run(table: pa.Table) -> pa.Table:
        raw = b"".join(table.sort_by("out_no").column("payload").to_pylist())
        size = -(-len(raw) // PIECES)
        same = {"object_id": table.column("object_id")[0], "regrouped": regrouped, "part": table.column("part")[0], "digest": hashlib.sha256(raw).hexdigest()}
        return pa.table({c: pa.repeat(x, PIECES) for c, x in same.items()} | {"no": pa.array(range(PIECES), pa.int32()), "payload": pa.array([raw[i * size : (i + 1) * size] for i in range(PIECES)], pa.binary())})

    rows = in_frames(moved, frame_bytes).select("object_id", "out_no", "part", "payload")
    frames = rows.groupBy("object_id", "part").applyInArrow(run, "object_id string, regrouped boolean, part bigint, digest string, no int, payload binary")
    return stage(frames, "frames", maxRecordsPerFile=PIECES)


def coded_frames(tables: list[DataFrame], codecs: list[Codec]) -> DataFrame:
    """(object_id, regrouped, codec, level, window, raw, out, enc_s, dec_s) of gathered frames: a task for each frame and codec, the slowest codecs first,
    timed inside the tasks. Frames of the same bytes are coded once, and what it took counts for each of them. The frames are released."""
    frames = together(tables)
    own = stage(frames.where("no = 0").select("object_id", "regrouped", "part", "digest"), "own")
    once = stage(own.groupBy("digest").agg(F.min(F.struct("object_id", "regrouped", "part")).alias("at")).select("at.*"), "once")
    picked = frames.join(F.broadcast(once), ["object_id", "regrouped", "part"], "left_semi").select("digest", "no", "payload")  # some 16 frames a GB

    def run(own_codecs: list[Codec]):
        def each(batches):
            held = []
            for b in batches:
                held += zip(*(c.to_pylist() for c in b.columns), strict=True)
                while len(held) >= PIECES:
                    own, held = held[:PIECES], held[PIECES:]
                    if [(d, no) for d, no, _ in own] != [(own[0][0], i) for i in range(PIECES)]:
                        raise ValueError("pieces of frames are not in order")
                    digest, raw = own[0][0], b"".join(x for _, _, x in own)
                    own = None
                    yield pa.RecordBatch.from_pylist([{"digest": digest} | told for told in codings(own_codecs, raw)], schema)
            if held:
                raise ValueError("a frame is not whole")

        return each

    schema = pa.schema([("digest", pa.string()), ("codec", pa.string()), ("level", pa.int32()), ("window", pa.int64()), ("raw", pa.int64()), ("out", pa.int64()), ("enc_s", pa.float64()), ("dec_s", pa.float64())])
    runs = [picked.mapInArrow(run(c), "digest string, codec string, level int, window bigint, raw bigint, out bigint, enc_s double, dec_s double") for c in _runs(codecs)]
    with setting(frames.sparkSession, FILE_A_TASK | FEW_ROWS):
        rows = stage(reduce(DataFrame.union, runs), "coded")
    release(*tables)
    return own.join(rows, "digest").groupBy("object_id", "regrouped", "codec", "level", "window").agg(*[F.sum(c).alias(c) for c in SUMS])


def plain_bytes(stripes: DataFrame) -> DataFrame:
    return stripes.select("object_id", F.col("base_offset").alias("out_no"), F.col("base_offset").alias("out_off"), "payload")


def both_ways(objects: dict[str, DataFrame], codecs: list[Codec], cfg: Config = CFG) -> DataFrame:
    """Plain and regrouped results of each codec, with factors (recipe counted) and megabytes a second of the object's bytes. objects: a stage table each,
    planned together; their bytes are shuffled and released one object after another."""
    stripes = together(objects.values())
    p = plans.plan(plans.analyse(stripes, cfg), cfg)
    recipe = stage(recipe_packs(p.restore).groupBy("object_id").agg(F.sum("comp_len").alias("recipe_bytes")), "recipes")
    sizes = stage(stripes.groupBy("object_id").agg(F.sum(F.octet_length("payload")).alias("raw_bytes")), "sizes")
    release(p.chunks, p.unique, p.refs, p.assign, p.restore)
    frames = []
    for name, table in objects.items():
        frames += [gathered(move(table, p.layout.where(F.col("object_id") == name)), True), gathered(plain_bytes(table), False)]
        release(table)
    rows = coded_frames(frames, codecs).join(sizes, "object_id").join(recipe, "object_id", "left")
    rows = rows.withColumn("recipe_bytes", F.when(F.col("regrouped"), F.col("recipe_bytes")).otherwise(0))
    mb = F.col("raw_bytes") / 2.0**20
    return rows.select("object_id", "codec", "level", "regrouped", "raw_bytes", F.col("raw").alias("unique_bytes"), (F.col("out") + F.col("recipe_bytes")).alias("out_bytes"), "recipe_bytes", (F.col("raw_bytes") / (F.col("out") + F.col("recipe_bytes"))).alias("cf"), (mb / F.col("enc_s")).alias("codec_mb_s"), (mb / F.col("dec_s")).alias("decode_mb_s"))


@query()
def cf_by_codec(spark, sf_dir):
    """Dataset summary, compression and decompression against factor: four codecs, plain and regrouped, six corpora."""
    rows = both_ways(corpus_tables(spark, sf_dir), [Codec(c) for c in CODECS])
    key = ["object_id", "codec"]
    base = rows.where("not regrouped").select(*key, F.col("cf").alias("cf_plain"))
    return rows.join(base, key).withColumn("gain_percent", 100 * (F.col("cf") / F.col("cf_plain") - 1))


@query()
def cf_max_levels(spark, sf_dir):
    """Default and maximal levels, plain and regrouped, on one corpus with distant copies."""
    codecs = [Codec("gzip"), Codec("gzip").max(), Codec("bzip2"), Codec("lzma"), Codec("lzma").max(), Codec("longrange"), Codec("longrange").max()]
    return both_ways(corpus_tables(spark, sf_dir, ("c_docs",)), codecs)


@query()
def cf_breakdown(spark, sf_dir):
    """The factor as dedup times codec times what regrouping or delta adds. One corpus after another, so that files of one are on disk at a time."""
    out = None
    for name in CORPORA:
        one = stage_last(lambda n=name: _breakdown(corpora(spark, sf_dir, (n,))), "breakdown")
        out = one if out is None else out.union(one)
    return out


def _breakdown(stripes: DataFrame) -> DataFrame:
    p = plans.plan(plans.analyse(stripes, CFG), CFG)
    release(p.chunks, p.unique, p.refs, p.restore)
    gz = Codec("gzip")
    source_order = p.layout.withColumns({"out_no": F.col("chunk_no"), "out_off": F.col("byte_off")})
    raw = stripes.groupBy("object_id").agg(F.sum(F.octet_length("payload")).alias("raw_bytes"))
    name = lambda df, c: df.select("object_id", F.col("out").alias(c), F.col("raw").alias(f"{c}_in"))
    dedup, again = name(coded(move(stripes, source_order), gz), "dedup_out"), name(coded(move(stripes, p.layout), gz), "regrouped_out")
    scripts = plans.delta_rows(stripes, p).withColumnsRenamed({"chunk_no": "out_no", "byte_off": "out_off"})
    all_ = raw.join(dedup, "object_id").join(again, "object_id").join(name(coded(scripts, gz), "delta_out"), "object_id")
    unique = F.col("dedup_out_in")
    return all_.select("object_id", "raw_bytes", (F.col("raw_bytes") / unique).alias("cf_dedup"), (unique / F.col("dedup_out")).alias("cf_codec"), (F.col("dedup_out") / F.col("regrouped_out")).alias("cf_extra_regroup"), (F.col("dedup_out") / F.col("delta_out")).alias("cf_extra_delta"))


def _stages(spark, sf_dir, names, configs: dict[str, Config], together: bool = False) -> DataFrame:
    """Factor and seconds by stage for each configuration and corpus. Configurations that cut and describe chunks alike share one analysis. together: all
    corpora go through each stage at once, as objects of one run, and seconds are of the run."""
    rows = []
    for group in [tuple(names)] if together else [(n,) for n in names]:
        stripes = corpora(spark, sf_dir, group)
        raw = {r[0]: r[1] for r in stripes.groupBy("object_id").agg(F.sum(F.octet_length("payload"))).collect()}
        plain_s, _, plain = timed(lambda s=stripes: {r[0]: r[1] for r in coded(plain_bytes(s), Codec("gzip"), CFG.frame_bytes).select("object_id", "out").collect()})
        known: dict = {}
        for label, cfg in configs.items():
            alike = cfg.but(matching=CFG.matching, n_slots=CFG.n_slots)
            if alike not in known:
                known[alike] = timed(lambda s=stripes, c=alike: plans.analyse(s, c))
            seg_s, _, chunks = known[alike]
            clu_s, _, p = timed(lambda k=chunks, c=cfg: plans.plan(k, c))
            out_s, _, out = timed(lambda s=stripes, c=cfg, q=p: plans.regroup_compress(s, c, q).groupBy("object_id", "kind").agg(F.sum("comp_len")).collect())
            sizes = {(r[0], r[1]): r[2] for r in out}
            counts = {r[0]: r[1] for r in chunks.groupBy("object_id").count().collect()}
            shares = {(r[0], r[1]): r[2] for r in p.assign.where("via_slot IS NOT NULL").groupBy("scope", "via_slot").count().collect()}
            for name in group:
                followers = sum(v for (o, _), v in shares.items() if o == name)
                out_bytes = sizes.get((name, "frame"), 0) + sizes.get((name, "recipe"), 0)
                rows.append((name, label, raw[name], plain[name], sizes.get((name, "frame"), 0), sizes.get((name, "recipe"), 0), raw[name] / out_bytes, raw[name] / plain[name], seg_s, clu_s, out_s, plain_s, counts[name], followers, shares.get((name, 1), 0) / followers if followers else None))
    return spark.createDataFrame(rows, "dataset string, variant string, raw_bytes long, plain_bytes long, frame_bytes long, recipe_bytes long, cf double, cf_plain double, t_segment double, t_cluster double, t_reorganise_compress double, t_plain double, chunks long, followers long, first_slot_share double")


SIZES = {str(c.avg): CFG.but(chunks=c) for c in (SMALL_SCALED, DEFAULT_SCALED, LARGE_SCALED)}
CUTS = {k: CFG.but(chunks=ChunkSpec(k, 2048)) for k in ("fixed", "variable")}
#: Sixteen features whatever the slots, so the slots of a smaller setting are the first ones of a larger.
SLOTS = {str(n): CFG.but(n_slots=n) for n in (1, 2, 3, 4)}
RULES = {m: CFG.but(matching=m) for m in ("greedy", "sorted", "best", "components", "features")}


@query()
def cf_chunk_size(spark, sf_dir):
    return _stages(spark, sf_dir, CHUNK_CORPORA, SIZES)


@query()
def cf_chunk_kind(spark, sf_dir):
    return _stages(spark, sf_dir, CHUNK_CORPORA, CUTS)


@query()
def cf_slots(spark, sf_dir):
    """Sixteen features in super-features of four: the first 1 to 4 slots."""
    return _stages(spark, sf_dir, CORPORA, SLOTS, together=True)


@query()
def cf_matching(spark, sf_dir):
    return _stages(spark, sf_dir, ("c_docs",), RULES)


def run_groups(sizes: dict[str, int], most: int) -> list[list[str]]:
    """Every object in one group: the largest first, each to the fullest group that it fits. A group has the larger of most and the largest object at most."""
    most, groups = max(most, *sizes.values()) if sizes else most, []
    for name in sorted(sizes, key=lambda n: (-sizes[n], n)):
        fits = [g for g in groups if sum(sizes[n] for n in g) + sizes[name] <= most]
        if fits:
            max(fits, key=lambda g: sum(sizes[n] for n in g)).append(name)
        else:
            groups.append([name])
    return groups


@query()
def throughput_end_to_end(spark, sf_dir):
    """Megabytes a second of all corpora together, three times over, from stripes to packs and back to stripes: the codec alone, regrouped, and delta.
    Corpora go through a run in groups, whose seconds and bytes are added up, so that files of one group are on disk at a time."""
    stripes, runs = corpora(spark, sf_dir), {}
    sizes = {r[0]: r[1] for r in stripes.groupBy("object_id").agg(F.sum(F.octet_length("payload"))).collect()}
    mb = sum(sizes.values()) / 2**20
    cfg = CFG
    back = lambda df: stage(df.agg(F.sum(F.octet_length("payload")).alias("n")), "back").first()[0]  # noqa: E731  # staged, so its shuffle files go
    ways = {
        "plain": (lambda s, p: compress_plain(s, Codec("gzip"), cfg.frame_bytes), decompress_plain),
        "regrouped": (lambda s, p: plans.regroup_compress(s, cfg, p), lambda packs: plans.regroup_decompress(packs, cfg)),
        "delta": (lambda s, p: plans.delta_compress(s, cfg, p), plans.delta_decompress),
    }
    for group in run_groups(sizes, RUN_BYTES):
        part = stripes.where(F.col("object_id").isin(group))
        for run in range(REPEATS):  # a run's plan is made once, and its seconds count for both ways that go by it; files of one run are on disk at a time
            with scratch():
                plan_s, _, p = timed(lambda s=part: plans.plan(plans.analyse(s, cfg), cfg))
                for way, (there, again) in ways.items():
                    with scratch():
                        out_s, _, packs = timed(lambda f=there, s=part, p=p: stage_last(lambda: f(s, p), "packs"))
                        in_s, _, n = timed(lambda f=again, x=packs: back(f(x)))
                        told = (out_s + (0 if way == "plain" else plan_s), in_s, n, packs.agg(F.sum("comp_len")).first()[0])
                        own = runs.setdefault((way, run), (0, 0, 0, 0))
                        runs[way, run] = tuple(x + y for x, y in zip(own, told, strict=True))
    took = {way: [(out_s, in_s, n / size) for (w, _), (out_s, in_s, n, size) in runs.items() if w == way] for way in ways}
    rows = []
    for way, each in took.items():
        out_s, in_s, factor = zip(*each, strict=True)
        (out_m, out_e), (in_m, in_e) = mean_error(out_s), mean_error(in_s)
        rows.append((way, mb, factor[-1], mb / out_m, out_e, mb / in_m, in_e, REPEATS))
    return spark.createDataFrame(rows, "way string, mb double, cf double, compress_mb_s double, compress_error double, decompress_mb_s double, decompress_error double, runs int")


@query()
def movers_under_memory(spark, sf_dir):
    """Ways of moving each corpus under a memory of half of it, and one under a memory that nearly holds it: modelled seconds (disk: 108 MB/s,
    134 reads/s; flash: 264 MB/s, 22000 reads/s) and measured ones, positioned reads by seeking in stored files. Where the object nearly fits, positioned reads go through a cache: one pass fills it,
    and only chunks of the share that does not fit are read again."""
    rows = []
    for name in CORPORA:
        with scratch():
            stripes = corpora(spark, sf_dir, (name,))
            p = plans.plan(plans.analyse(stripes, CFG), CFG)
            folder = f"{shared_folder(spark)}/objects-{uuid.uuid4().hex}"
            stored = export_objects(stripes, folder)
            size, count = p.layout.agg(F.coalesce(F.sum("byte_len"), F.lit(0)), F.count("*")).first()
            chunk = max(1, size) / max(1, count)
            for share in (0.5, NEAR_SHARE) if name == NEARLY_FITS else (0.5,):
                memory = int(size * share)
                band = max(1, int(size * share * BAND_SHARE))
                for mover, media in (("memory", "disk"), ("per_chunk", "flash"), ("per_chunk", "disk"), ("multipass", "disk"), ("shuffle", "disk")):
                    bw, iops = (108 * 2**20, 134) if media == "disk" else (264 * 2**20, 22_000)
                    passes, reads = costmodel.passes(size, band) if mover == "multipass" else 1, 0
                    if mover == "per_chunk":
                        passes, reads = (0, size / chunk) if share < NEAR_SHARE else (1, (size - memory) / chunk)
                    model = costmodel.cost_multipass(size, passes, bw) + costmodel.cost_per_chunk(reads * chunk, chunk, iops)
                    if mover == "per_chunk":
                        took, _, _ = timed(lambda f=stored, q=p: move_by_seek(f, q.layout).agg(F.sum(F.octet_length("payload"))).first())
                    else:
                        took, _, _ = timed(lambda m=mover, s=stripes, q=p, b=band: move(s, q.layout, m, b).agg(F.sum(F.octet_length("payload"))).first())
                    rows.append((name, memory, mover, media, passes, size * passes, int(reads), float(model), took))
            drop_folder(spark, folder)
    return spark.createDataFrame(rows, "dataset string, memory_bytes long, mover string, medium string, passes int, sequential_bytes long, random_reads long, modelled_s double, measured_s double")


@query()
def block_sort_context(spark, sf_dir):
    """The block-sorting transform, and back, on each document's bytes; a text of over SORT_BLOCK bytes in blocks with an index each."""
    from regroup.functions.codecs import bwt_blocks, ibwt_blocks
    from regroup.sources.tables import load_table

    def run(batches):
        for b in batches:
            ok, runs, many = [], [], []
            for x in b.column(1):
                data = (x.as_py() or "").encode()
                blocks = bwt_blocks(data)
                ok.append(ibwt_blocks(blocks) == data)
                raw = [np.frombuffer(last, np.uint8) for last, _ in blocks]
                runs.append(sum(int(np.count_nonzero(r[1:] != r[:-1])) + 1 for r in raw))
                many.append(len(blocks))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ok, pa.bool_()), pa.array(runs, pa.int64()), pa.array(many, pa.int32())], ["doc_id", "exact", "runs", "blocks"])

    return load_table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, exact boolean, runs long, blocks int")


# facts that SQL knows too, for each of these settings: every byte comes back


FACT_CORPORA = ("c_docs", "c_docs_gen2", "c_conv", "c_pages")
_RAW = """SELECT 'c_docs' AS dataset, CAST(sum(strlen(coalesce(text, '')) + 1) AS BIGINT) AS raw_bytes FROM documents
    UNION ALL SELECT 'c_docs_gen2', CAST(sum(strlen(CASE WHEN g > 0 AND (doc_id + g) % 7 = 0 THEN 'rev ' || g || chr(10) || coalesce(text, '') WHEN g > 0 AND (doc_id + g) % 7 = 1 THEN replace(coalesce(text, ''), '. ', '; ') ELSE coalesce(text, '') END) + 1) AS BIGINT)
        FROM documents, (VALUES (0), (1)) v(g) WHERE g = 0 OR (doc_id + g) % 10 <> 0
    UNION ALL SELECT 'c_conv', CAST(sum(strlen(coalesce(role, '')) + strlen(coalesce(text, '')) + 3) AS BIGINT) FROM conversations
    UNION ALL SELECT 'c_pages', CAST(sum(strlen(coalesce(html, '')) + 1) AS BIGINT) FROM pages"""


def _known(analyses: dict, stripes: DataFrame, cfg: Config) -> plans.Plan:
    """The plan of settings that cut, describe and match alike, made once; codec, level, frames and mover do not change it."""
    alike = cfg.but(codec=CFG.codec, level=CFG.level, frame_bytes=CFG.frame_bytes, mover=CFG.mover, band_bytes=CFG.band_bytes)
    if alike not in analyses:
        analyses[alike] = plans.plan(plans.analyse(stripes, alike), alike)
    return analyses[alike]


def _facts(name: str, variants: dict, there_and_back, datasets=FACT_CORPORA, at_once: bool = False) -> None:
    """Register name_facts: raw bytes of each corpus and variant, and whether all its stripes come back byte for byte. at_once: variants differ by codec
    and level only, and there_and_back takes them all."""
    told = ", ".join(f"('{v}')" for v in variants)
    sql = f"SELECT dataset, variant, raw_bytes, TRUE AS lossless FROM ({_RAW}), (VALUES {told}) w(variant) WHERE dataset IN ({', '.join(repr(d) for d in datasets)})"

    @query(sql, name=f"{name}_facts")
    def run(spark, sf_dir):
        out = None
        for dataset in datasets:  # files of one corpus and variant are on disk at a time
            stripes, analyses = corpora(spark, sf_dir, (dataset,)), {}
            for label, setting in [(None, variants)] if at_once else variants.items():
                cfg = next(iter(variants.values())) if at_once else setting if isinstance(setting, Config) else CFG
                p = _known(analyses, stripes, cfg)
                if at_once:
                    one = stage_last(lambda s=stripes, v=setting, p=p: there_and_back(s, v, p), "facts")
                else:
                    one = stage_last(lambda s=stripes, v=setting, p=p: same_bytes(s, there_and_back(s, v, p)), "facts").withColumn("variant", F.lit(label))
                one = one.select(F.col("object_id").alias("dataset"), "variant", "raw_bytes", "lossless")
                out = one if out is None else out.union(one)
            release(stripes, *(t for p in analyses.values() for t in (p.chunks, p.unique, p.refs, p.assign, p.layout, p.restore)))
        return out

    run.__doc__ = f"Bytes of each corpus under the settings of {name}, and whether they come back."


def _regrouped(stripes: DataFrame, cfg: Config, ready: plans.Plan) -> DataFrame:
    return plans.regroup_decompress(stage(plans.regroup_compress(stripes, cfg, ready), "packs"), cfg)


def _by_codec(stripes: DataFrame, variants: dict[str, Config], ready: plans.Plan) -> DataFrame:
    """same_bytes of each variant, with its label: the bytes are moved once for all codecs."""
    cfg = next(iter(variants.values()))
    moved = move(stripes, ready.layout, plans.mover_of(cfg, ready), cfg.band_bytes)
    frames = stage(encode_each(moved, {v: plans.codec_of(c) for v, c in variants.items()}, cfg.frame_bytes), "packs")
    return _came_back(stripes, frames, stage(recipe_packs(ready.restore, block=plans.block_of(cfg)), "recipe"), variants)


def _came_back(stripes: DataFrame, frames: DataFrame, recipe: DataFrame, variants: dict[str, Config]) -> DataFrame:
    """frames of encode_each: codecs whose frames all come back as the first's do share its way back to stripes; a codec with frames of its own goes back by
    these and the first's others."""
    first, cfg = next(iter(variants.items()))
    own, at = {r[0] for r in frames.select("variant").distinct().collect()}, ["object_id", "part"]
    went, out = {}, None
    for label in variants:
        way = label if label in own else first
        if way not in went:
            mine = frames.where(F.col("variant") == way)
            rest = frames.where(F.col("variant") == first).join(mine.select(at), at, "left_anti").select(frames.columns)
            packs = recipe.union((mine if way == first else mine.union(rest)).drop("variant"))
            went[way] = stage(same_bytes(stripes, plans.regroup_decompress(packs, cfg)), "facts")
        one = went[way].withColumn("variant", F.lit(label))
        out = one if out is None else out.union(one)
    return out


def _delta(stripes: DataFrame, primed: bool, ready: plans.Plan) -> DataFrame:
    return plans.delta_decompress(stage(plans.delta_compress(stripes, CFG, ready, primed), "packs"), primed)


_facts("cf_by_codec", {c: CFG.but(codec=c) for c in CODECS}, _by_codec, at_once=True)
_facts("cf_max_levels", {c: CFG.but(codec=c, level=Codec(c).max().level) for c in ("gzip", "lzma", "longrange")}, _by_codec, ("c_docs",), at_once=True)
_facts("cf_breakdown", {"scripts": False, "primed": True}, _delta)
_facts("cf_chunk_size", SIZES, _regrouped, CHUNK_CORPORA)
_facts("cf_chunk_kind", CUTS, _regrouped, CHUNK_CORPORA)
_facts("cf_slots", SLOTS, _regrouped, ("c_docs", "c_pages"))
_facts("cf_matching", RULES, _regrouped, ("c_docs",))
_facts("movers_under_memory", {m: CFG.but(mover=m, band_bytes=300_000) for m in ("memory", "per_chunk", "multipass", "shuffle", "auto")}, _regrouped, ("c_conv", "c_pages"))
_facts("regroup_codec", {"gzip": CFG.but(frame_bytes=1 << 20)}, _regrouped)


@query("SELECT doc_id, TRUE AS exact, CAST(ceil(strlen(coalesce(text, '')) / 900000.0) AS INT) AS blocks FROM documents")
def block_sort_facts(spark, sf_dir):
    """Every document comes back from its sorted blocks."""
    return block_sort_context(spark, sf_dir).select("doc_id", "exact", "blocks")
