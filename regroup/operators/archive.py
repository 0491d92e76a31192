"""Moving files from an active to an archive tier of a deduplicating store, regrouped on the way."""

from __future__ import annotations

import hashlib
import lzma
import zlib
from dataclasses import dataclass
from math import ceil, log

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from regroup.config import ARCHIVE, REGION_BYTES, Config
from regroup.functions.codecs import Codec
from regroup.functions.kernels import bloom_places, features, super_features, window_hashes
from regroup.operators.cluster import METHODS
from regroup.operators.positions import running_totals
from regroup.plans.staging import stage

PHASES = 3
#: Chunks of a file, by their number in it, that are rebuilt and hashed in one piece.
PIECE = 64
#: The session's setting while regions pass through Python: few at a time, about 8 MB before their codec.
FEW_REGIONS = {"spark.sql.execution.arrow.maxRecordsPerBatch": "64"}
#: Regions that one task packs, about, where regions are closed one by one.
BUCKET_REGIONS = 64
_DIRECTORY = "array<struct<fp:string,off:int,len:int>>"
_REGIONS = f"phase int, region_no bigint, codec string, raw_len bigint, comp_len bigint, blob binary, directory {_DIRECTORY}"


@dataclass
class Store:
    """file_chunks(file_id, generation, seq, fp), containers(container_id, region_id, fp, pos, byte_len, sf, payload) and index(fp, tier, region_id)."""

    file_chunks: DataFrame
    containers: DataFrame
    index: DataFrame


def byte_sf(rows: DataFrame, payload: str, cfg: Config = ARCHIVE) -> DataFrame:
    """Add sf to rows by the byte kernels; every row is one chunk."""
    names = [c for c in rows.columns if c != "sf"]
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.select(names).schema) + ", sf array<bigint>"
    at = names.index(payload)

    def run(batches):
        for b in batches:
            body = [x or b"" for x in b.column(at).to_pylist()]
            size = np.array([len(x) for x in body], np.int64)
            ends, some = np.cumsum(size), size > 0
            sf = np.zeros((len(body), cfg.n_slots), np.uint64)
            raw = np.frombuffer(b"".join(body), np.uint8)
            if len(raw):
                short = np.concatenate([window_hashes(raw[e - n : e], cfg.seed)[0] for e, n in zip(ends[some], size[some], strict=True)])
                sf[some] = super_features(features(short, (ends - size)[some], ends[some], cfg.n_features, cfg.seed, cfg.sample_bits), cfg.n_slots)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(body) + 1, dtype=np.int32) * cfg.n_slots), pa.array(sf.ravel().view(np.int64)))
            yield pa.RecordBatch.from_arrays([*b.columns, lists], [*names, "sf"])

    return rows.select(names).mapInArrow(run, schema)


def build_store(files: DataFrame, cfg: Config = ARCHIVE, region_bytes: int = REGION_BYTES, regions_per_container: int = 32) -> Store:
    """files(file_id, generation, seq, pos, body): each row a chunk, pos its global place. Dedup over the whole store; chunks in order of arrival."""
    own = files.withColumn("payload", F.col("body").cast("binary")).withColumn("fp", F.sha2("payload", 256))
    own = stage(own.drop("body"), "files")
    firsts = own.groupBy("fp").agg(F.min("pos").alias("pos"))
    unique = own.join(firsts, ["fp", "pos"], "left_semi").select("fp", "pos", F.octet_length("payload").cast("long").alias("byte_len"), "payload")
    placed = running_totals(byte_sf(unique, "payload", cfg), ["pos"], "byte_len")
    placed = placed.withColumn("region_id", F.floor(F.col("start") / F.lit(region_bytes)))
    containers = stage(placed.withColumn("container_id", F.floor(F.col("region_id") / regions_per_container)).drop("row_no", "start"), "containers")
    index = containers.select("fp", F.lit("active").alias("tier"), F.lit(0).alias("version"), "region_id")
    return Store(own.select("file_id", "generation", "seq", "fp"), containers, index)


def select_candidates(files: DataFrame, as_of: str, span_days: int, ts: str = "ts") -> DataFrame:
    """Files whose time lies in the iteration that ends at as_of."""
    end = F.lit(as_of).cast("timestamp_ntz")
    return files.where((F.col(ts) < end) & (F.col(ts) >= end - F.make_dt_interval(F.lit(span_days))))


def scan_meta(store: Store) -> DataFrame:
    """Container metadata without bytes."""
    return store.containers.select("fp", "pos", "byte_len", "sf", "container_id", "region_id")


def clusters_of(meta: DataFrame, cfg: Config = ARCHIVE) -> DataFrame:
    """meta + leader."""
    rows = meta.select(F.lit("").alias("scope"), "pos", "sf")
    return meta.join(METHODS[cfg.matching](rows, cfg.n_slots).select("pos", "leader"), "pos")


def assign_phase(members: DataFrame, phases: int = PHASES) -> DataFrame:
    """members(pos, leader, byte_len, ...) -> + cluster_no, phase: clusters from the one with most bytes, single chunks last, cut by bytes."""
    per = members.groupBy("leader").agg(F.sum("byte_len").alias("bytes"), (F.count("*") == 1).cast("int").alias("single"))
    ranked = running_totals(per.withColumn("less", -F.col("bytes")), ["single", "less", "leader"], "bytes")
    total = ranked.agg(F.sum("bytes").alias("total"))
    phased = ranked.join(F.broadcast(total)).withColumn("phase", F.least(F.lit(phases), (F.lit(1) + F.floor(F.col("start") * phases / F.greatest("total", F.lit(1)))).cast("int")))
    return members.join(phased.select("leader", F.col("row_no").alias("cluster_no"), "phase"), "leader")


def bloom_size(n: int, fpp: float) -> tuple[int, int]:
    """Bits and probes."""
    bits = max(64, ceil(-max(n, 1) * log(fpp) / log(2) ** 2))
    return bits, max(1, round(bits / max(n, 1) * log(2)))


def bloom_build(values: DataFrame, fpp: float = 0.01, most_bits: int = 1 << 28) -> tuple[np.ndarray, int]:
    """values(v long) -> (bit array, probes). One bit array a task, merged by or; the size is checked against most_bits before anything is built."""
    bits, probes = bloom_size(values.count(), fpp)
    if bits > most_bits:
        raise ValueError("the filter would be too large to broadcast: join instead, or take a smaller iteration")

    def build(batches):
        own = np.zeros(bits, bool)
        for b in batches:
            own[bloom_places(b.column(0).to_numpy(), bits, probes).ravel()] = True
        yield pa.RecordBatch.from_arrays([pa.array([0], pa.int32()), pa.array([np.packbits(own).tobytes()], pa.binary())], ["k", "bits"])

    def merge(table: pa.Table) -> pa.Table:
        out = np.bitwise_or.reduce([np.frombuffer(x.as_py(), np.uint8) for x in table.column("bits")])
        return pa.table({"bits": pa.array([out.tobytes()], pa.binary())})

    row = values.mapInArrow(build, "k int, bits binary").groupBy("k").applyInArrow(merge, "bits binary").first()
    packed = np.frombuffer(row[0], np.uint8) if row else np.zeros(-(-bits // 8), np.uint8)
    return np.unpackbits(packed)[:bits].astype(bool), probes


def bloom_might_contain(rows: DataFrame, filters: list[tuple[np.ndarray, int]]) -> DataFrame:
    """Rows whose sf passes the filter of any slot."""
    schema = rows.schema
    at = rows.columns.index("sf")
    shared = rows.sparkSession.sparkContext.broadcast([(np.packbits(f), len(f), k) for f, k in filters])

    def run(batches):
        held = [(np.unpackbits(f)[:n].astype(bool), k) for f, n, k in shared.value]
        for b in batches:
            sf = b.column(at).flatten().to_numpy().reshape(b.num_rows, -1)
            keep = np.zeros(b.num_rows, bool)
            for s, (f, k) in enumerate(held):
                keep |= f[bloom_places(sf[:, s], len(f), k)].all(axis=1)
            yield b.filter(pa.array(keep))

    return rows.mapInArrow(run, schema)


def region_key(phase: Column, region_no: Column) -> Column:
    """A region's number in the index."""
    return phase.cast("long") * (1 << 40) + region_no


def pack_regions(members: DataFrame, cap: int = REGION_BYTES, policy: str = "aligned", buckets: int | None = None) -> DataFrame:
    """members(phase, cluster_no, pos, byte_len, ...) -> + region_no. A phase's chunks in cluster order.

    aligned: a region is the chunks that begin in one stretch of cap bytes; packed: a region is closed when the next chunk would exceed cap,
    bucket by bucket of clusters, as many buckets as hold about BUCKET_REGIONS regions each.
    """
    if policy == "aligned":
        placed = running_totals(members, ["phase", "cluster_no", "pos"], "byte_len", scope="phase")
        return placed.withColumn("region_no", F.floor(F.col("start") / F.lit(cap))).drop("row_no", "start")
    if buckets is None:
        buckets = max(1, ceil((members.agg(F.sum("byte_len")).first()[0] or 0) / (BUCKET_REGIONS * cap)))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["cluster_no", "pos"])
        region, held, out = 0, 0, []
        for n in pdf.byte_len:
            if held and held + n > cap:
                region, held = region + 1, 0
            held += n
            out.append(region)
        return pd.DataFrame({"pos": pdf.pos.to_numpy(), "bucket": pdf.bucket.to_numpy(), "inside": out})

    # a cluster of more than a bucket's bytes is cut: its chunks meet in the order of their places
    stretch = F.floor(F.sum("byte_len").over(Window.partitionBy("phase", "cluster_no").orderBy("pos")) / F.lit(BUCKET_REGIONS * cap))
    keyed = members.withColumn("stretch", stretch).withColumn("bucket", F.pmod(F.xxhash64("cluster_no", "stretch"), F.lit(buckets)).cast("int"))
    inside = keyed.select("phase", "bucket", "cluster_no", "pos", "byte_len").groupBy("phase", "bucket").applyInPandas(run, "pos bigint, bucket int, inside int")
    return members.join(inside.select("pos", (F.col("bucket").cast("long") * (1 << 20) + F.col("inside")).alias("region_no")), "pos")


def encode_regions(containers: DataFrame, placed: DataFrame, codec: Codec = Codec("gzip"), workers: int | None = None) -> DataFrame:  # noqa: B008
    """placed(pos, phase, region_no, cluster_no) -> one row per region: raw and compressed bytes, the blob, and the directory of its chunks. workers: so many
    tasks of the codec at once at most."""
    return _encoded(placed_chunks(containers, placed), codec, workers)


def placed_chunks(containers: DataFrame, placed: DataFrame) -> DataFrame:
    """The bytes of chunks with their places in regions."""
    return containers.select("pos", "fp", "payload").join(placed.select("pos", "phase", "region_no", "cluster_no"), "pos")


def _encoded(rows: DataFrame, codec: Codec, workers: int | None) -> DataFrame:
    """rows(pos, fp, payload, phase, region_no, cluster_no) -> regions; their bytes are shuffled once."""
    return rows.groupBy("phase", "region_no").applyInArrow(_region(codec), _REGIONS) if workers is None else encode_gathered(gather_regions(rows), codec, workers)


def gather_regions(rows: DataFrame) -> DataFrame:
    """rows(pos, fp, payload, phase, region_no, cluster_no) -> a stage table of regions as they are before a codec, made by as many tasks as there are."""
    return stage(rows.groupBy("phase", "region_no").applyInArrow(_region(Codec("none")), _REGIONS), "gathered")


def encode_gathered(gathered: DataFrame, codec: Codec, workers: int) -> DataFrame:
    """Gathered regions through the codec by so many tasks at once at most. A task sorts nothing and holds a batch of regions at a time (read it within
    setting(FEW_REGIONS))."""

    def run(batches):
        for b in batches:
            for i in range(b.num_rows):
                one = b.slice(i, 1)
                blob = codec.encode(one.column("blob")[0].as_py())
                new = {"codec": pa.array([codec.name]), "comp_len": pa.array([len(blob)], pa.int64()), "blob": pa.array([blob], pa.binary())}
                yield pa.RecordBatch.from_arrays([new.get(c, one.column(c)) for c in b.schema.names], b.schema.names)

    return gathered.repartition(workers, "phase", "region_no").mapInArrow(run, _REGIONS)


def _region(codec: Codec):
    """The chunks of a region, in order, as one row."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by([("cluster_no", "ascending"), ("pos", "ascending")])
        body = table.column("payload").to_pylist()
        raw = b"".join(body)
        blob = codec.encode(raw)
        size = np.array([len(x) for x in body], np.int64)
        there = [{"fp": f, "off": int(o), "len": int(n)} for f, o, n in zip(table.column("fp").to_pylist(), np.cumsum(size) - size, size, strict=True)]
        kind = pa.list_(pa.struct([("fp", pa.string()), ("off", pa.int32()), ("len", pa.int32())]))
        return pa.table({"phase": table.column("phase").slice(0, 1), "region_no": table.column("region_no").slice(0, 1), "codec": [codec.name], "raw_len": pa.array([len(raw)], pa.int64()), "comp_len": pa.array([len(blob)], pa.int64()), "blob": pa.array([blob], pa.binary()), "directory": pa.array([there], kind)})

    return run


def decode_regions(regions: DataFrame, wanted: DataFrame | None = None) -> DataFrame:
    """regions -> (region_id, fp, payload) of every chunk, or of the chunks of wanted(region_id, fp); payload is null where the region cannot be decoded.

    A region is decoded once, in the task that reads it; regions that nothing wants are not.
    """
    keyed = regions.withColumn("region_id", region_key(F.col("phase"), F.col("region_no")))
    if wanted is not None:
        asked = wanted.groupBy("region_id").agg(F.collect_set("fp").alias("asked"))
        keyed = keyed.join(asked, "region_id").withColumn("directory", F.filter("directory", lambda d: F.array_contains("asked", d.fp)))

    def run(batches):
        for b in batches:
            number, fp, body = [], [], []
            for i, there in enumerate(b.column(3).to_pylist()):
                try:
                    raw = Codec(b.column(1)[i].as_py()).decode(b.column(2)[i].as_py())
                except (zlib.error, lzma.LZMAError, OSError, ValueError, EOFError):
                    raw = None
                number += [b.column(0)[i].as_py()] * len(there)
                fp += [d["fp"] for d in there]
                body += [None if raw is None else raw[d["off"] : d["off"] + d["len"]] for d in there]
            yield pa.RecordBatch.from_arrays([pa.array(number, pa.int64()), pa.array(fp, pa.string()), pa.array(body, pa.binary())], ["region_id", "fp", "payload"])

    return keyed.select("region_id", "codec", "blob", "directory").mapInArrow(run, "region_id bigint, fp string, payload binary")


def source_order(store: Store, *more: str) -> DataFrame:
    """Every chunk in the region where it is, and more columns of its container."""
    return store.containers.select("pos", F.lit(0).alias("phase"), F.col("region_id").alias("region_no"), F.col("pos").alias("cluster_no"), *more)


def copy_tier(store: Store, codec: Codec = Codec("gzip"), workers: int | None = None) -> DataFrame:  # noqa: B008
    """The plain way: regions as they are, recompressed in the same order. Containers know their regions, so their bytes meet no join."""
    return _encoded(source_order(store, "fp", "payload"), codec, workers)


@dataclass
class Migration:
    members: DataFrame
    placed: DataFrame
    regions: DataFrame
    index: DataFrame


def migrate(store: Store, cfg: Config = ARCHIVE, phases: tuple[int, ...] = (1, 2, 3), cap: int = REGION_BYTES, fpp: float | None = None, codec: Codec = Codec("gzip"), policy: str = "aligned", workers: int | None = None) -> Migration:  # noqa: B008
    """Clusters, phases, regions, codec, index. Phases that are not asked for are copied in order of arrival.

    With fpp, each phase reads the payload of containers only that hold a chunk which passes a filter of its slots; an exact join then drops what passed
    by chance. Without, one join reads everything once. Only the index changes: files keep their fingerprints.
    """
    members, placed = layout_regions(store, cfg, phases, cap, policy)
    if fpp is None:
        regions = encode_regions(store.containers, placed, codec, workers)
    else:
        regions = None
        for p in (*phases, PHASES + 1):
            read = phase_containers(store, members.where(F.col("phase") == p), cfg.n_slots, fpp) if p <= PHASES else None
            there = store.containers if read is None else store.containers.join(read, "container_id", "left_semi")
            part = encode_regions(there, placed.where(F.col("phase") == p), codec, workers)
            regions = part if regions is None else regions.union(part)
    return Migration(members, placed, stage(regions, "regions"), reindex(store.index, placed))


def layout_regions(store: Store, cfg: Config = ARCHIVE, phases: tuple[int, ...] = (1, 2, 3), cap: int = REGION_BYTES, policy: str = "aligned") -> tuple[DataFrame, DataFrame]:
    """The metadata of a migration, as stage tables: members with their clusters and phases, and the same placed in regions."""
    members = stage(assign_phase(clusters_of(scan_meta(store), cfg)), "members")
    moved = members.where(F.col("phase").isin(list(phases)))
    rest = members.where(~F.col("phase").isin(list(phases))).withColumns({"cluster_no": F.col("pos"), "phase": F.lit(PHASES + 1)})
    return members, stage(pack_regions(moved.union(rest.select(members.columns)), cap, policy), "placed")


def phase_containers(store: Store, members: DataFrame, n_slots: int, fpp: float) -> DataFrame:
    """(container_id) of the containers whose payload a phase reads: metadata alone is scanned, a filter for each slot."""
    filters = [bloom_build(members.select(F.get("sf", F.lit(s)).alias("v")).distinct(), fpp) for s in range(n_slots)]
    passed = bloom_might_contain(scan_meta(store).select("container_id", "sf"), filters)
    return stage(passed.select("container_id").distinct(), "passed")


def reindex(index: DataFrame, placed: DataFrame) -> DataFrame:
    """A new version of the fingerprint index: moved chunks point to the archive."""
    there = placed.select("fp", region_key(F.col("phase"), F.col("region_no")).alias("new_region"))
    return index.join(there, "fp", "left").select("fp", F.when(F.col("new_region").isNotNull(), "archive").otherwise(F.col("tier")).alias("tier"), F.when(F.col("new_region").isNotNull(), F.col("version") + 1).otherwise(F.col("version")).alias("version"), F.coalesce("new_region", "region_id").alias("region_id"))


def read_back(store: Store, regions: DataFrame | None = None, index: DataFrame | None = None, files: DataFrame | None = None) -> DataFrame:
    """(file_id, generation, piece, n_bytes, sha256) of files, rebuilt by fingerprint: from the regions that the index names, or, without
    regions, from the active tier. A piece is the chunks of PIECE numbers of a file, so a long file is many pieces."""
    wanted = store.file_chunks if files is None else store.file_chunks.join(files, ["file_id", "generation"], "left_semi")
    if regions is None:
        chunks = store.containers.select("fp", "payload")
    else:
        asked = index.join(wanted.select("fp").distinct(), "fp", "left_semi").select("region_id", "fp")
        chunks = decode_regions(regions, asked).select("fp", "payload")
    rows = wanted.withColumn("piece", F.floor(F.col("seq") / PIECE)).join(chunks, "fp")

    def run(table: pa.Table) -> pa.Table:
        body = b"".join(table.sort_by("seq").column("payload").to_pylist())
        one = {c: table.column(c).slice(0, 1) for c in ("file_id", "generation", "piece")}
        return pa.table(one | {"n_bytes": pa.array([len(body)], pa.int64()), "sha256": [hashlib.sha256(body).hexdigest()]})

    return rows.groupBy("file_id", "generation", "piece").applyInArrow(run, "file_id string, generation int, piece bigint, n_bytes bigint, sha256 string")


def readback_cost(file_chunks: DataFrame, index: DataFrame, region_bytes: DataFrame, cache_regions: int = 64, reads_per_s: float = 134.0, mb_per_s: float = 108.0) -> DataFrame:
    """Per file: regions that its chunks touch, fetches with a cache of so many regions, seeks, bytes fetched, modelled seconds.

    Regions lie in the order of their numbers, so a fetch of the region after the last fetched one costs no seek.
    """
    rows = file_chunks.join(index.select("fp", "region_id"), "fp").join(region_bytes, "region_id")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("seq")
        cache: dict[int, None] = {}
        fetches = seeks = size = 0
        last = -2
        for r, n in zip(pdf.region_id, pdf.region_len, strict=True):
            if r in cache:
                del cache[r]
            else:
                fetches, seeks, size, last = fetches + 1, seeks + (r != last + 1), size + int(n), r
                if len(cache) >= cache_regions:
                    del cache[next(iter(cache))]
            cache[r] = None
        return pd.DataFrame({"file_id": pdf.file_id[:1], "generation": pdf.generation[:1], "regions": [pdf.region_id.nunique()], "fetches": [fetches], "seeks": [seeks], "bytes": [size], "seconds": [seeks / reads_per_s + size / 2**20 / mb_per_s]})

    return rows.groupBy("file_id", "generation").applyInPandas(run, "file_id string, generation int, regions bigint, fetches bigint, seeks bigint, bytes bigint, seconds double")


def region_lengths(regions: DataFrame) -> DataFrame:
    """Compressed length by the region's number in the index."""
    return regions.select(region_key(F.col("phase"), F.col("region_no")).alias("region_id"), F.col("comp_len").alias("region_len"))


def scrub(store: Store) -> DataFrame:
    """Chunks whose bytes no longer have their fingerprint."""
    return store.containers.withColumn("now", F.sha2("payload", 256)).where("now <> fp").select("fp", "now")


def scrub_regions(regions: DataFrame) -> DataFrame:
    """(region_id, fp, now) of chunks that their region no longer gives back: now is the hash of what comes out, null if nothing does."""
    return decode_regions(regions).select("region_id", "fp", F.sha2("payload", 256).alias("now")).where(~F.col("fp").eqNullSafe(F.col("now")))


def collect_garbage(store: Store, live_files: DataFrame) -> DataFrame:
    """Fingerprints that no live file holds."""
    live = store.file_chunks.join(live_files, ["file_id", "generation"], "left_semi").select("fp")
    return store.index.join(live, "fp", "left_anti").select("fp")


def wire_saving(raw_bytes: int, plain_bytes: int, regrouped_bytes: int, mb_s_link: float, mb_s_regroup: float) -> dict[str, float]:
    """Seconds to send an object plain, compressed and regrouped, with the time to regroup it."""
    mb = 2**20
    return {"raw": raw_bytes / mb / mb_s_link, "plain": plain_bytes / mb / mb_s_link, "regrouped": regrouped_bytes / mb / mb_s_link + raw_bytes / mb / mb_s_regroup}
