"""MinHash near-dedup (3): one-permutation hashing, optimal densification, banded buckets, star-shaped candidates.

1. One pass makes each document's set of word shingles, hashes it once and keeps the least hash of each of BANDS x ROWS bins. An
   empty bin borrows from the first full bin in an order drawn for that bin, the same for all documents. ROWS bins make a band
   key. Two sets of similarity s share a band with probability 1 - (1 - s^ROWS)^BANDS: over 0.99999 at s = 0.8.
2. Documents with equal sets become one node (the least doc_id), so a group of copies is one node.
3. In each bucket, every node is paired with the bucket's least node only: a star. Pairs are confirmed on the full sets.
4. A star can miss a link between two of its leaves. So buckets whose nodes lie in different components afterwards are taken up
   again. In one of at most FEW nodes, the nodes outside its largest component are paired with those of other components. Larger ones
   are joined into units by their largest component: in blocks of UNIT nodes, an inverted index of the full sets compares the nodes
   outside it with the whole unit, and only links leave a task. No pair is dropped for a group's size.
5. Components of the confirmed links.

Cases: null or empty text, or white space only, has an empty set, links with nothing and stays; a text of fewer words than a shingle is
one shingle; rows with equal doc_id are nodes of their own unless their sets are equal; empty tables give empty results.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.llm.textkit import LOWER, Words, mix64, shingles, slices, utf8
from regroup.operators.components import connected_components
from regroup.operators.positions import running_totals
from regroup.plans.staging import narrow_side, stage

BANDS, ROWS = 40, 6
SIMILARITY_PERCENT = 80
#: Nodes of a bucket that is compared pair by pair, and nodes of a block of a larger unit.
FEW, UNIT = 32, 3000
#: Document ids (8 bytes) that a broadcast may hold.
BROADCAST_ROWS = 1 << 20


def _borrow_order(bins: int) -> np.ndarray:
    """For each bin, the order in which it tries the others."""
    rng = np.random.Generator(np.random.PCG64(41))
    return np.argsort(rng.random((bins, bins)), axis=1).astype(np.int64)


def set_bounds(hashes: np.ndarray, per_doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sort and make distinct the hashes of each document; returns the hashes and the sizes."""
    out, sizes, at = [], np.zeros(len(per_doc), np.int64), 0
    for i, n in enumerate(per_doc):
        if n:
            own = np.unique(hashes[at : at + n])
            out.append(own)
            sizes[i] = len(own)
            at += n
    return (np.concatenate(out) if out else np.zeros(0, np.uint64)), sizes


def signatures(hashes: np.ndarray, sizes: np.ndarray, bins: int) -> np.ndarray:
    """One-permutation minima of each document (which needs one hash at least), every bin filled by densification."""
    doc = np.repeat(np.arange(len(sizes)), sizes)
    cell = doc * bins + (((hashes >> np.uint64(32)) * np.uint64(bins)) >> np.uint64(32)).astype(np.int64)
    first = np.ones(len(cell), bool)
    first[1:] = cell[1:] != cell[:-1]
    at = np.flatnonzero(first)
    sig = np.zeros(len(sizes) * bins, np.uint64)
    full = np.zeros(len(sizes) * bins, bool)
    sig[cell[at]], full[cell[at]] = hashes[at], True
    order = _borrow_order(bins)
    empty = np.flatnonzero(~full)
    base, own = empty // bins * bins, empty % bins
    for turn in range(bins):
        if not len(empty):
            break
        lender = base + order[own, turn]
        good = full[lender]
        sig[empty[good]] = sig[lender[good]]
        empty, base, own = empty[~good], base[~good], own[~good]
    return sig.reshape(len(sizes), bins)


def band_keys(sig: np.ndarray, bands: int, rows: int) -> np.ndarray:
    keys = np.empty((len(sig), bands), np.uint64)
    for b in range(bands):
        h = np.full(len(sig), b + 1, np.uint64)
        for r in range(rows):
            h = mix64(h * np.uint64(0x9FB21C651E98DF25) + sig[:, b * rows + r])
        keys[:, b] = h
    return keys


def _sets(batch: pa.RecordBatch, words: int) -> tuple[np.ndarray, np.ndarray]:
    raw, off = utf8(batch.column(1))
    return set_bounds(*shingles(Words(LOWER[raw], off), words))


def sketches(docs: DataFrame, doc_id: str, text: str, words: int, bands: int, rows: int) -> DataFrame:
    """(doc_id, n_shingles, set_hash, keys); set_hash and keys are null for an empty set."""

    def make(batches):
        for whole in batches:
            for batch in slices(whole):
                hashes, sizes = _sets(batch, words)
                some = sizes > 0
                keys = band_keys(signatures(hashes, sizes[some], bands * rows), bands, rows)
                ends = np.cumsum(sizes)
                mark = [hashlib.blake2b(hashes[e - n : e].tobytes(), digest_size=16).digest() if n else None for e, n in zip(ends, sizes, strict=True)]
                offsets = np.concatenate(([0], np.cumsum(some * bands))).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys.ravel().view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes), pa.array(mark, pa.binary()), lists], ["doc_id", "n_shingles", "set_hash", "keys"])

    own = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return own.mapInArrow(make, "doc_id long, n_shingles long, set_hash binary, keys array<long>")


def full_sets(docs: DataFrame, words: int) -> DataFrame:
    """docs(doc_id, text) -> (node, items array<long>)."""

    def make(batches):
        for whole in batches:
            for batch in slices(whole):
                hashes, sizes = _sets(batch, words)
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(sizes))).astype(np.int32)), pa.array(hashes.view(np.int64)))
                yield pa.RecordBatch.from_arrays([batch.column(0), lists], ["node", "items"])

    return docs.mapInArrow(make, "node long, items array<long>")


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """pairs(a, b) that are similar enough on their full sets."""
    left = sets.select(F.col("node").alias("a"), F.col("items").alias("x"))
    right = sets.select(F.col("node").alias("b"), F.col("items").alias("y"))
    both = pairs.join(left, "a").join(right, "b")
    inter = F.size(F.array_intersect("x", "y"))
    union = F.size("x") + F.size("y") - inter
    return both.where(inter * 100 >= union * percent).select("a", "b")


def block_links(nodes: np.ndarray, components: np.ndarray, sets: list[np.ndarray], asks: np.ndarray, percent: int) -> tuple[list[int], list[int]]:
    """Links between the nodes that ask and any node of another component: one for each component that a node links to."""
    sizes = np.array([len(x) for x in sets], np.int64)
    owner = np.repeat(np.arange(len(sets)), sizes)
    items = np.concatenate(sets) if sets else np.zeros(0, np.int64)
    order = np.argsort(items, kind="stable")
    known, first = np.unique(items[order], return_index=True)
    bounds, posting = np.append(first, len(items)), owner[order]
    a: list[int] = []
    b: list[int] = []
    for i in np.flatnonzero(asks):
        at = np.searchsorted(known, sets[i])
        lo, many = bounds[at], bounds[at + 1] - bounds[at]
        spots = np.repeat(lo - np.concatenate(([0], np.cumsum(many)[:-1])), many) + np.arange(many.sum())
        inter = np.bincount(posting[spots], minlength=len(sets))
        union = sizes + sizes[i] - inter
        hit = np.flatnonzero((inter * 100 >= union * percent) & (components != components[i]))
        if len(hit):
            _, one = np.unique(components[hit], return_index=True)
            a += [int(nodes[i])] * len(one)
            b += nodes[hit[one]].tolist()
    return a, b


def _unit_links(asked: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """asked(unit, node, component, asks) -> confirmed links(a, b). Blocks of members meet blocks of those that ask."""
    sizes = asked.groupBy("unit").agg(F.ceil(F.count("*") / UNIT).cast("int").alias("blocks"), F.ceil(F.sum(F.col("asks").cast("int")) / UNIT).cast("int").alias("ask_blocks"))
    rows = asked.join(sizes, "unit").join(sets, "node")
    spread = F.xxhash64(F.lit("unit"), "node")
    members = rows.select("*", F.pmod(spread, F.col("blocks")).alias("m"), F.explode(F.sequence(F.lit(0), F.col("ask_blocks") - 1)).alias("q")).withColumn("asks", F.lit(False))
    asking = rows.where("asks").select("*", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("m"), F.pmod(spread, F.col("ask_blocks")).alias("q"))
    both = members.select("unit", "m", "q", "node", "component", "items", "asks").union(asking.select("unit", "m", "q", "node", "component", "items", "asks"))

    def solve(table: pa.Table) -> pa.Table:
        lists = table.column("items").combine_chunks()
        off, flat = lists.offsets.to_numpy(), lists.values.to_numpy()
        own = [flat[lo:hi] for lo, hi in zip(off, off[1:], strict=False)]
        a, b = block_links(table.column("node").to_numpy(), table.column("component").to_numpy(), own, table.column("asks").to_numpy(zero_copy_only=False), percent)
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return both.groupBy("unit", "m", "q").applyInArrow(solve, "a long, b long")


def _possible(n: str, m: str, percent: int):
    """The smaller set is large enough for the pair to be similar."""
    return F.least(n, m) * 100 >= F.greatest(n, m) * percent


def similar_components(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = 5, percent: int = SIMILARITY_PERCENT, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept."""
    own = stage(sketches(docs, doc_id, text, words, bands, rows), "sketches")
    nodes = stage(own.where("set_hash is not null").groupBy("set_hash").agg(F.min("doc_id").alias("node")), "nodes")
    narrow = own.select("doc_id", "n_shingles", "set_hash").join(nodes, "set_hash", "left")
    leaders = own.where("set_hash is not null").join(nodes, (own.doc_id == nodes.node) & (own.set_hash == nodes.set_hash), "left_semi")
    banded = leaders.select(F.col("doc_id").alias("node"), F.col("n_shingles").cast("int").alias("n"), F.explode("keys").alias("key"))
    buckets = banded.groupBy("key").agg(F.min(F.struct("node", "n")).alias("c"), F.max("node").alias("top")).where("c.node < top")
    members = stage(banded.join(buckets, "key").select("key", "node", "n", F.col("c.node").alias("centre"), F.col("c.n").alias("m")), "members")
    wanted = stage(members.select("node").distinct(), "wanted")
    texts = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    sets = stage(full_sets(texts.join(narrow_side(wanted, BROADCAST_ROWS), texts.doc_id == wanted.node, "left_semi"), words), "sets")
    stars = members.where("node <> centre").where(_possible("n", "m", percent)).select(F.col("centre").alias("a"), F.col("node").alias("b")).distinct()
    links = stage(_confirmed(stars, sets, percent), "links")
    found = connected_components(links)
    labelled = stage(members.select("key", "node", "n").join(found, "node", "left").withColumn("component", F.coalesce("component", "node")), "labelled")
    parts = labelled.groupBy("key", "component").agg(F.count("*").alias("k")).groupBy("key").agg(F.sum("k").alias("all"), F.max(F.struct("k", "component")).alias("main"), F.count("*").alias("parts")).where("parts > 1")
    rest = stage(labelled.join(parts.select("key", "all", F.col("main.component").alias("main")), "key"), "rest")
    small = rest.where(F.col("all") <= FEW)
    outer = small.where("component <> main").select("key", F.col("node").alias("x"), F.col("n").alias("nx"), F.col("component").alias("cx"))
    pairs = outer.join(small.select("key", F.col("node").alias("y"), F.col("n").alias("ny"), F.col("component").alias("cy")), "key").where("cx <> cy").where(_possible("nx", "ny", percent))
    more = _confirmed(pairs.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), sets, percent)
    large = rest.where(F.col("all") > FEW)
    if not large.isEmpty():
        asked = large.groupBy(F.col("main").alias("unit"), "node", "component").agg(F.max(F.col("component") != F.col("main")).alias("asks"))
        more = more.union(_unit_links(stage(asked, "asked"), sets, percent))
    more = stage(more, "more")
    if not more.isEmpty():
        found = connected_components(links.union(more))
    named = narrow.join(found.withColumnRenamed("node", "linked"), F.col("node") == F.col("linked"), "left")
    component = F.coalesce("component", "node", "doc_id")
    return named.select("doc_id", "n_shingles", component.alias("component_id"), component.eqNullSafe(F.col("doc_id")).alias("kept"))


def numbered(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """(__id, __sha, __no): a number for each pair of doc_id and text, in order of doc_id with null last."""
    pairs = docs.select(F.col(doc_id).cast("long").alias("__id"), F.sha2(F.coalesce(F.col(text), F.lit("")).cast("binary"), 256).alias("__sha")).distinct()
    order = pairs.withColumns({"__null": F.col("__id").isNull(), "__one": F.lit(1).cast("long")})
    return stage(running_totals(order, ["__null", "__id", "__sha"], "__one").select("__id", "__sha", F.col("row_no").cast("long").alias("__no")), "numbers")


def near_dedup(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", words: int = 5, percent: int = SIMILARITY_PERCENT) -> DataFrame:
    """docs without the rows that are near copies of a row with a smaller doc_id (or of one linked to it); null is the largest. Where ids are null or
    repeat, rows are told apart by doc_id and text, so a verdict is on one text; rows alike in both are one."""
    known = docs.agg(F.count("*").alias("n"), F.countDistinct(F.col(doc_id).cast("long")).alias("ids")).first()
    if known.n == known.ids:
        verdict = stage(similar_components(docs, doc_id, text, words, percent).where("not kept").select("doc_id").distinct(), "dropped")
        return docs.join(narrow_side(verdict, BROADCAST_ROWS), docs[doc_id] == verdict["doc_id"], "left_anti")
    numbers = numbered(docs, doc_id, text)
    sha = F.sha2(F.coalesce(F.col(text), F.lit("")).cast("binary"), 256)
    one = docs.select(F.col(doc_id).cast("long").alias("__doc"), F.col(text).alias("__text"), sha.alias("__own"))
    one = one.join(numbers, one["__doc"].eqNullSafe(numbers["__id"]) & (one["__own"] == numbers["__sha"]))
    one = stage(one.groupBy("__no").agg(F.first("__text").alias("__text")), "texts")
    dropped = stage(similar_components(one, "__no", "__text", words, percent).where("not kept").select(F.col("doc_id").alias("__gone")), "dropped")
    verdict = narrow_side(stage(numbers.join(dropped, numbers["__no"] == dropped["__gone"], "left_semi").select("__id", "__sha"), "verdict"), BROADCAST_ROWS >> 3)
    marked = docs.withColumn("__own", sha)
    return marked.join(verdict, marked[doc_id].eqNullSafe(verdict["__id"]) & (marked["__own"] == verdict["__sha"]), "left_anti").drop("__own")
