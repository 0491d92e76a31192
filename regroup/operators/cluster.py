"""Clusters of chunks that share a super-feature in the same slot. Input: rows (scope, pos, sf array) of distinct chunks."""

from __future__ import annotations

import itertools
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.operators.components import connected_components
from regroup.plans.staging import stage

#: Index rows of undecided chunks that one task may finish (28 bytes each).
FINISH_ROWS = 200_000


def sf_index(chunks: DataFrame, n_slots: int | None = None) -> DataFrame:
    """(scope, pos, slot, sf): one narrow row per slot."""
    sf = F.slice("sf", 1, n_slots) if n_slots else F.col("sf")
    return chunks.select("scope", "pos", F.posexplode(sf).alias("slot", "sf")).withColumn("slot", F.col("slot").cast("int") + 1)


def greedy_loop(rows: list[tuple[int, list]]) -> list[tuple[int, int, int | None]]:
    """The rule itself, one chunk after another: (pos, leader, slot of the match or None)."""
    tables: list[dict] = []
    out = []
    for pos, sf in rows:
        while len(tables) < len(sf):
            tables.append({})
        hit = next(((k, tables[k][v]) for k, v in enumerate(sf) if v in tables[k]), None)
        if hit is None:
            for k, v in enumerate(sf):
                tables[k][v] = pos
            out.append((pos, pos, None))
        else:
            out.append((pos, hit[1], hit[0] + 1))
    return out


def cluster_greedy_seq(chunks: DataFrame, n_slots: int | None = None) -> DataFrame:
    """The rule in one task per scope: for small scopes, and the reference of the parallel form."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("pos")
        out = greedy_loop([(int(p), list(s)[:n_slots]) for p, s in zip(pdf.pos, pdf.sf, strict=True)])
        return pd.DataFrame({"scope": pdf.scope.to_numpy(), "pos": [o[0] for o in out], "leader": [o[1] for o in out], "via_slot": pd.array([o[2] for o in out], "Int32")})

    return chunks.select("scope", "pos", "sf").groupBy("scope").applyInPandas(run, "scope string, pos long, leader long, via_slot int")


def greedy_leaders(index: DataFrame, finish_rows: int = FINISH_ROWS) -> DataFrame:
    """(scope, pos) of the leaders: the lexicographically first maximal independent set of the graph of shared slots, found in rounds.

    A chunk that is first in all its groups leads; all others of a group that a leader heads follow. Decided chunks leave, and the rest go on. When few
    index rows are left, one task applies the sequential rule to them: an undecided chunk shares nothing with a decided leader.
    """
    if 0 < index.count() <= finish_rows:
        return _finish(index)
    spans = index.groupBy("scope", "slot", "sf").agg(F.min("pos").alias("lo"), F.max("pos").alias("hi")).where("lo < hi").select("scope", "slot", "sf")
    shared = stage(index.join(spans, ["scope", "slot", "sf"], "left_semi"), "shared")
    alone = index.select("scope", "pos").distinct().join(shared.select("scope", "pos").distinct(), ["scope", "pos"], "left_anti")
    found, active = alone, shared
    while True:
        left = active.count()
        if not left:
            break
        if left <= finish_rows:
            found = found.union(_finish(active))
            break
        least = active.groupBy("scope", "slot", "sf").agg(F.min("pos").alias("lo"))
        marked = active.join(least, ["scope", "slot", "sf"])
        verdict = marked.groupBy("scope", "pos").agg(F.min(F.col("lo") == F.col("pos")).alias("leads"))
        leaders = stage(verdict.where("leads").select("scope", "pos"), "leaders")
        found = found.union(leaders)
        headed = active.join(leaders, ["scope", "pos"], "left_semi").select("scope", "slot", "sf").distinct()
        decided = active.join(headed, ["scope", "slot", "sf"], "left_semi").select("scope", "pos").distinct()
        active = stage(active.join(decided, ["scope", "pos"], "left_anti"), "active")
    return found


def _finish(active: DataFrame) -> DataFrame:
    """The sequential rule over few index rows, in one task."""

    def run(frames):
        pdf = pd.concat([pd.DataFrame({"scope": [], "pos": [], "slot": [], "sf": []}, dtype=object), *frames], ignore_index=True).sort_values(["scope", "pos", "slot"])
        held: dict[tuple, set] = {}
        found = []
        for key, rows in itertools.groupby(zip(pdf.scope.tolist(), pdf.pos.tolist(), pdf.slot.tolist(), pdf.sf.tolist(), strict=True), key=lambda r: r[:2]):
            own, slots = held.setdefault(key[0], set()), [r[2:] for r in rows]
            if own.isdisjoint(slots):
                own.update(slots)
                found.append(key)
        yield pd.DataFrame({"scope": [k[0] for k in found], "pos": np.array([k[1] for k in found], np.int64)})

    return active.coalesce(1).mapInPandas(run, "scope string, pos long")


def _pick(chunks: DataFrame, index: DataFrame, leaders: DataFrame, pick) -> DataFrame:
    """Attach followers to leaders before them; a slot value has one leader at most, so nothing fans out."""
    heads = index.join(leaders, ["scope", "pos"], "left_semi").select("scope", "slot", "sf", F.col("pos").alias("leader"))
    own = index.join(leaders, ["scope", "pos"], "left_anti")
    matches = own.join(heads, ["scope", "slot", "sf"]).where("leader < pos")
    followers = pick(matches).select("scope", "pos", "leader", "via_slot")
    return leaders.select("scope", "pos", F.col("pos").alias("leader"), F.lit(None).cast("int").alias("via_slot")).union(followers)


def cluster_greedy(chunks: DataFrame, n_slots: int | None = None, finish_rows: int = FINISH_ROWS) -> DataFrame:
    """First match in source order: (scope, pos, leader, via_slot), the same as the sequential rule."""
    index = stage(sf_index(chunks, n_slots), "index")
    leaders = stage(greedy_leaders(index, finish_rows), "leaders")
    return _pick(chunks, index, leaders, lambda m: m.groupBy("scope", "pos").agg(F.min_by("leader", "slot").alias("leader"), F.min("slot").alias("via_slot")))


def cluster_best_match(chunks: DataFrame, n_slots: int | None = None, min_common: int = 1, finish_rows: int = FINISH_ROWS) -> DataFrame:
    """The same leaders, but a follower joins the earlier leader with which it shares most slots (ties: the earliest). via_slot: shared slots."""
    index = stage(sf_index(chunks, n_slots), "index")
    leaders = stage(greedy_leaders(index, finish_rows), "leaders")

    def best(matches: DataFrame) -> DataFrame:
        per = matches.groupBy("scope", "pos", "leader").agg(F.count("*").cast("int").alias("common")).where(F.col("common") >= min_common)
        return per.groupBy("scope", "pos").agg(F.max(F.struct("common", (-F.col("leader")).alias("l"))).alias("b")).select("scope", "pos", (-F.col("b.l")).alias("leader"), F.col("b.common").alias("via_slot"))

    return _pick(chunks, index, leaders, best)


def cluster_sorted(chunks: DataFrame, n_slots: int = 4, join_existing: bool = False) -> DataFrame:
    """Slot by slot, chunks without a cluster that share a value form one, led by the first; singletons lead themselves.

    join_existing: a chunk may also join a cluster of an earlier slot through this slot's value; where it stands before the cluster's leader, it leads from then on.
    """
    rows, done = stage(chunks.select("scope", "pos", "sf"), "open"), None
    open_ = rows
    for k in range(n_slots):
        value = F.get("sf", F.lit(k))
        keyed = open_.withColumn("value", value)
        if join_existing and done is not None:
            old = rows.join(done, ["scope", "pos"]).select("scope", "leader", F.get("sf", F.lit(k)).alias("value")).groupBy("scope", "value").agg(F.min("leader").alias("leader"))
            joined = stage(keyed.join(old, ["scope", "value"]).select("scope", "pos", "leader", F.lit(k + 1).alias("via_slot")), "joined")
            firsts = joined.groupBy("scope", "leader").agg(F.min("pos").alias("first"))
            done = stage(done.union(joined).join(firsts, ["scope", "leader"], "left").select("scope", "pos", F.least("leader", "first").alias("leader"), "via_slot"), "done")
            keyed = keyed.join(joined, ["scope", "pos"], "left_anti")
        groups = keyed.groupBy("scope", "value").agg(F.min("pos").alias("leader"), F.count("*").alias("k")).where("k > 1")
        formed = keyed.join(groups, ["scope", "value"]).select("scope", "pos", "leader", F.lit(k + 1).alias("via_slot"))
        done = stage(formed if done is None else done.union(formed), "done")
        open_ = stage(open_.join(done, ["scope", "pos"], "left_anti"), "open")
    found = done.select("scope", "pos", "leader", F.when(F.col("pos") != F.col("leader"), F.col("via_slot")).alias("via_slot"))
    return found.union(open_.select("scope", "pos", F.col("pos").alias("leader"), F.lit(None).cast("int")))


def agreeing_places(n: int, threshold: int) -> list[tuple[int, ...]]:
    """Pairs of places of which every threshold of n places holds one, as few as there can be: places dealt to threshold - 1 groups, and all pairs inside a
    group. For a threshold of 1, the places themselves."""
    if threshold < 2:
        return [(i,) for i in range(n)]
    return [p for g in range(threshold - 1) for p in itertools.combinations(range(g, n, threshold - 1), 2)]


def all_feature_matches(chunks: DataFrame, threshold: int) -> DataFrame:
    """Pairs (scope, a, b, common) that agree in at least threshold features: ground truth for small inputs only.

    Chunks meet by the values of two places at a time (agreeing_places), which few share, instead of by each single one; all features are compared then, and
    a pair that meets more than once counts where it meets first.
    """
    n = chunks.agg(F.max(F.size("features"))).first()[0] or 0
    keys = agreeing_places(n, threshold)
    if not keys:
        return chunks.select("scope", F.col("pos").alias("a"), F.col("pos").alias("b"), F.lit(0).cast("long").alias("common")).limit(0)
    at = lambda i: F.get("features", F.lit(i))
    values = F.array(*[F.array(*[at(i) for i in key]) for key in keys])
    rows = chunks.select("scope", "pos", "features", F.posexplode(values).alias("key", "value")).where(~F.exists("value", F.isnull))
    groups = rows.groupBy("scope", "key", "value").agg(F.count("*").alias("n")).where("n > 1").select("scope", "key", "value")
    rows = stage(rows.join(groups, ["scope", "key", "value"], "left_semi"), "meeting")
    x, y = rows.alias("x"), rows.alias("y")
    met = x.join(y, (F.col("x.scope") == F.col("y.scope")) & (F.col("x.key") == F.col("y.key")) & (F.col("x.value") == F.col("y.value")) & (F.col("x.pos") < F.col("y.pos")))
    same = F.zip_with("x.features", "y.features", lambda p, q: F.coalesce(p == q, F.lit(False)))
    told = met.select(F.col("x.scope").alias("scope"), F.col("x.pos").alias("a"), F.col("y.pos").alias("b"), F.col("x.key").alias("key"), same.alias("same"))
    first = F.coalesce(*[F.when(reduce(lambda p, q: p & q, [F.get("same", F.lit(i)) for i in key]), F.lit(k)) for k, key in enumerate(keys)])
    return told.where(F.col("key") == first).select("scope", "a", "b", F.size(F.filter("same", lambda v: v)).cast("long").alias("common")).where(F.col("common") >= threshold)


def cluster_all_features(chunks: DataFrame, threshold: int = 8, matches: DataFrame | None = None) -> DataFrame:
    """Each chunk's closest earlier chunk by equal features (ties: the earliest); itself if none reaches the threshold. matches: its pairs, if known."""
    best = (all_feature_matches(chunks, threshold) if matches is None else matches).groupBy("scope", F.col("b").alias("pos")).agg(F.max(F.struct("common", (-F.col("a")).alias("a"))).alias("m"))
    return chunks.select("scope", "pos").join(best, ["scope", "pos"], "left").select("scope", "pos", F.coalesce(-F.col("m.a"), "pos").alias("leader"), F.col("m.common").cast("int").alias("via_slot"))


def cluster_components(chunks: DataFrame, n_slots: int | None = None) -> DataFrame:
    """Everything connected by shared slots; pos must be unique over scopes."""
    index = sf_index(chunks, n_slots)
    heads = index.groupBy("scope", "slot", "sf").agg(F.min("pos").alias("b"))
    found = connected_components(index.join(heads, ["scope", "slot", "sf"]).select(F.col("pos").alias("a"), "b"))
    out = chunks.select("scope", "pos").join(found.withColumnRenamed("node", "pos"), "pos", "left")
    return out.select("scope", "pos", F.coalesce("component", "pos").alias("leader"), F.lit(None).cast("int").alias("via_slot"))


METHODS = {"greedy": cluster_greedy, "sorted": cluster_sorted, "best": cluster_best_match, "components": cluster_components, "features": lambda rows, n_slots=None: cluster_all_features(rows)}


def cluster_stats(assign: DataFrame) -> DataFrame:
    """Clusters by size: (members, clusters, chunks)."""
    return assign.groupBy("scope", "leader").agg(F.count("*").alias("members")).groupBy("members").agg(F.count("*").alias("clusters"), F.sum("members").alias("chunks"))


def slot_shares(assign: DataFrame) -> DataFrame:
    """Followers by the slot of their match."""
    return assign.where("via_slot is not null").groupBy("via_slot").agg(F.count("*").alias("followers"))
