"""Mixing sources to target weights (2), with DataFrame and SQL functions only.

Sizes are words. Every source is laid out as blocks: its documents fall into buckets by a seeded hash, and the buckets, in
order, are the source's permutation in blocks. A splitting tree then hands the exact number of block draws of each source
down to the output shards: at each node the draws of all sources go left or right without replacement, so the counts of a node's left half
follow the multivariate hypergeometric law (one hypergeometric number a source, drawn by ratio of uniforms in a number of steps that does not
depend on the draws) and every level keeps all sums exact. A shard's
draws are a contiguous, disjoint range of each source's block sequence; rows are shuffled inside a shard by a seeded
hash.

A source whose target is above its size runs through whole epochs of its blocks; the last draw of a source is cut so that the
source's words equal its target, rounded down: inside that block, documents are taken in hash order, and the one at the border
gives its leading words only. No document is drawn more than max_repeats times.

Cases: null source is a source of its own, ranked last; null or empty text has size 0 and is never drawn; equal rows are
separate documents, told apart by nothing, so their draws are interchangeable; an empty table gives an empty result; columns of the
documents keep their names, and a column that mix() adds takes another if its own is taken.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from regroup.llm.common import SPACE, free_name
from regroup.plans.staging import stage

#: Weights of the sources in rank order, repeating.
WEIGHTS = (5, 2, 1)
SHARDS = 16
SEED = 7
#: Pairs of uniform numbers tried for a hypergeometric number.
TRIES = 100
#: Documents of a block, about.
BLOCK_DOCS = 2048


def words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(f"[^{SPACE}]+")), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights=WEIGHTS, max_repeats: int = 3) -> DataFrame:
    """sizes(source, source_size) -> + rank, weight, target. One row per source.

    Shares by weight, stopped at max_repeats times the source: in order of limit / weight the stopped sources come first, and a
    source is stopped if its limit is at most its share of what the sources before it leave.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    ranked = sizes.withColumn("rank", F.row_number().over(by_name) - 1)
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("rank") % len(weights) + 1).cast("int"))
    ranked = ranked.withColumn("weight", weight).withColumn("most", F.col("source_size") * F.lit(float(max_repeats)))
    tight = Window.orderBy(F.col("most") / F.col("weight"), "rank")
    before = tight.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy(F.lit(0))
    rest = F.sum("source_size").over(everything) - F.coalesce(F.sum("most").over(before), F.lit(0.0))
    weights_left = F.sum("weight").over(tight.rowsBetween(Window.currentRow, Window.unboundedFollowing))
    stopped = ranked.withColumn("level", rest / weights_left).withColumn("stopped", F.col("most") <= F.col("weight") * F.col("level"))
    level = F.max(F.when(~F.col("stopped"), F.col("level"))).over(everything)
    return stopped.withColumn("target", F.when(F.col("stopped"), F.col("most")).otherwise(F.col("weight") * level)).select("source", "source_size", "rank", "weight", "target")


def _uniform(*parts) -> Column:
    """A number in [0, 1) from a hash: reruns agree."""
    return F.shiftrightunsigned(F.xxhash64(*parts), 11).cast("double") / float(2**53)


def _let(value: Column, body) -> Column:
    """body of a value that is computed once: a list of one."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _ln_factorial(n: Column) -> Column:
    """ln n! by Stirling's series, whose error is under 1e-10 from 10 on; smaller ones exactly."""
    small = F.array(*[F.lit(math.lgamma(i + 1.0)) for i in range(10)])

    def of(x):
        series = 1 / (12 * x) - 1 / (360 * x * x * x)
        return F.when(x < 10, F.get(small, F.greatest(x, F.lit(0.0)).cast("int"))).otherwise((x + 0.5) * F.log(x) - x + 0.5 * math.log(2 * math.pi) + series + 1 / (1260 * x * x * x * x * x))

    return _let(n.cast("double"), of)


def hypergeometric(good: Column, everything: Column, sample: Column, *seed) -> Column:
    """How many of a sample without replacement are good: exact counts of the law by rejection from a hat of constant height (ratio of uniforms), TRIES
    hashed pairs at most, of which one is accepted but for a chance of 1e-30; then the mean."""
    number = lambda c: c.cast("double")
    given = F.struct(number(good).alias("good"), number(everything).alias("all"), number(sample).alias("sample"))

    def weight(x, z):
        return _ln_factorial(z) + _ln_factorial(x["least"] - z) + _ln_factorial(x["m"] - z) + _ln_factorial(x["most"] - x["m"] + z)

    def small(x):
        least, m = F.least(x["good"], x["all"] - x["good"]), F.least(x["sample"], x["all"] - x["sample"])
        return F.struct(x["all"].alias("all"), x["sample"].alias("sample"), x["good"].alias("good"), least.alias("least"), (x["all"] - least).alias("most"), m.alias("m"), (least / F.greatest(x["all"], F.lit(1.0))).alias("p"))

    def shape(x):
        center = x["m"] * x["p"] + 0.5
        width = F.sqrt((x["all"] - x["m"]) * x["sample"] * x["p"] * (1 - x["p"]) / F.greatest(x["all"] - 1, F.lit(1.0)) + 0.5)
        mode = F.floor((x["m"] + 1) * (x["least"] + 1) / (x["all"] + 2)).cast("double")
        return F.struct(*[x[c].alias(c) for c in ("all", "sample", "good", "least", "most", "m", "p")], center.alias("center"), width.alias("width"), mode.alias("mode"))

    def hat(x):
        end = F.least(F.least(x["m"], x["least"]) + 1, F.floor(x["center"] + 16 * x["width"]).cast("double"))
        high = 2 * math.sqrt(2 / math.e) * x["width"] + (3 - 2 * math.sqrt(3 / math.e))
        return F.struct(*[x[c].alias(c) for c in ("all", "sample", "good", "least", "most", "m", "p", "center")], end.alias("end"), high.alias("hat"), weight(x, x["mode"]).alias("top"))

    def drawn(x):
        def attempt(z, i):
            def judge(t):
                inside = (t["at"] >= 0) & (t["at"] < x["end"])
                return F.when(inside, _let(F.floor(t["at"]).cast("double"), lambda k: F.when(2 * F.log(t["u"]) <= x["top"] - weight(x, k), k).otherwise(-1.0))).otherwise(-1.0)

            u, v = F.greatest(_uniform(*seed, i, F.lit(0)), F.lit(1e-300)), _uniform(*seed, i, F.lit(1))
            tried = _let(F.struct(u.alias("u"), v.alias("v")), lambda t: _let(F.struct(t["u"].alias("u"), (x["center"] + x["hat"] * (t["v"] - 0.5) / t["u"]).alias("at")), judge))
            return F.when(z >= 0, z).otherwise(tried)

        found = F.aggregate(F.sequence(F.lit(1), F.lit(TRIES)), F.lit(-1.0), attempt)

        def turned(z):
            z = F.when(z < 0, F.round(x["m"] * x["p"])).otherwise(z)
            z = F.when(x["good"] > x["all"] - x["good"], x["m"] - z).otherwise(z)
            return F.when(x["m"] < x["sample"], x["good"] - z).otherwise(z).cast("long")

        return _let(found, turned)

    law = _let(_let(_let(_let(given, small), shape), hat), drawn)
    return F.when((good <= 0) | (sample <= 0), F.lit(0).cast("long")).when(sample >= everything, good).when(good >= everything, sample).otherwise(law)


def splitting_tree(quotas: DataFrame, shards: int = SHARDS, seed: int = SEED) -> DataFrame:
    """quotas(rank, draws) -> (shard, rank, draws): all draws dealt to shards, whose totals differ by one per level at most.

    A node is one row with the draws of every source; the work of a level is the number of its nodes times sources, whatever the draws.
    """
    levels = max(0, math.ceil(math.log2(shards)))
    node = quotas.groupBy().agg(F.sort_array(F.collect_list(F.struct(F.col("rank").cast("int").alias("rank"), F.col("draws").cast("long").alias("n")))).alias("have")).select(F.lit(1).cast("long").alias("node"), "have")
    none = F.expr("cast(array() as array<struct<rank:int,n:long>>)")
    for _ in range(levels):
        total = F.aggregate("have", F.lit(0).cast("long"), lambda s, x: s + x.n)
        begin = F.struct(none.alias("got"), total.alias("all"), F.floor(total / 2).alias("open"))

        def share(state, source):
            def step(goes):
                got = F.concat(state["got"], F.array(F.struct(source.rank.alias("rank"), goes.alias("n"))))
                return F.struct(got.alias("got"), (state["all"] - source.n).alias("all"), (state["open"] - goes).alias("open"))

            return _let(hypergeometric(source.n, state["all"], state["open"], F.lit(seed), F.col("node"), source.rank), step)

        left = F.aggregate("have", begin, share)["got"]
        halves = stage(node.withColumn("left", left), "halves").withColumn("right", F.zip_with("have", "left", lambda a, b: F.struct(a.rank.alias("rank"), (a.n - b.n).alias("n"))))
        node = halves.select(F.explode(F.array(F.struct((F.col("node") * 2).alias("node"), F.col("left").alias("have")), F.struct((F.col("node") * 2 + 1).alias("node"), F.col("right").alias("have")))).alias("half")).select("half.node", "half.have")
    leaves = node.select((F.col("node") - 2**levels).cast("int").alias("leaf"), F.explode("have").alias("x"))
    shard = (F.col("leaf") * F.lit(shards) / F.lit(2**levels)).cast("int")
    return leaves.groupBy(shard.alias("shard"), F.col("x.rank").alias("rank")).agg(F.sum("x.n").alias("draws"))


def _plan(narrow: DataFrame, shards: int, seed: int, weights, max_repeats: int) -> tuple[DataFrame, DataFrame]:
    """(sources, draws): targets, and for each block its draws: (source, bucket, picks array of (shard, epoch, words to take))."""
    blocks = stage(narrow.groupBy("source", "bucket").agg(F.sum("size").alias("block_size")), "blocks")
    goals = stage(targets(blocks.groupBy("source").agg(F.sum("block_size").alias("source_size")), weights, max_repeats), "targets")
    order = Window.partitionBy("rank").orderBy("bucket")
    full = blocks.where("block_size > 0").join(goals, blocks.source.eqNullSafe(goals.source)).select("rank", "bucket", "block_size", "source_size", "target")
    full = full.withColumn("at", F.row_number().over(order) - 1).withColumn("blocks", F.count("*").over(Window.partitionBy("rank"))).withColumn("before", F.sum("block_size").over(order) - F.col("block_size"))
    wanted = F.floor(F.col("target") + 1e-6).cast("long")
    epochs = F.explode(F.sequence(F.lit(0), F.lit(max_repeats - 1))).alias("epoch")
    drawn = full.select("*", epochs).withColumn("take", F.least(F.col("block_size"), wanted - F.col("epoch") * F.col("source_size") - F.col("before"))).where("take > 0")
    drawn = drawn.select("rank", "bucket", "epoch", "take", (F.col("epoch") * F.col("blocks") + F.col("at")).alias("draw"))
    drawn = stage(drawn, "draws")
    dealt = splitting_tree(drawn.groupBy("rank").agg(F.count("*").alias("draws")), shards, seed).where("draws > 0")
    upto = F.sum("draws").over(Window.partitionBy("rank").orderBy("shard"))
    spans = dealt.withColumn("to", upto).select(F.col("rank").alias("of"), "shard", F.explode(F.sequence(F.col("to") - F.col("draws"), F.col("to") - 1)).alias("number"))
    placed = drawn.join(spans, (F.col("rank") == F.col("of")) & (F.col("draw") == F.col("number")))
    return goals, placed.groupBy("rank", "bucket").agg(F.sort_array(F.collect_list(F.struct("epoch", "shard", "take"))).alias("picks"))


def _sized(docs: DataFrame, doc_id: str, text: str, seed: int, block_docs: int) -> DataFrame:
    """docs with __size, __key, __mark (a hash of the text, to tell documents of one key apart) and __bucket."""
    buckets = max(1, -(-docs.count() // block_docs))
    key = F.xxhash64(F.lit(seed), F.col(doc_id), F.length(F.col(text)))
    return docs.withColumns({"__size": words(F.col(text)), "__key": key, "__mark": F.xxhash64(F.col(text)), "__bucket": F.pmod(F.xxhash64(F.lit(seed + 1), key), F.lit(buckets)).cast("int")})


def _taken(sized: DataFrame, source: str, shards: int, seed: int, weights, max_repeats: int) -> DataFrame:
    """sized rows with the columns __source_size, __target and __picks: (epoch, shard, words taken) of each draw of the document."""
    narrow = sized.select(F.col(source).alias("source"), F.col("__bucket").alias("bucket"), F.col("__size").alias("size"))
    goals, picks = _plan(narrow, shards, seed, weights, max_repeats)
    goals = goals.select(F.col("source").alias("__source"), F.col("source_size").alias("__source_size"), F.col("target").alias("__target"), F.col("rank").alias("__rank"))
    picks = goals.join(picks.select(F.col("rank").alias("__rank"), F.col("bucket").alias("__b"), F.col("picks").alias("__block_picks")), "__rank")
    everything = goals.select("__source", "__source_size", "__target")
    rows = sized.join(F.broadcast(everything) if goals.count() <= 100_000 else everything, F.col(source).eqNullSafe(F.col("__source")), "left")
    blocks = picks.select(F.col("__source").alias("__s"), "__b", "__block_picks")
    rows = rows.join(blocks, F.col(source).eqNullSafe(F.col("__s")) & (F.col("__bucket") == F.col("__b")), "left")
    inside = Window.partitionBy(source, "__bucket").orderBy("__key", "__size", "__mark")
    rows = rows.withColumn("__before", F.sum("__size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("__size"))
    own = F.filter(F.transform("__block_picks", lambda p: F.struct(p.epoch.alias("epoch"), p.shard.alias("shard"), F.least(F.col("__size"), p["take"] - F.col("__before")).alias("words"))), lambda p: p.words > 0)
    return rows.withColumn("__picks", F.coalesce(own, F.expr("cast(array() as array<struct<epoch:int,shard:int,words:long>>)")))


def mixture_digest(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source", shards: int = SHARDS, seed: int = SEED, weights=WEIGHTS, max_repeats: int = 3, block_docs: int = BLOCK_DOCS) -> DataFrame:
    """One row per document: doc_id, size, source_size, target, taken, and the shards of its draws. Texts are read once and never shuffled."""
    plain = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text"), F.col(source).alias("source"))
    sized = stage(_sized(plain, "doc_id", "text", seed, block_docs).drop("text"), "sized")
    rows = _taken(sized, "source", shards, seed, weights, max_repeats)
    taken = F.aggregate("__picks", F.lit(0).cast("long"), lambda s, p: s + p.words)
    return rows.select("doc_id", F.col("__size").alias("size"), F.col("__source_size").alias("source_size"), F.col("__target").alias("target"), taken.alias("taken"), F.transform("__picks", lambda p: p.shard).alias("shards"))


def mix(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source", shards: int = SHARDS, seed: int = SEED, weights=WEIGHTS, max_repeats: int = 3, block_docs: int = BLOCK_DOCS) -> DataFrame:
    """The mix itself: docs' columns (text cut to the words taken) with shard, epoch, words and position_key; order a shard by position_key. A name that docs
    has already stays theirs, and the added column is called mix_ and its name."""
    rows = _taken(_sized(docs, doc_id, text, seed, block_docs), source, shards, seed, weights, max_repeats)
    drawn = rows.withColumn("__pick", F.explode("__picks"))
    body = F.col(text)
    parts = F.split(body, f"[{SPACE}]+", F.col("__pick.words").cast("int") + body.rlike(f"^[{SPACE}]").cast("int") + 1)
    rest = F.length(F.element_at(parts, -1))
    cut = F.when(F.col("__pick.words") < F.col("__size"), F.regexp_replace(F.substring(body, F.lit(1), F.length(body) - rest), f"[{SPACE}]+$", "")).otherwise(body)
    mark = F.xxhash64(F.lit(seed + 2), F.col("__pick.shard"), F.col("__pick.epoch"), F.col("__key"))
    kept = [F.col(c) if c != text else cut.alias(c) for c in docs.columns]
    added = {"shard": F.col("__pick.shard"), "epoch": F.col("__pick.epoch"), "words": F.col("__pick.words"), "position_key": mark}
    return drawn.select(*kept, *[c.alias(free_name(n, docs.columns)) for n, c in added.items()])
