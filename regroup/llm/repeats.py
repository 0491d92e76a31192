"""Suffix-array dedup (9): bytes covered by a string of 400 bytes that also starts elsewhere, and words covered by a passage of 50
words that also stands in another document.

A suffix array of every position would sort two thirds of all bytes at each of six levels. So the sequences (bytes or words) are first
narrowed, exactly, and what all strings of a group share is replaced by one name; the difference-cover sort then runs, spread over the
cluster, on the short named sequences that are left. Strings have a kind's LENGTH symbols.

1. Anchors. Each string has the leftmost gram of least hash inside it as its anchor, and belongs to it; equal strings have equal anchors
   at the same distance. The strings of one anchor are a run of starts. An anchor whose gram stands once settles all its strings.
2. Contexts. The bytes that the strings of an anchor cover are its context. Equal contexts (by digest) are counted, not copied: all strings of
   a context that stands twice are repeated. A gram with one context only is settled.
3. Names. Distances from the anchor are cut into blocks of STEP. All strings of a block share a core; its digest is its name. A string is then
   the few symbols before the core, the name, and the few symbols after it. A name of one context, or whose contexts have the
   same symbols around it, is settled.
4. Sort. The named sequences left are sorted by their suffixes, a share in each task: sampled triples are sorted and named, names are
   sorted by recursion, the other suffixes merge in, and neighbours with equal prefixes are compared symbol by symbol. Each task sends
   one row per different string on; strings that stand once in their task meet equal ones of other tasks by their name and symbols.

No step depends on how often a gram, context, name or string stands in the corpus: hot ones are combined before every shuffle, and joins
are of kinds that adaptive execution splits. Digests are 128 bits (names) and 96 bits
(contexts) of a cryptographic hash and stand for the bytes.

Cases: null text is empty: no bytes, nothing removed; texts shorter than a string keep all; rows with equal doc_id and text are two
places, so their strings are repeated, but one document, so they share no passage with another; rows with equal doc_id and other text are told apart;
an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.llm.suffix_array import suffix_array
from regroup.llm.textkit import BYTE_CODES, Words, mix64, powers, slices, utf8
from regroup.plans.staging import narrow_side, release, stage


@dataclass(frozen=True)
class Kind:
    """What is repeated: strings of length symbols, told by grams of gram symbols, in blocks of step distances."""

    number: int
    length: int
    gram: int
    step: int
    size: int

    @property
    def reach(self) -> int:
        """A string begins at most so many symbols before its anchor."""
        return self.length - self.gram


BYTES = Kind(0, 400, 100, 27, 1)
WORDS = Kind(1, 50, 6, 9, 8)
KINDS = (BYTES, WORDS)
LENGTH = BYTES.length
#: Document ids (8 bytes) that a broadcast may hold.
BROADCAST_ROWS = 1 << 20
#: Bytes of text that a task works on at once.
SLICE_BYTES = 1 << 20
#: Named sequences that one suffix array sorts.
SORTED_ROWS = 20_000
_KEY = ["kind", "c1", "c2", "l", "h", "left", "right"]


def _totals(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    up, down = powers(len(codes) + 1)
    total = np.zeros(len(codes) + 1, np.uint64)
    np.cumsum(codes * up[: len(codes)], out=total[1:])
    return total, down


def _window_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least of each width neighbours, by running minima of blocks from both ends."""
    n = len(x) - width + 1
    padded = np.full(-(-len(x) // width) * width, np.uint64(2**64 - 1), np.uint64)
    padded[: len(x)] = x
    grid = padded.reshape(-1, width)
    right = np.minimum.accumulate(grid, axis=1).ravel()
    left = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(left[:n], right[width - 1 : width - 1 + n])


def anchors(codes: np.ndarray, off: np.ndarray, kind: Kind) -> tuple[np.ndarray, ...]:
    """(document, place in the document, gram hash, least and greatest distance of its strings) of every anchor."""
    nothing = np.zeros(0, np.int64)
    long = np.flatnonzero(np.diff(off) >= kind.length)
    if not len(long):
        return nothing, nothing, np.zeros(0, np.uint64), nothing, nothing
    total, down = _totals(codes)
    gram = (total[kind.gram :] - total[: -kind.gram]) * down[: len(total) - kind.gram]
    gram = mix64(gram + np.uint64(kind.number + 1))
    least = _window_least(gram, kind.reach + 1)
    # a string is within one text
    inside = np.zeros(len(codes) + 2, np.int32)
    np.add.at(inside, off[long], 1)
    np.add.at(inside, off[long + 1] - kind.length + 1, -1)
    starts = np.flatnonzero(np.cumsum(inside)[: len(least)] > 0)
    # the leftmost place of the least gram: the next place at or after the start that has this value
    value = least[starts]
    new = np.ones(len(starts), bool)
    here = gram[starts] == value
    new[1:] = (value[1:] != value[:-1]) | here[:-1] | (starts[1:] != starts[:-1] + 1)
    first = np.flatnonzero(new)
    heads, tails = starts[first], starts[np.append(first[1:], len(starts)) - 1]
    place, todo, wanted = np.empty(len(heads), np.int64), np.arange(len(heads)), value[first]
    for step in range(kind.reach + 1):
        good = gram[heads[todo] + step] == wanted[todo]
        place[todo[good]] = heads[todo[good]] + step
        todo = todo[~good]
        if not len(todo):
            break
    doc = np.searchsorted(off, place, "right") - 1
    return doc, place - off[doc], gram[place], place - tails, place - heads


def _packed(kind: Kind, pos: np.ndarray, least: np.ndarray, most: np.ndarray) -> np.ndarray:
    return ((pos << 10 | least) << 10 | most) << 1 | kind.number


def _unpacked(place: np.ndarray) -> tuple[np.ndarray, ...]:
    """kind number, place, least and greatest distance."""
    return place & 1, place >> 21, place >> 11 & 1023, place >> 1 & 1023


def _digests(body: np.ndarray, begin: np.ndarray, end: np.ndarray, tag: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits, as two numbers, for each slice of body and its tag."""
    if not len(begin):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    view, n = memoryview(body).cast("B"), body.itemsize
    told = hashlib.blake2b
    both = b"".join([told(view[b:e], digest_size=16).digest() for b, e in zip((begin * n).tolist(), (end * n).tolist(), strict=True)])
    pair = np.frombuffer(both, np.uint64).reshape(-1, 2)
    return (pair[:, 0] + mix64(tag.astype(np.uint64) + np.uint64(1))).view(np.int64), np.ascontiguousarray(pair[:, 1]).view(np.int64)


def _sequences(batch: pa.RecordBatch, text: int):
    """The texts of a batch as each kind's symbols: kind, body, codes (a function) and offsets."""
    raw, off = utf8(batch.column(text))
    yield BYTES, raw, lambda: BYTE_CODES[raw], off
    words = Words(raw, off)
    hashes = words.hashes()
    yield WORDS, hashes, lambda: hashes, np.concatenate(([0], np.cumsum(words.per_doc)))


def _anchor_rows(docs: DataFrame) -> DataFrame:
    """docs(doc_id, th, text) -> a row for each anchor: its place, gram and context's digest (m1, m2)."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole, most_bytes=SLICE_BYTES):
                for kind, body, codes, off in _sequences(batch, 2):
                    doc, pos, gram, least, most = anchors(codes(), off, kind)
                    at = off[doc] + pos
                    m1, m2 = _digests(body, at - most, at - least + kind.length, _packed(kind, 0 * pos, least, most))
                    row = pa.array(doc)
                    yield pa.RecordBatch.from_arrays([*(batch.column(i).take(row) for i in (0, 1)), pa.array(_packed(kind, pos, least, most)), pa.array(gram.view(np.int64)), pa.array(m1), pa.array(m2.astype(np.int32))], ["doc_id", "th", "place", "gram", "m1", "m2"])

    return docs.select("doc_id", "th", "text").mapInArrow(run, "doc_id long, th long, place long, gram long, m1 long, m2 int")


def _only(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """The texts that wanted(doc_id, ...) names. Ids alone are broadcast, if few: rows with lists of places never are."""
    ids = narrow_side(stage(wanted.select(F.col("doc_id").alias("__id")).distinct(), "ids"), BROADCAST_ROWS)
    return docs.join(ids, F.col("doc_id").eqNullSafe(F.col("__id")), "left_semi")


def _unit_rows(docs: DataFrame, contexts: DataFrame) -> DataFrame:
    """contexts(doc_id, th, place, m1, m2, lo, hi) -> its blocks: name (c1, c2), distances l to h, and the symbols left and right of the core
    that the strings at these distances cover."""
    places = contexts.groupBy("doc_id", "th").agg(F.collect_list(F.struct("place", "m1", "m2", "lo", "hi")).alias("places"))
    side = stage(places, "places").withColumnsRenamed({"doc_id": "__id", "th": "__th"}).hint("shuffle_merge")
    both = _only(docs, contexts).join(side, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("th") == F.col("__th")))

    def run(batches):
        for whole in batches:
            for batch in slices(whole, most_bytes=SLICE_BYTES):
                lists = batch.column(1)
                place, m1, m2, lo, hi = (x.to_numpy() for x in lists.flatten().flatten())
                number, pos, least, most = _unpacked(place)
                doc = np.repeat(np.arange(batch.num_rows), np.diff(lists.offsets.to_numpy()))
                for kind, body, _, off in _sequences(batch, 0):
                    own = np.flatnonzero(number == kind.number)
                    block = least[own] // kind.step
                    blocks = most[own] // kind.step - block + 1
                    row = np.repeat(own, blocks)
                    low = (np.repeat(block - (np.cumsum(blocks) - blocks), blocks) + np.arange(len(row))) * kind.step
                    high = np.minimum(low + kind.step - 1, kind.reach)
                    l, h = np.maximum(low, least[row]), np.minimum(high, most[row])
                    at = off[doc[row]] + pos[row]
                    c1, c2 = _digests(body, at - low, at + kind.length - high, low * 2 + kind.number)
                    flat, n = body.view(np.uint8).tobytes(), body.itemsize
                    cut = lambda b, e: pa.array([flat[x:y] for x, y in zip((b * n).tolist(), (e * n).tolist(), strict=True)], pa.binary())  # noqa: B023, E731
                    yield pa.RecordBatch.from_arrays(
                        [*(pa.array(x[row]) for x in (m1, m2, lo, hi)), pa.array(np.full(len(row), kind.number, np.int8)), pa.array(c1), pa.array(c2), pa.array(l.astype(np.int32)), pa.array(h.astype(np.int32)), cut(at - h, at - low), cut(at + kind.length - high, at + kind.length - l)],
                        ["m1", "m2", "lo", "hi", *_KEY],
                    )

    return both.select("text", "places").mapInArrow(run, "m1 long, m2 int, lo long, hi long, kind byte, c1 long, c2 long, l int, h int, left binary, right binary")


def _binary(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all values and their sizes."""
    sizes = pc.binary_length(column).to_numpy().astype(np.int64)
    _, offs, data = column.buffers()
    off = np.frombuffer(offs, np.int32)[column.offset : column.offset + len(column) + 1]
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8))[off[0] : off[-1]], sizes


def sorted_strings(units: pa.Table, kind: Kind) -> pa.RecordBatch:
    """Units (id, c1, c2, l, h, left, right, lo, hi) of one kind -> id, distance, name, symbols around the name, and the least and greatest
    owner of all equal strings of these units, for each string; head marks the first of equal strings."""
    col = {name: units.column(name).combine_chunks() for name in units.column_names}
    ids, c1, c2, l, h, lo, hi = (col[x].to_numpy().astype(np.int64) for x in ("id", "c1", "c2", "l", "h", "lo", "hi"))
    (left, left_n), (right, right_n) = _binary(col["left"]), _binary(col["right"])
    item = np.uint8 if kind.size == 1 else np.uint64
    left, right, left_n, right_n = left.copy().view(item), right.copy().view(item), left_n // kind.size, right_n // kind.size
    n = len(ids)
    sizes = left_n + right_n + 2
    begin = np.cumsum(sizes) - sizes
    owner = np.repeat(np.arange(n), sizes)
    inner = np.arange(len(owner)) - begin[owner]
    value = np.zeros(len(owner) + kind.step, item)
    is_left, is_core, is_end = inner < left_n[owner], inner == left_n[owner], inner == (sizes - 1)[owner]
    body = np.flatnonzero(~is_core & ~is_end)
    value[body[is_left[body]]], value[body[~is_left[body]]] = left, right
    known, rank = np.unique(value[body], return_inverse=True)
    # one symbol per name, above those of the sequences; 0 ends a sequence
    by_name = np.lexsort((c2, c1))
    fresh = np.ones(n, bool)
    fresh[1:] = (c1[by_name][1:] != c1[by_name][:-1]) | (c2[by_name][1:] != c2[by_name][:-1])
    name = np.empty(n, np.int64)
    name[by_name] = np.cumsum(fresh)
    text = np.zeros(len(owner) + kind.step, np.int64)
    text[body] = rank + 1
    text[np.flatnonzero(is_core)] = name + len(known)
    order = suffix_array(text[: len(owner)])
    order = order[inner[order] <= (h - l)[owner[order]]]
    own = owner[order]
    distance = h[own] - inner[order]
    low = distance // kind.step * kind.step
    width = np.minimum(low + kind.step - 1, kind.reach) - low + 1
    cols = np.arange(kind.step)
    used = cols < width[:, None]
    rows = np.where(used, np.lib.stride_tricks.sliding_window_view(text, kind.step)[order], -1)
    head = np.ones(len(order), bool)
    head[1:] = (rows[1:] != rows[:-1]).any(axis=1)
    at = np.flatnonzero(head)
    least, most = (np.zeros(0, np.int64),) * 2 if not len(at) else (np.minimum.reduceat(lo[own], at), np.maximum.reduceat(hi[own], at))
    group = np.cumsum(head) - 1
    wanted = head | (lo[own] == hi[own])
    around = used & (cols != (distance - low)[:, None])
    body = np.lib.stride_tricks.sliding_window_view(value, kind.step)[order][wanted][around[wanted]].view(np.uint8).tobytes()
    ends = np.concatenate(([0], np.cumsum((width[wanted] - 1) * kind.size))).astype(np.int32)
    around = pa.Array.from_buffers(pa.binary(), len(ends) - 1, [None, pa.py_buffer(ends.tobytes()), pa.py_buffer(body)])
    own, group = own[wanted], group[wanted]
    return pa.RecordBatch.from_arrays(
        [pa.array(ids[own]), pa.array(distance[wanted].astype(np.int32)), pa.array(c1[own]), pa.array(c2[own]), around, pa.array(least[group]), pa.array(most[group]), pa.array(head[wanted])],
        ["id", "d", "c1", "c2", "around", "lo", "hi", "head"],
    )


def _sorted_rows(units: DataFrame) -> DataFrame:
    def run(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, SORTED_ROWS):
                table = pa.Table.from_batches([whole.slice(at, SORTED_ROWS)])
                for kind in KINDS:
                    own = table.filter(pc.equal(table.column("kind"), kind.number))
                    if own.num_rows:
                        yield sorted_strings(own, kind)

    return units.mapInArrow(run, "id long, d int, c1 long, c2 long, around binary, lo long, hi long, head boolean")


def _owners() -> list:
    return [F.min("lo").alias("lo"), F.max("hi").alias("hi")]


def _solved(units: DataFrame) -> DataFrame:
    """units -> (m1, m2, ranges array of (first, last) distances): the repeated strings of the contexts that are not repeated as a whole."""
    twin, single = F.col("lo") < F.col("hi"), F.col("lo") >= F.col("hi")
    hulls = stage(units.groupBy(*_KEY).agg(*_owners()).withColumn("id", F.monotonically_increasing_id()), "hulls")
    names = hulls.groupBy("c1", "c2").agg(F.count("*").alias("n"), F.max(single).alias("any")).where(F.col("any") & (F.col("n") > 1)).select("c1", "c2")
    open_ = stage(hulls.join(names, ["c1", "c2"], "left_semi"), "open")
    strings = stage(_sorted_rows(open_.select("id", *_KEY, "lo", "hi")), "strings")
    string = ["c1", "c2", "d", "around"]
    again = strings.where(F.col("head")).groupBy(*string).agg(*_owners()).where(twin).select(*string)
    hits = strings.where(twin).select("id", "d").union(strings.where(single).join(again, string, "left_semi").select("id", "d"))
    ranges = hits.groupBy("id").agg(F.collect_set(F.struct(F.col("d").alias("first"), F.col("d").alias("last"))).alias("ranges"))
    partly = hulls.where(single).join(ranges, "id").select(*_KEY, "ranges")
    fully = hulls.where(twin).select(*_KEY, F.array(F.struct(F.col("l").alias("first"), F.col("h").alias("last"))).alias("ranges"))
    found = stage(fully.union(partly), "found")
    release(hulls, open_, strings)
    solved = stage(units.where(single).join(found, _KEY).groupBy("m1", "m2").agg(F.flatten(F.collect_list("ranges")).alias("ranges")), "solved")
    release(units, found)
    return solved


def repeated_spans(docs: DataFrame) -> DataFrame:
    """docs(doc_id, th, text) -> (doc_id, th, found array of (kind, first, last)): all runs of starts of repeated strings by text."""
    twin, kind = F.col("lo") < F.col("hi"), (F.col("place") % 2).cast("byte")
    every = stage(_anchor_rows(docs), "anchors")
    twice = stage(every.groupBy("gram").agg(F.count("*").alias("n")).where("n > 1").select("gram"), "twice")
    refs = stage(every.join(twice.hint("shuffle_merge"), "gram", "left_semi"), "refs")
    release(every, twice)
    # bytes: places tell strings apart, so each context that stands once has an owner of its own; words: documents do
    own = F.xxhash64("doc_id", "th")
    known = refs.groupBy("m1", "m2").agg(F.count("*").alias("n"), F.max(own).alias("most"), F.min(F.struct(own.alias("own"), "doc_id", "th", "place")).alias("one"), F.min("gram").alias("gram"))
    place = (F.col("one.place") % 2) == BYTES.number
    mark = F.shiftright("m1", 1)
    lo, hi = F.when(place, mark).otherwise(F.col("one.own")), F.when(place, mark + (F.col("n") > 1).cast("long")).otherwise(F.col("most"))
    known = stage(known.select("m1", "m2", "gram", "one.doc_id", "one.th", "one.place", lo.alias("lo"), hi.alias("hi")), "known")
    several = known.groupBy("gram").agg(F.count("*").alias("n"), F.max(~twin).alias("any")).where(F.col("any") & (F.col("n") > 1)).select("gram")
    contexts = stage(known.join(several, "gram", "left_semi").select("doc_id", "th", "place", "m1", "m2", "lo", "hi"), "contexts")
    units = stage(_unit_rows(docs, contexts), "units")
    solved = _solved(units)
    none = F.lit(None).cast(solved.schema["ranges"].dataType)
    verdicts = known.where(twin).select("m1", "m2", none.alias("ranges")).union(solved)
    pos, least, most = F.shiftright("place", 21), F.shiftright("place", 11).bitwiseAND(1023), F.shiftright("place", 1).bitwiseAND(1023)
    runs = F.coalesce(F.col("ranges"), F.array(F.struct(least.cast("int").alias("first"), most.cast("int").alias("last"))))
    runs = F.transform(runs, lambda r: F.struct(kind.alias("kind"), (pos - r["last"]).alias("first"), (pos - r["first"]).alias("last")))
    marked = refs.drop("gram").join(verdicts, ["m1", "m2"]).select("doc_id", "th", runs.alias("runs"))
    spans = stage(marked.groupBy("doc_id", "th").agg(F.flatten(F.collect_set("runs")).alias("found")), "spans")
    release(refs, known, contexts, solved)
    return spans


def _runs(found: pa.ListArray, kind: Kind) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, first and last start of the runs of a kind."""
    row = np.repeat(np.arange(len(found)), pc.fill_null(pc.list_value_length(found), 0).to_numpy())
    number, first, last = (x.to_numpy() for x in found.flatten().flatten())
    own = number == kind.number
    return row[own], first[own], last[own]


def _gone(raw: np.ndarray, off: np.ndarray, found: pa.ListArray) -> tuple[np.ndarray, np.ndarray]:
    """Of a batch of texts and their found runs: which bytes go, and where maximal removed runs begin (a run is within one text)."""
    edge = np.zeros(len(raw) + 1, np.int64)
    row, begin, end = _runs(found, BYTES)
    np.add.at(edge, off[row] + begin, 1)
    np.add.at(edge, off[row] + end + LENGTH, -1)
    gone = np.cumsum(edge[:-1]) > 0
    first = gone.copy()
    first[1:] &= ~gone[:-1]
    heads = off[:-1][np.diff(off) > 0]
    first[heads] = gone[heads]
    return gone, np.flatnonzero(first)


def _covered(found: pa.ListArray) -> np.ndarray:
    """Words of each row that repeated passages cover: the size of the union of its runs."""
    row, first, last = _runs(found, WORDS)
    out = np.zeros(len(found), np.int64)
    if not len(row):
        return out
    base = row * (int(last.max()) + WORDS.length + 1)
    order = np.lexsort((first, row))
    begin, end, row = (base + first)[order], (base + last + WORDS.length)[order], row[order]
    upto = np.maximum.accumulate(end)
    before = np.concatenate(([0], upto[:-1]))
    np.add.at(out, row, np.maximum(end - np.maximum(begin, before), 0))
    return out


def _prepared(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    body, own = F.coalesce(F.col(text), F.lit("")), F.col(doc_id).cast("long")
    return docs.select(own.alias("doc_id"), F.xxhash64(body).alias("th"), body.alias("text"))


def _marked(docs: DataFrame) -> DataFrame:
    """docs + found. Texts without a repeat go straight on; only the others are shuffled to meet their runs."""
    spans = repeated_spans(docs)
    side = spans.withColumnsRenamed({"doc_id": "__id", "th": "__th"}).hint("shuffle_merge")
    ids = narrow_side(stage(spans.select(F.col("doc_id").alias("__id")).distinct(), "ids"), BROADCAST_ROWS)
    same = F.col("doc_id").eqNullSafe(F.col("__id"))
    hit = docs.join(ids, same, "left_semi").join(side, same & (F.col("th") == F.col("__th")), "left").select("doc_id", "text", "found")
    return docs.join(ids, same, "left_anti").select("doc_id", "text", F.lit(None).cast(spans.schema["found"].dataType).alias("found")).union(hit)


def repeats_digest(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256, n_passage_words (words in passages of 50 words that stand in
    another document too)."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole):
                raw, off = utf8(batch.column(1))
                gone, heads = _gone(raw, off, batch.column(2))
                removed = np.diff(np.concatenate(([0], np.cumsum(gone)))[off])
                spans = np.diff(np.searchsorted(heads, off))
                marks = []
                for i, n in enumerate(removed):
                    own = raw[off[i] : off[i + 1]]
                    marks.append(hashlib.sha256((own[~gone[off[i] : off[i + 1]]] if n else own).tobytes()).hexdigest())
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(off)), pa.array(removed), pa.array(spans), pa.array(marks, pa.string()), pa.array(_covered(batch.column(2)))], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "n_passage_words"])

    return _marked(_prepared(docs, doc_id, text)).mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passage_words long")


def remove_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, content binary, spans array of (first, last + 1)): what is left of each text, as bytes, and what went."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole):
                raw, off = utf8(batch.column(1))
                gone, _ = _gone(raw, off, batch.column(2))
                left, spans = [], []
                for i in range(batch.num_rows):
                    own, stay = raw[off[i] : off[i + 1]], ~gone[off[i] : off[i + 1]]
                    left.append(own[stay].tobytes())
                    edge = np.flatnonzero(np.diff(np.concatenate(([0], (~stay).astype(np.int8), [0]))))
                    spans.append([{"first": int(a), "end": int(b)} for a, b in zip(edge[::2], edge[1::2], strict=True)])
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(left, pa.binary()), pa.array(spans, pa.list_(pa.struct([("first", pa.int32()), ("end", pa.int32())])))], ["doc_id", "content", "spans"])

    return _marked(_prepared(docs, doc_id, text)).mapInArrow(run, "doc_id long, content binary, spans array<struct<first:int,end:int>>")
