"""Benchmark decontamination (7): pigeonhole edit matching.

A text that holds a benchmark item with at most k edits holds one of any k + 1 disjoint pieces of it exactly. So each item is cut into
k + 1 pieces, one automaton finds all exact piece hits in a pass over each text, and only around a hit Myers' bit-parallel
distance is computed, between the item and the stretch of text where the piece's place in the item puts it.

Texts and items are compared in lower case with white space runs as one space. k = floor(error_rate * length). The benchmark is taken
in blocks of at most BLOCK_BYTES (a stated query set against all rows): a block is what tasks receive, whatever the benchmark's size.

Items of fewer than MIN_CHARS characters match without errors, and only as whole words: a border lies between two characters unless both are of
words (letters, digits, underscores, combining marks) in a script that sets spaces between words.

Cases: null or empty items, or of white space only, match nothing; null or empty texts match nothing; equal items are reported each; repeated rows are reported each; empty tables give empty results.
"""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.llm.textkit import slices

ERROR_RATE = 0.06
MIN_CHARS = 20
BLOCK_BYTES = 4 << 20
#: Scripts that set no spaces between words: Thai to Tibetan, Burmese, Khmer, Chinese and Japanese.
_NO_SPACES = re.compile("[\u0e00-\u0fff\u1000-\u109f\u1780-\u17ff\u2e80-\u312f\u31a0-\ua4cf\uf900-\ufaff\uff66-\uff9f\U00020000-\U0003ffff]")


def normal(text: str) -> str:
    return " ".join(text.lower().split())


def pieces(item: str, errors: int) -> list[tuple[int, str]]:
    """errors + 1 disjoint pieces that tile the item, of lengths that differ by one at most: (offset, piece)."""
    n = errors + 1
    cuts = [len(item) * i // n for i in range(n + 1)]
    return [(a, item[a:b]) for a, b in zip(cuts, cuts[1:], strict=False)]


def _of_word(c: str) -> bool:
    return (c.isalnum() or c == "_" or unicodedata.category(c)[0] == "M") and not _NO_SPACES.match(c)


def whole_words(text: str, begin: int, end: int) -> bool:
    """Both ends of the stretch are borders of words."""
    return not (begin > 0 and _of_word(text[begin - 1]) and _of_word(text[begin])) and not (end < len(text) and _of_word(text[end - 1]) and _of_word(text[end]))


def best_match(item: str, text: str) -> tuple[int, int]:
    """Least edit distance between the item and any stretch of text, and where that stretch ends first: Myers' bit vectors."""
    m = len(item)
    if m == 0:
        return 0, 0
    where: dict[str, int] = {}
    for i, c in enumerate(item):
        where[c] = where.get(c, 0) | 1 << i
    mask, top = (1 << m) - 1, 1 << (m - 1)
    plus, minus, score, best, end = mask, 0, m, m, 0
    for j, c in enumerate(text):
        eq = where.get(c, 0)
        vertical = eq | minus
        horizontal = (((eq & plus) + plus) ^ plus) | eq
        up = minus | ~(horizontal | plus) & mask
        down = plus & horizontal
        score += (up & top != 0) - (down & top != 0)
        up, down = up << 1 & mask, down << 1 & mask
        plus = down | ~(vertical | up) & mask
        minus = up & vertical
        if score < best:
            best, end = score, j + 1
    return best, end


class Matcher:
    """The automaton of one block of items."""

    def __init__(self, items: list[tuple[int | None, str]], error_rate: float = ERROR_RATE, min_chars: int = MIN_CHARS):
        import ahocorasick

        self.items = [(i, t) for i, t in ((i, normal(t or "")) for i, t in items) if t]
        self.short = [len(t) < min_chars for _, t in self.items]
        self.errors = [0 if short else int(error_rate * len(t)) for (_, t), short in zip(self.items, self.short, strict=True)]
        found: dict[str, list[tuple[int, int]]] = {}
        for n, (_, t) in enumerate(self.items):
            for at, piece in pieces(t, self.errors[n]):
                found.setdefault(piece, []).append((n, at))
        self.automaton = ahocorasick.Automaton()
        for piece, uses in found.items():
            self.automaton.add_word(piece, (len(piece), uses))
        if found:
            self.automaton.make_automaton()
        self.any = bool(found)

    def matches(self, text: str | None) -> Iterator[tuple[int | None, int, int]]:
        """(item id, least distance within the budget, end in the normalised text) of each item that the text holds."""
        if not text or not self.any:
            return
        text = normal(text)
        begins: dict[int, list[int]] = {}
        for end, (size, uses) in self.automaton.iter(text):
            for n, at in uses:
                if self.short[n] and (n in begins or not whole_words(text, end + 1 - size, end + 1)):
                    continue
                begins.setdefault(n, []).append(end + 1 - size - at)
        for n, starts in begins.items():
            item_id, item = self.items[n]
            if self.short[n]:
                yield item_id, 0, starts[0] + len(item)
                continue
            exact = text.find(item) if len(starts) > self.errors[n] else -1
            if exact >= 0:
                yield item_id, 0, exact + len(item)
                continue
            k, best, end = self.errors[n], self.errors[n] + 1, 0
            for lo, hi in _stretches(sorted(set(starts)), k, len(item), len(text)):
                distance, stop = best_match(item, text[lo:hi])
                if distance < best:
                    best, end = distance, lo + stop
            if best <= k:
                yield item_id, best, end


def _stretches(starts: list[int], k: int, size: int, length: int) -> list[tuple[int, int]]:
    """The stretches of text in which a match with one of these beginnings lies, overlapping ones as one."""
    out: list[list[int]] = []
    for s in starts:
        lo, hi = max(0, s - k), min(length, s + size + k)
        if hi - lo < size - k:
            continue
        if out and lo <= out[-1][1] - size:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [(a, b) for a, b in out]


def item_blocks(benchmark: DataFrame, item_id: str = "item_id", text: str = "text", block_bytes: int = BLOCK_BYTES) -> Iterator[list[tuple[int, str]]]:
    """The benchmark in blocks; an item over block_bytes is a block of its own."""
    total = benchmark.select(F.coalesce(F.sum(F.octet_length(text)), F.lit(0))).first()[0]
    blocks = max(1, -(-2 * total // block_bytes))
    rows = benchmark.where(F.col(text).isNotNull()).select(F.col(item_id).cast("long"), F.col(text))
    for b in range(blocks):
        own = rows.where(F.pmod(F.xxhash64(text), F.lit(blocks)) == b) if blocks > 1 else rows
        yield sorted((tuple(r) for r in own.collect()), key=lambda r: (r[0] is None, r[0] or 0, r[1]))


def contaminated(docs: DataFrame, benchmark: DataFrame, doc_id: str = "doc_id", text: str = "text", error_rate: float = ERROR_RATE) -> DataFrame:
    """(doc_id, item_id, distance, match_end) of every document and item that it holds within the error budget."""
    own = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    out = None
    for items in item_blocks(benchmark):

        def run(batches, items=items):
            matcher = Matcher(items, error_rate)
            for whole in batches:
                for batch in slices(whole):
                    rows = [(d, *hit) for d, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for hit in matcher.matches(t)]
                    columns = list(zip(*rows, strict=True)) if rows else [[], [], [], []]
                    yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(columns[2], pa.int32()), pa.array(columns[3], pa.int64())], ["doc_id", "item_id", "distance", "match_end"])

        found = own.mapInArrow(run, "doc_id long, item_id long, distance int, match_end long")
        out = found if out is None else out.union(found)
    return out


def decontaminate(docs: DataFrame, benchmark: DataFrame, text: str = "text", error_rate: float = ERROR_RATE) -> DataFrame:
    """docs without the rows that hold an item."""
    at = docs.columns.index(text)
    for items in item_blocks(benchmark):

        def run(batches, items=items):
            matcher = Matcher(items, error_rate)
            for whole in batches:
                for batch in slices(whole, text):
                    clean = pa.array([next(matcher.matches(t), None) is None for t in batch.column(at).to_pylist()], pa.bool_())
                    yield batch.filter(clean)

        docs = docs.mapInArrow(run, docs.schema)
    return docs
