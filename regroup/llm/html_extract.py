"""HTML extraction (6): gradient-boosted trees over features of DOM nodes, decoded along the tree.

Each block element is a node with features of its subtree (text, link and tag density, marks of sentences), of its attribute tokens,
its depth, its ancestors and its siblings. A boosted forest, trained on TRAIN_PAGES made-up pages whose text is labelled,
gives each node the probability of being article. Decoding is one pass up and one down the tree: a node is wholly in, wholly out, or
mixed (its children decide), whichever fits the probabilities best; below a node that is wholly in or out nothing can say otherwise.

Text: character references decoded, white space inside a block as one space, blocks in page order joined by two line feeds.

Cases: null or empty html has empty text, as has a page without text outside scripts, styles and controls; unclosed, misnested or cut
markup is read as browsers' rules for optional tags say; repeated rows get equal results; an empty table gives an empty result.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from regroup.llm import html_sample
from regroup.llm.gbt import Forest, train
from regroup.llm.html_tree import Page, read
from regroup.llm.textkit import slices

TRAIN_PAGES = 1500
_GROUPS = (("article",), ("main",), ("section", "div"), ("nav", "menu"), ("header",), ("footer",), ("aside",), ("form", "fieldset"), ("p",), ("h1",), ("h2", "h3", "h4", "h5", "h6"), ("ul", "ol", "dl"), ("li", "dt", "dd"), ("table", "tr", "tbody", "thead"), ("td", "th"), ("blockquote", "pre", "figure", "figcaption"), ("body", "html", ""))
_KIND = {t: i for i, g in enumerate(_GROUPS) for t in g}
_GOOD = frozenset(html_sample.GOOD)
_BAD = frozenset(w for part in (html_sample.MENU, html_sample.HEAD, html_sample.FOOT, html_sample.SIDE, html_sample.ADS, html_sample.NOTE, html_sample.TALK, html_sample.SHARE, ["search", "login", "signup", "form", "complementary", "contentinfo", "navigation", "promotion", "reply", "meta", "skip", "hidden"]) for name in part for w in name.split("-"))
_ASIDE_KINDS = np.array([_KIND[t] for t in ("nav", "header", "footer", "aside", "form")])


class Batch:
    """The nodes and runs of several pages as arrays."""

    def __init__(self, pages: list[Page]):
        sizes = np.array([len(p.tag) for p in pages], np.int64)
        base = np.concatenate(([0], np.cumsum(sizes)))
        self.base, self.n = base, int(base[-1])
        self.kind = np.array([_KIND.get(t, 2) for p in pages for t in p.tag], np.int64)
        parent = np.array([q for p in pages for q in p.parent], np.int64)
        self.page = np.repeat(np.arange(len(pages)), sizes)
        self.parent = np.where(parent < 0, -1, parent + base[self.page])
        self.good = np.array([sum(w in _GOOD for w in x) for p in pages for x in p.words], float)
        self.bad = np.array([sum(w in _BAD for w in x) for p in pages for x in p.words], float)
        self.named = np.array([bool(x) for p in pages for x in p.words], float)
        self.inline = np.array([t for p in pages for t in p.tags_inside], float)
        self.run_text = [t for p in pages for t in p.run_text]
        self.run_owner = np.array([o + b for p, b in zip(pages, base, strict=False) for o in p.run_owner], np.int64)
        self.run_links = np.array([x for p in pages for x in p.run_links], float)
        depth = np.zeros(self.n, np.int64)
        self.levels = [np.flatnonzero(self.parent < 0)]
        children = np.flatnonzero(self.parent >= 0)
        order = np.argsort(self.parent[children], kind="stable")
        self.children, self.child_parent = children[order], self.parent[children][order]
        # parents come before children in page order, so one pass over sorted nodes gives depths level by level
        now, level = self.levels[0], 0
        while len(now):
            lo, hi = np.searchsorted(self.child_parent, now, "left"), np.searchsorted(self.child_parent, now, "right")
            many = hi - lo
            at = np.repeat(lo - np.concatenate(([0], np.cumsum(many)[:-1])), many) + np.arange(many.sum())
            now = self.children[at]
            level += 1
            depth[now] = level
            if len(now):
                self.levels.append(now)
        self.depth = depth

    def up(self, own: np.ndarray) -> np.ndarray:
        """Sums over subtrees."""
        out = own.astype(float).copy()
        for nodes in self.levels[:0:-1]:
            np.add.at(out, self.parent[nodes], out[nodes])
        return out

    def down(self, own: np.ndarray) -> np.ndarray:
        """Sums over ancestors, the node left out."""
        out = np.zeros(self.n)
        for nodes in self.levels[1:]:
            out[nodes] = out[self.parent[nodes]] + own[self.parent[nodes]]
        return out

    def features(self) -> np.ndarray:
        n = self.n
        length = np.array([len(t) for t in self.run_text], float)
        marks = np.array([t.count(".") + t.count("!") + t.count("?") + t.count(",") for t in self.run_text], float)
        spaces = np.array([t.count(" ") + 1 for t in self.run_text], float)
        own_text = np.bincount(self.run_owner, length, n) if n else length
        text, links = self.up(own_text), self.up(np.bincount(self.run_owner, self.run_links, n))
        sentence, words, runs = (self.up(np.bincount(self.run_owner, v, n)) for v in (marks, spaces, np.ones(len(length))))
        tags = self.up(self.inline + 1)
        paragraphs = self.up(self.kind == _KIND["p"])
        articles = self.up((self.kind == _KIND["article"]) | (self.kind == _KIND["main"]))
        above_article = self.down((self.kind == _KIND["article"]) | (self.kind == _KIND["main"]))
        aside = np.isin(self.kind, _ASIDE_KINDS)
        above_aside = self.down(aside)
        above_good, above_bad = self.down(self.good), self.down(self.bad)
        below_bad = self.up(self.bad + aside) - self.bad - aside
        root = self.base[:-1][self.page]
        whole = np.maximum(text[root], 1)
        before = np.zeros(n)
        if n:
            running = np.cumsum(own_text) - own_text
            before = (running - running[root]) / whole
        has = self.parent >= 0
        siblings = np.zeros(n)
        place = np.zeros(n)
        if len(self.children):
            first = np.searchsorted(self.child_parent, self.child_parent, "left")
            last = np.searchsorted(self.child_parent, self.child_parent, "right")
            siblings[self.children] = last - first
            place[self.children] = np.arange(len(self.children)) - first
        parent = np.where(has, self.parent, np.arange(n))
        kinds = (self.kind[:, None] == np.arange(len(_GROUPS))).astype(float)
        safe = np.maximum(text, 1)
        more = [self.good, self.bad, self.named, above_good, above_bad, below_bad, above_article, above_aside, articles, self.depth, siblings, place, np.log1p(text), links / safe, text / tags, sentence / safe * 100, words / np.maximum(runs, 1), paragraphs, runs, text / whole, before, text / np.maximum(text[parent], 1), links[parent] / np.maximum(text[parent], 1), own_text / safe]
        return np.concatenate([kinds, np.stack([np.asarray(m, float) for m in more], axis=1)], axis=1)

    def decode(self, p: np.ndarray) -> np.ndarray:
        """For each run: is it article? p: probability of each node."""
        p = np.clip(p, 0.01, 0.99)
        heavy = self.up(np.bincount(self.run_owner, np.ones(len(self.run_owner)), self.n)) > 0
        yes, no = np.where(heavy, np.log(p), 0.0), np.where(heavy, np.log(1 - p), 0.0)
        own = np.bincount(self.run_owner, np.ones(len(self.run_owner)), self.n) > 0
        all_in, all_out = self.up(yes), self.up(no)
        mixed = np.where(own, np.maximum(yes, no), np.where(heavy, np.log(0.5), 0.0))
        best = np.zeros(self.n)
        inner = np.zeros(self.n)
        for nodes in self.levels[::-1]:
            split = inner[nodes] + mixed[nodes]
            best[nodes] = np.maximum(split, np.maximum(all_in[nodes], all_out[nodes]))
            up = nodes[self.parent[nodes] >= 0]
            np.add.at(inner, self.parent[up], best[up])
        state = np.zeros(self.n, np.int8)  # 1 in, -1 out, 0 mixed
        for nodes in self.levels:
            above = np.where(self.parent[nodes] >= 0, state[np.maximum(self.parent[nodes], 0)], 0)
            split = inner[nodes] + mixed[nodes]
            free = np.where((all_in[nodes] >= split) & (all_in[nodes] >= all_out[nodes]), 1, np.where(all_out[nodes] >= split, -1, 0))
            state[nodes] = np.where(above != 0, above, free)
        chosen = np.where(state == 0, yes > no, state == 1)
        return chosen[self.run_owner]


@functools.lru_cache(maxsize=2)
def model(pages: int = TRAIN_PAGES, seed: int = 13) -> Forest:
    """Train on made-up pages: a node's label is whether most of its text is article."""
    made = [read(h) for h in html_sample.pages(pages, seed)]
    batch = Batch(made)
    good = np.array([t.count(html_sample.IN) for t in batch.run_text], float)
    bad = np.array([t.count(html_sample.OUT) for t in batch.run_text], float)
    batch.run_text = [t.replace(html_sample.IN, "").replace(html_sample.OUT, "") for t in batch.run_text]
    batch.run_links = np.minimum(batch.run_links, [len(t) for t in batch.run_text])
    good, bad = batch.up(np.bincount(batch.run_owner, good, batch.n)), batch.up(np.bincount(batch.run_owner, bad, batch.n))
    some = good + bad > 0
    share = good[some] / (good + bad)[some]
    weight = np.abs(share - 0.5) * 2 + 0.05
    return train(batch.features()[some], (share > 0.5).astype(float), trees=80, depth=5, weight=weight)


def extract(html: list[str | None], forest: Forest) -> list[str]:
    """The main text of each page."""
    pages = [read(h) if h else Page([""], [-1], [[]], [0]) for h in html]
    if not pages:
        return []
    batch = Batch(pages)
    if not batch.run_text:
        return [""] * len(pages)
    keep = batch.decode(forest.probability(batch.features()))
    out: list[list[str]] = [[] for _ in pages]
    for run, page, text in zip(keep, batch.page[batch.run_owner], batch.run_text, strict=True):
        if run:
            out[page].append(text)
    return ["\n\n".join(x) for x in out]


def extract_pages(pages: DataFrame, page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """One row per page: page_id, url, text, n_chars."""
    forest = model()

    def run(batches):
        for whole in batches:
            for batch in slices(whole, "html"):
                text = extract(batch.column(2).to_pylist(), forest)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["page_id", "url", "text", "n_chars"])

    own = pages.select(F.col(page_id).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), F.col(html).alias("html"))
    return own.mapInArrow(run, "page_id long, url string, text string, n_chars long")
