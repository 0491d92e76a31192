"""Operators against brute force on small fixtures with nulls, empty, long and repeated texts, and clashing columns."""

from __future__ import annotations

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from regroup.llm import decontaminate, exact_dedup, html_extract, html_sample, language_id, mixing, near_dedup, pii, quality, repeats, token_counts
from regroup.llm.gbt import train
from regroup.llm.suffix_array import suffix_array

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, fp string, component string, node int"


@pytest.fixture(scope="module")
def rows():
    r = random.Random(4)
    word = lambda: "".join(r.choice("abcdeé") for _ in range(r.randint(1, 6)))
    text = lambda n: " ".join(word() for _ in range(n))
    base = text(120)
    bodies = [None, "", "   ", "one", base, base, base + "  ", base.replace(" ", "\t"), base + " tail", text(4000), text(3)]
    passage = text(110)
    bodies += [text(20) + " " + passage + " " + text(20) for _ in range(12)] + ["z" * 1500, "ab" * 700]
    bodies += [" ".join(w if r.random() > 0.05 else word() for w in base.split()) for _ in range(30)]
    out = [(i, b, ("en", "de", None)[i % 3], ("s1", "s0", None)[i % 3], 0, "x", "y", 1) for i, b in enumerate(bodies)]
    return out + [out[4], out[9]]  # repeated rows


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_exact_dedup(docs, rows):
    norm = [re.sub(r"[ \t-\r]+", " ", r[1] or "") for r in rows]
    for r in exact_dedup.exact_duplicates(docs).collect():
        own = norm[[x[0] for x in rows].index(r.doc_id)]
        group = [x[0] for x, n in zip(rows, norm, strict=True) if n == own]
        assert (r.keep_id, r.group_size, r.kept) == (min(group), len(group), r.doc_id == min(group))
    kept = exact_dedup.exact_dedup(docs)
    assert sorted(r.doc_id for r in kept.collect()) == sorted({min(x[0] for x, m in zip(rows, norm, strict=True) if m == n) for n in norm})
    assert kept.columns == docs.columns


def test_counting_quotient_filter_is_lossless():
    r = np.random.default_rng(0)
    parts = [r.integers(0, 2**64, 500, dtype=np.uint64) for _ in range(3)] + [np.repeat(np.array([7, 2**63], np.uint64), 400)]
    whole = exact_dedup.CountingQuotientFilter.merged([exact_dedup.CountingQuotientFilter.from_bytes(exact_dedup.CountingQuotientFilter.of(p).to_bytes()) for p in parts])
    want = np.unique(np.concatenate(parts), return_counts=True)
    assert (whole.prints() == want[0]).all() and (whole.counts == want[1]).all()


@pytest.mark.parametrize("few", [32, 1])
def test_near_dedup(docs, rows, few, monkeypatch):
    monkeypatch.setattr(near_dedup, "FEW", few)
    monkeypatch.setattr(near_dedup, "UNIT", 7)
    sets = []
    for r in rows:
        w = [x for x in re.split(r"[ \t-\r]+", (r[1] or "").translate({i: i + 32 for i in range(65, 91)})) if x]
        sets.append({" ".join(w[i : i + 2]) for i in range(len(w) - 1)} if len(w) > 1 else set(w))
    comp = [r[0] for r in rows]
    changed = True
    while changed:
        changed = False
        for i in range(len(rows)):
            for j in range(len(rows)):
                inter = len(sets[i] & sets[j])
                if inter and 100 * inter >= 80 * len(sets[i] | sets[j]) and comp[i] > comp[j]:
                    comp[i], changed = comp[j], True
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in near_dedup.similar_components(docs, words=2).collect()}
    assert got == {r[0]: (len(s), c, c == r[0]) for r, s, c in zip(rows, sets, comp, strict=True)}


def _repeated(sequences, owners, length):
    """Of each sequence, which symbols a string covers that another owner has too."""
    seen: dict = {}
    for s, o in zip(sequences, owners, strict=True):
        for i in range(len(s) - length + 1):
            seen.setdefault(s[i : i + length], set()).add((o, i) if isinstance(o, int) else o)
    out = []
    for s in sequences:
        gone = np.zeros(len(s), bool)
        for i in range(len(s) - length + 1):
            if len(seen[s[i : i + length]]) > 1:
                gone[i : i + length] = True
        out.append(gone)
    return out


@pytest.mark.parametrize("sorted_rows", [repeats.SORTED_ROWS, 3])
def test_repeats(docs, rows, sorted_rows, monkeypatch):
    monkeypatch.setattr(repeats, "SORTED_ROWS", sorted_rows)
    raw = [(r[1] or "").encode() for r in rows]
    said = [tuple(re.findall(r"[^ \t-\r]+", r[1] or "")) for r in rows]
    gone = _repeated(raw, range(len(rows)), 400)
    passages = _repeated(said, [(r[0], r[1]) for r in rows], 50)
    want = set()
    for r, b, g, p in zip(rows, raw, gone, passages, strict=True):
        spans = int((np.diff(np.concatenate(([0], g.astype(int)))) == 1).sum())
        want.add((r[0], len(b), int(g.sum()), spans, hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~g])).hexdigest(), int(p.sum())))
    assert {tuple(r) for r in repeats.repeats_digest(docs).collect()} == want
    left = {(r.doc_id, bytes(r.content)) for r in repeats.remove_repeats(docs).collect()}
    assert left == {(r[0], bytes(np.frombuffer(b, np.uint8)[~g])) for r, b, g in zip(rows, raw, gone, strict=True)}


def test_repeats_of_made_texts(spark):
    """Shared passages at every offset, periodic texts, repeats inside one text, and a passage that most texts share."""
    r = random.Random(9)
    text = lambda n: " ".join("".join(r.choice("abcd") for _ in range(r.randint(1, 9))) for _ in range(n))
    hot, other = text(130), text(100)
    bodies = [text(r.randint(0, 60)) + hot[r.randint(0, 40) : 640 - r.randint(0, 40)] + text(r.randint(0, 60)) for _ in range(60)]
    bodies += [text(9) + other[k:] for k in range(0, 60, 7)] + [("xyz" * 200)[k:] for k in range(4)] + ["q" * 900, other + " " + other, None, "", "word " * 120]
    table = [(i if i % 17 else None, b) for i, b in enumerate(bodies)]
    raw = [(b or "").encode() for b in bodies]
    gone = _repeated(raw, range(len(raw)), 400)
    passages = _repeated([tuple(b.split()) for b in (x or "" for x in bodies)], [(i, b) for i, b in table], 50)
    want = sorted((-1 if i is None else i, len(b), int(g.sum()), int(p.sum())) for (i, _), b, g, p in zip(table, raw, gone, passages, strict=True))
    got = repeats.repeats_digest(spark.createDataFrame(table, "doc_id long, text string")).collect()
    assert sorted((-1 if x.doc_id is None else x.doc_id, x.n_bytes, x.n_removed, x.n_passage_words) for x in got) == want


def test_suffix_array():
    r = np.random.default_rng(1)
    for _ in range(400):
        a = r.integers(0, int(r.integers(1, 5)), int(r.integers(0, 50)))
        own = a.tolist()
        assert suffix_array(a).tolist() == sorted(range(len(own)), key=lambda i: own[i:])


def test_mixing(docs, rows):
    out = mixing.mixture_digest(docs, block_docs=8).collect()
    assert len(out) == len(rows)
    size = lambda t: len(re.findall(r"[^ \t-\r]+", t or ""))
    per: dict = {}
    for r in rows:
        per[r[3]] = per.get(r[3], 0) + size(r[1])
    order = sorted([s for s in per if s is not None]) + [None]
    total, free, goal = sum(per.values()), list(order), {}
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    while True:
        rest = total - sum(goal.values())
        share = {s: rest * weight[s] / sum(weight[x] for x in free) for s in free}
        over = [s for s in free if share[s] > 3 * per[s]]
        if not over:
            goal |= share
            break
        goal |= {s: 3.0 * per[s] for s in over}
        free = [s for s in free if s not in over]
    source = {r[0]: r[3] for r in rows}
    taken: dict = {}
    for r in out:
        assert r.taken <= 3 * r["size"] and abs(r.target - goal[source[r.doc_id]]) < 1e-6 and r.source_size == per[source[r.doc_id]]
        taken[source[r.doc_id]] = taken.get(source[r.doc_id], 0) + r.taken
    assert all(abs(taken[s] - goal[s]) <= 1 for s in goal)
    assert sorted(map(str, out)) == sorted(map(str, mixing.mixture_digest(docs.repartition(3), block_docs=8).collect()))
    made = mixing.mix(docs, block_docs=8).collect()
    assert sum(r.words for r in made) == sum(r.taken for r in out) and all(size(r.text) == r.words for r in made)


def test_splitting_tree_is_exact(spark):
    quotas = spark.createDataFrame([(0, 37), (1, 0), (2, 5)], "rank int, draws long")
    got = mixing.splitting_tree(quotas, 8).groupBy("rank").agg(F.sum("draws").alias("n")).collect()
    assert {r["rank"]: r.n for r in got} == {0: 37, 1: 0, 2: 5}
    per = [r.n for r in mixing.splitting_tree(quotas, 8).groupBy("shard").agg(F.sum("draws").alias("n")).collect()]
    assert max(per) - min(per) <= 1


def _luhn(d):
    return sum(x if i % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for i, x in enumerate(map(int, reversed(d)))) % 10 == 0


def test_pii_base_spans(spark):
    r = random.Random(3)
    texts = [None, "", "a@b.c_x@y.z 001.2.3.4.5.6.7.8 1.2.3.256", "4" * 3000, "tel +1 (212) 555-1234 x", "joe [at] ex [dot] com"]
    texts += ["".join(r.choice("ab.@-_+%0123456789 ()12.4é\x01") for _ in range(r.randint(0, 70))) for _ in range(400)]
    got = {x.doc_id: x for x in pii.digest(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    pats = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    for i, t in enumerate(texts):
        spans = []
        for k, (kind, p) in enumerate(pats.items()):
            for m in re.finditer(p, t or ""):
                d = re.sub("[^0-9]", "", m.group())
                ok = {"email": lambda: True, "ip": lambda m=m: all(int(x) <= 255 for x in m.group().split(".")), "card": lambda d=d: 12 <= len(d) <= 19 and _luhn(d), "phone": lambda d=d: 9 <= len(d) <= 15}[kind]()
                if ok:
                    spans.append((m.start(), k, f"{kind}:{m.start()}:{m.end()}"))
        import hashlib

        listed = [s for *_, s in sorted(spans)]
        assert got[i].base_sha256 == hashlib.sha256(",".join(listed).encode()).hexdigest()
        assert set(listed) <= set(got[i].spans.split(","))


def test_language_id(spark):
    r = random.Random(5)
    make = lambda parts: " ".join("".join(r.choice(parts) for _ in range(3)) for _ in range(40))
    langs = {"aa": ("the", "ing", "er"), "bb": ("ção", "os", "que"), "cc": ("sch", "ü", "keit")}
    rows = [(i, make(langs[k]), k) for i, k in enumerate(list(langs) * 120)] + [(1000, None, "aa"), (1001, "123 !?", "aa"), (1002, make(langs["aa"]) * 300, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    out = {x.doc_id: x for x in language_id.identify(df).collect()}
    held = [x for x in rows if x[0] < 1000 and zlib.crc32(str(x[0]).encode()) % 5 == 0]
    assert all(out[x[0]].held_out for x in held)
    assert sum(out[x[0]].lang_pred == x[2] for x in held) >= 0.95 * len(held)
    assert (out[1000].lang_pred, out[1001].lang_pred, out[1002].lang_pred) == ("und", "und", "aa")


def test_decontaminate(spark):
    r = random.Random(6)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(r.randint(2, 7)))
    items = [(i, " ".join(word() for _ in range(30))) for i in range(5)] + [(9, None), (10, "short")]
    text = lambda: " ".join(word() for _ in range(60))
    edited = items[2][1][:40] + "#" + items[2][1][42:90] + "zz" + items[2][1][90:]
    rows = [(0, text()), (1, text() + " " + items[1][1].upper() + " " + text()), (2, text() + "\n" + edited.replace(" ", "\n") + " " + text()), (3, None), (4, ""), (5, items[3][1][:60])]
    docs, bench = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    got = {(x.doc_id, x.item_id): x.distance for x in decontaminate.contaminated(docs, bench).collect()}
    assert set(got) == {(1, 1), (2, 2)} and got[1, 1] == 0 and 0 < got[2, 2] <= 6
    assert sorted(x.doc_id for x in decontaminate.decontaminate(docs, bench).collect()) == [0, 3, 4, 5]
    for _ in range(60):
        a, b = ("".join(r.choice("abc") for _ in range(r.randint(1, n))) for n in (8, 14))
        prev = [0] * (len(b) + 1)
        for i, ca in enumerate(a):
            cur = [i + 1]
            for j, cb in enumerate(b):
                cur.append(min(prev[j] + (ca != cb), prev[j + 1] + 1, cur[-1] + 1))
            prev = cur
        assert decontaminate.best_match(a, b)[0] == min(prev)


def test_token_counts(docs, rows):
    pieces = {"▁": -3.0, "a": -2.0, "b": -2.0, "ab": -2.5, "▁a": -1.0, "cd": -1.5, "▁abc": -4.0, "é": -3.0, "e": -2.0}
    floor = min(pieces.values()) - 10

    def best(w):
        score = [(0.0, 0)]
        for e in range(1, len(w) + 1):
            n = len(w[e - 1].encode())
            c = (score[e - 1][0] + floor * n, score[e - 1][1] + n)
            for b in range(e):
                p = pieces.get(w[b:e])
                if p is not None and score[b][0] + p > c[0]:
                    c = (score[b][0] + p, score[b][1] + 1)
            score.append(c)
        return score[-1][1]

    got = {r.doc_id: r.n_tokens for r in token_counts.token_counts(docs, pieces).collect()}
    for r in rows:
        t = r[1] or ""
        t = " " + t if t and t[0] not in " \t\n" else t
        if len(t) < 3000:
            assert got[r[0]] == sum(best(w.replace(" ", "▁")) for w in re.findall(r" ?[^ \t-\r]+|[ \t-\r]", t))


def test_html_extraction(spark):
    made = html_sample.pages(60, seed=77)
    forest = html_extract.model()
    good = bad = missed = 0
    for page in made:
        text = html_extract.extract([page], forest)[0]
        whole = re.sub(r"<button.*?</button>", "", page).count(html_sample.IN)
        good, bad, missed = good + text.count(html_sample.IN), bad + text.count(html_sample.OUT), missed + whole - text.count(html_sample.IN)
    assert bad < 0.02 * good and missed < 0.02 * good
    odd = [None, "", "<p", "<script>x</script>", "<article><p>a &amp; b<p>c\n d<br>e</article>", "no tags at all"]
    rows = {r.page_id: r.text for r in html_extract.extract_pages(spark.createDataFrame([(i, "u", h) for i, h in enumerate(odd)], "page_id long, url string, html string")).collect()}
    assert rows[0] == rows[1] == rows[3] == "" and rows[4] == "a & b\n\nc d e"


def test_quality_and_boosting(spark):
    r = random.Random(8)
    fine = lambda: " ".join("".join(r.choice("abcdefg") for _ in range(r.randint(2, 8))) for _ in range(60)) + "."
    junk = lambda: " ".join("".join(r.choice("ab") for _ in range(4)) + "###" for _ in range(60))
    rows = [(i, fine() if i % 3 else junk()) for i in range(600)] + [(900, None), (901, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(600)] + [(5000, 1), (None, 0)], "doc_id long, quality int")
    out = {x.doc_id: x for x in quality.score(docs, quality.fit(docs, labels)).collect()}
    held = [i for i in range(600) if out[i].held_out]
    assert sum(out[i].predicted == int(i % 3 > 0) for i in held) >= 0.97 * len(held) and 0 <= out[900].score <= 1
    x = np.random.default_rng(2).normal(size=(2000, 3))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.5)).astype(float)
    assert ((train(x, y).probability(x) > 0.5) == y).mean() > 0.95


def test_empty_tables(spark, empty):
    labels = spark.createDataFrame([], "doc_id long, quality int")
    bench = spark.createDataFrame([], "item_id long, text string")
    assert exact_dedup.exact_duplicates(empty).count() == 0
    assert near_dedup.similar_components(empty).count() == 0
    assert repeats.repeats_digest(empty).count() == 0
    assert mixing.mixture_digest(empty).count() == 0
    assert pii.digest(empty).count() == 0
    assert language_id.identify(empty).count() == 0
    assert decontaminate.contaminated(empty, bench).count() == 0
    assert token_counts.token_counts(empty, {"a": -1.0}).count() == 0
    assert quality.score(empty, quality.fit(empty, labels)).count() == 0
