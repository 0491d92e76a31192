"""Naive twins of the vectorised operators, hand-written cases, and the corpus pipeline from end to end."""

from __future__ import annotations

import math
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from regroup.llm import decontaminate, html_extract, language_id, mixing, near_dedup, pii, quality, token_counts
from regroup.llm.common import free_name
from regroup.llm.gbt import train
from regroup.llm.textkit import BYTE_CODES, utf8


def _texts(n: int = 40) -> list[str]:
    r = random.Random(12)
    word = lambda: "".join(r.choice("abcdeéß#!.") for _ in range(r.randint(1, 9)))
    made = [" ".join(word() for _ in range(r.randint(1, 200))) for _ in range(n)]
    return made + ["", "x", "A line.\nA line.\n\tb\n", "é" * 700, " ", "word " * 4000]


def _columns(texts):
    import pyarrow as pa

    return utf8(pa.array(texts, pa.string()))


def test_network_against_a_naive_forward_pass():
    model = language_id.train([t * 3 for t in ("the cat and", "der hund und", "el gato y")] * 30, ["en", "de", "es"] * 30, epochs=3)
    texts = [t for t in _texts() if t]
    got = language_id.apply_model(model, model.fused(), *_columns(texts))
    for i, text in enumerate(texts[:25]):
        raw = text.encode()
        total, weight = np.zeros(len(model.labels)), 0.0
        for at in range(0, len(raw), language_id.WINDOW):
            win = raw[at : at + language_id.WINDOW].ljust(language_id.WINDOW, b"\0")
            hidden = []
            for w in language_id.WIDTHS:
                span = [sum(model.tables[w][j][win[p + j]] for j in range(w)) for p in range(language_id.WINDOW - w + 1)]
                hidden.append(np.max(span, axis=0))
            hidden = np.maximum(np.concatenate(hidden) + model.bias, 0)
            letters = sum(c > 127 or chr(c).isalpha() for c in win) + 1e-3
            total, weight = total + letters * (hidden @ model.out + model.out_bias), weight + letters
        e = np.exp(total / weight - (total / weight).max())
        assert np.abs(e / e.sum() - got[i]).max() < 0.02  # tables are in 16-bit fixed point


def test_statistics_against_naive_ones():
    texts = _texts()
    got = quality.statistics(*_columns(texts))
    col = {name: i for i, name in enumerate(quality.FEATURES)}
    for row, text in zip(got, texts, strict=True):
        raw = text.encode()
        words = [w for w in re.split(rb"[ \t-\r]+", raw) if w]
        low = [w.lower() for w in words]
        lines = raw.split(b"\n")[: -1 if raw.endswith(b"\n") or not raw else None]
        n = max(1, len(words))
        want = {
            "log_bytes": math.log1p(len(raw)), "log_words": math.log1p(len(words)), "mean_word": sum(map(len, words)) / n, "long_words": sum(len(w) > 14 for w in words) / n, "short_words": sum(len(w) <= 3 for w in words) / n,
            "unique_words": len(set(low)) / n, "unique_pairs": len(set(zip(low, low[1:], strict=False))) / max(n - 1, 1), "top_word": max([low.count(w) for w in set(low)], default=0) / n, "repeated_words": sum(a == b for a, b in zip(low, low[1:], strict=False)) / n,
            "capital_words": sum(65 <= w[0] <= 90 for w in words) / n, "lines": math.log1p(len(lines)), "repeated_lines": 1 - len({x + b"\n" if i < raw.count(b"\n") else x for i, x in enumerate(lines)}) / max(len(lines), 1), "end_mark": float(raw[-1:] in b".!?\"'" and bool(raw)),
            "upper": sum(65 <= c <= 90 for c in raw) / max(len(raw), 1), "high": sum(c > 127 for c in raw) / max(len(raw), 1), "hash": raw.count(b"#") / max(len(raw), 1),
        }
        assert all(abs(row[col[k]] - v) < 1e-9 for k, v in want.items()), (text[:40], {k: (row[col[k]], v) for k, v in want.items() if abs(row[col[k]] - v) >= 1e-9})


def test_forest_against_a_walk_of_each_tree():
    x = np.random.default_rng(4).normal(size=(300, 5))
    forest = train(x, (x[:, 0] + x[:, 3] > 0).astype(float), trees=12, depth=3)
    for row, p in zip(x, forest.probability(x), strict=True):
        score = forest.base
        for feature, cut, value in zip(forest.feature, forest.threshold, forest.value, strict=True):
            node = 0
            while node < len(feature):
                node = 2 * node + (2 if row[feature[node]] > cut[node] else 1)
            score += value[node - len(feature)]
        assert abs(p - 1 / (1 + math.exp(-score))) < 1e-12


def test_quality_cases(spark):
    """Long and null texts, repeated and conflicting labels, clashing columns."""
    r = random.Random(2)
    rows = [(i, ("fine words here. " if i % 2 else "## $$ ") * r.randint(5, 30), 0.5, 9) for i in range(80)] + [(100, "good " * 60_000, 0.1, 9), (101, None, 0.2, 9), (3, "fine words here. ", 0.3, 9)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score double, quality int")
    labels = spark.createDataFrame([(i, i % 2) for i in range(80)] * 2 + [(5, 0), (None, 1), (7, None)], "doc_id long, quality int")
    out = quality.score(docs, quality.fit(docs, labels))
    assert out.columns == ["doc_id", "held_out", "score", "predicted"] and out.count() == len(rows)
    kept = quality.keep_good(docs, labels)
    assert kept.columns == docs.columns and {x.score for x in kept.collect()} <= {0.5, 0.1, 0.2, 0.3}


def test_kept_languages_and_clashing_columns(spark):
    make = {"en": "the house and the road ", "de": "das haus und die straße "}
    rows = [(i, make[k] * 20, k, "mine", float(i)) for i, k in enumerate(["en", "de"] * 60)] + [(500, "12 34 !", "en", "mine", 500.0), (501, None, "en", "mine", 501.0), (502, "the house " * 40_000, None, "mine", 502.0), (3, make["de"] * 20, "de", "mine", 3.0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, lang_pred string, score double")
    kept = language_id.keep_known(docs)
    got = kept.collect()
    assert kept.columns == docs.columns and {x.score for x in got} == {r[4] for r in rows} - {500.0, 501.0}
    assert len(got) == len(rows) - 2 and {x.lang_pred for x in got} == {"mine"}


HANDMADE = {
    "<html><head><title>x</title><body><article><p>One.</p><p>Two words.</p></article>": "One.\n\nTwo words.",
    "<title>x</title><body><main><h1>Head</h1><p>Body &lt;b&gt; &#228;</main>": "Head\n\nBody <b> ä",
    "<article><ul><li>a first item of it<li>b second item of it</ul><p>End of the text.</article>": "a first item of it\n\nb second item of it\n\nEnd of the text.",
    "<article><table><tr><td>cell one text<td>cell two text<tr><td>cell three</table><p>After the table.</article>": "cell one text\n\ncell two text\n\ncell three\n\nAfter the table.",
    "<article><p>Left <b>bold</b> right<script>var a = '<p>no</p>'</script><style>p{}</style><!-- no --><p>Next one here.</article>": "Left bold right\n\nNext one here.",
}


def test_pages_written_by_hand(spark):
    """Optional end tags, references, scripts, and an empty table, repeated rows and clashing columns."""
    rows = [(i, "u", h, "mine") for i, h in enumerate([*HANDMADE, *HANDMADE])]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = html_extract.extract_pages(pages).collect()
    assert {x.page_id: x.text for x in got} == dict(enumerate([*HANDMADE.values()] * 2))
    assert all(x.n_chars == len(x.text) and x.url == "u" for x in got)
    assert html_extract.extract_pages(pages.limit(0)).count() == 0
    footer = "<body><nav><a href=1>Home</a> <a href=2>News</a></nav><article><p>A long sentence that tells the story of it all.</p><p>And one more sentence, to be sure of it.</p></article><footer>Copyright notice</footer>"
    assert html_extract.extract([footer], html_extract.model())[0] == "A long sentence that tells the story of it all.\n\nAnd one more sentence, to be sure of it."


def _least_distance(item: str, text: str) -> int:
    prev = np.zeros(len(text) + 1, int)
    for i, c in enumerate(item):
        cur = np.empty_like(prev)
        cur[0] = i + 1
        for j, d in enumerate(text):
            cur[j + 1] = min(prev[j] + (c != d), prev[j + 1] + 1, cur[j] + 1)
        prev = cur
    return int(prev.min())


def test_decontamination_against_all_alignments(spark):
    """Every document and item by dynamic programming; repeated rows, equal items, clashing columns."""
    r = random.Random(21)
    word = lambda: "".join(r.choice("abcde") for _ in range(r.randint(2, 6)))
    items = [(i, " ".join(word() for _ in range(r.randint(6, 12)))) for i in range(6)]
    items += [(7, items[0][1]), (8, None)]

    def hurt(t: str, k: int) -> str:
        for _ in range(k):
            at = r.randrange(len(t))
            t = t[:at] + r.choice(["", "x", t[at] + "y"]) + t[at + 1 :]
        return t

    filler = lambda: " ".join(word() for _ in range(6))
    rows = [(i, f"{filler()} {hurt(items[i % 6][1], i // 6)} {filler()}", 9) for i in range(30)] + [(40, None, 9), (41, "", 9)]
    rows += [rows[0]]
    docs, bench = spark.createDataFrame(rows, "doc_id long, text string, item_id long"), spark.createDataFrame(items, "item_id long, text string")
    got = sorted((x.doc_id, x.item_id, x.distance) for x in decontaminate.contaminated(docs, bench).collect())
    want = []
    for d, t, _ in rows:
        for i, item in items:
            body, told = decontaminate.normal(t or ""), decontaminate.normal(item or "")
            if told and body and len(told) >= decontaminate.MIN_CHARS:
                n = _least_distance(told, body)
                if n <= int(decontaminate.ERROR_RATE * len(told)):
                    want.append((d, i, n))
    assert got == sorted(want) and {x[2] for x in want} > {0, 1}
    kept = decontaminate.decontaminate(docs, bench)
    assert kept.columns == docs.columns and sorted(x.doc_id for x in kept.collect()) == sorted(d for d, *_ in rows if d not in {w[0] for w in want})


def test_hypergeometric_law(spark):
    for good, everything, sample in ((300, 1000, 500), (7, 1000, 500), (999, 1000, 2), (4000, 9000, 4500), (1, 2, 1)):
        rows = spark.range(4000).select(mixing.hypergeometric(F.lit(good).cast("long"), F.lit(everything).cast("long"), F.lit(sample).cast("long"), F.col("id")).alias("x"))
        got = np.array([x.x for x in rows.collect()])
        assert got.min() >= max(0, sample - (everything - good)) and got.max() <= min(good, sample)
        mean = sample * good / everything
        spread = math.sqrt(mean * (1 - good / everything) * (everything - sample) / (everything - 1))
        assert abs(got.mean() - mean) < 4 * spread / math.sqrt(len(got)) + 1e-9 and (spread < 1 or abs(got.std() / spread - 1) < 0.06)
        for k in range(max(0, int(mean - spread)), int(mean + spread) + 1, max(1, int(spread / 2))):
            p = math.comb(good, k) * math.comb(everything - good, sample - k) / math.comb(everything, sample) if k <= good and sample - k <= everything - good else 0.0
            assert abs((got == k).mean() - p) < 5 * math.sqrt(max(p, 1e-4) / len(got))


def test_large_quotas_need_no_long_lists(spark):
    quotas = spark.createDataFrame([(0, 3_000_000_000), (1, 5), (2, 1_000_000)], "rank int, draws long")
    got = mixing.splitting_tree(quotas, 4).collect()
    assert {r: sum(x.draws for x in got if x["rank"] == r) for r in range(3)} == {0: 3_000_000_000, 1: 5, 2: 1_000_000}


def test_mix_keeps_columns_that_clash(spark):
    docs = spark.createDataFrame([(i, "a b c d " * 9, "s", "mine", i) for i in range(20)], "doc_id long, text string, source string, shard string, words int")
    out = mixing.mix(docs, block_docs=4)
    assert out.columns == [*docs.columns, "mix_shard", "epoch", "mix_words", "position_key"] and {x.shard for x in out.collect()} == {"mine"}
    assert free_name("A", ["a", "mix_a"]) == "mix_mix_A"


def test_token_counts_with_a_public_vocabulary(spark):
    """A vocabulary file as it is: probabilities by rank, and counts of long texts, of scripts it lacks and of repeated rows by plain dynamic programming."""
    pieces = token_counts.read_pieces(token_counts.default_vocabulary())
    assert len(pieces) > 30_000 and abs(sum(math.exp(x) for x in pieces.values()) - 1) < 1e-9 and max(map(len, pieces)) < 40
    r = random.Random(3)
    words = ["the", "House", "größer", "naïve", "12345", "foo_bar()", "数学", "\u0b95", "supercalifragilistic", "a" * 60]
    texts = [" ".join(r.choice(words) for _ in range(1500)), " leading", "x\t\ty\n", "  ", "", None, "the", "the"]
    got = {x.doc_id: x.n_tokens for x in token_counts.token_counts(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), pieces).collect()}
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

    seen: dict[str, int] = {}
    for i, t in enumerate(texts):
        t = t or ""
        t = " " + t if t and t[0] not in " \t\n" else t
        cut = [w.replace(" ", token_counts.GAP) for w in re.findall(r" ?[^ \t-\r]+|[ \t-\r]", t)]
        for w in set(cut) - set(seen):
            seen[w] = best(w)
        assert got[i] == sum(seen[w] for w in cut), i


def test_pii_adds_and_refuses(spark):
    """A secret and an obfuscated address are added, a number that fails its check and a path are not; base spans stay."""
    r = random.Random(31)
    hexed = lambda: "".join(r.choice("0123456789abcdef") for _ in range(40))
    number = lambda ok: next(d for d in iter(lambda: "4" + "".join(r.choice("0123456789") for _ in range(15)), "") if _luhn(d) == ok)
    rows = [f'set token = "{hexed()}" now' for _ in range(30)] + [f"pay {number(True)} today" for _ in range(30)] + [f"part {number(False)} here" for _ in range(30)]
    rows += [f"write to ann{i}@site{i}.com please" for i in range(30)] + ["write to joe [at] site [dot] com please"] * 4 + ["see docs/2024/01/index-page/part-two_three/4 there"] * 3
    rows += [f"cards {number(True)} {number(True)} on one line"]
    out = {x.doc_id: x for x in pii.digest(spark.createDataFrame([(i, t) for i, t in enumerate(rows)] * 2, "doc_id long, text string")).collect()}
    for i, t in enumerate(rows):
        kinds = [x.split(":")[0] for x in out[i].spans.split(",") if x]
        if "token" in t:
            at = t.index('"') + 1
            assert out[i].spans == f"secret:{at}:{at + 40}" and out[i].n_secret == 1
        elif t.startswith("pay"):
            assert kinds == ["card"] and out[i].n_card == 1
        elif t.startswith("cards"):  # the base pattern reads both as one number, which fails
            assert kinds == ["card", "card"] and out[i].n_card == 0
        elif t.startswith("part") or t.startswith("see"):
            assert not kinds and out[i].n_spans == 0
        elif "[at]" in t:
            assert kinds == ["email"] and out[i].n_email == 0 and out[i].n_spans == 1
        else:
            assert kinds == ["email"] and out[i].n_email == 1
    red = [x.text for x in pii.redact(spark.createDataFrame([(1, rows[0]), (2, rows[95])], "doc_id long, text string")).collect()]
    assert len(red) == 2 and "<email>" in red[1]


def test_pii_places_in_long_texts(spark):
    text = "é a@b.cc " * 3000
    row = pii.digest(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert row.n_email == 3000 and row.spans.split(",")[-1] == f"email:{2999 * 9 + 2}:{2999 * 9 + 8}"


def _luhn(d):
    return sum(x if i % 2 == 0 else (2 * x - 9 if x > 4 else 2 * x) for i, x in enumerate(map(int, reversed(d)))) % 10 == 0


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    """Documents with planted exact and near copies, benchmark passages and a row without letters, as a folder of tables."""
    r = random.Random(44)
    words = {k: ["".join(r.choice(a) for _ in range(r.randint(2, 8))) for _ in range(400)] for k, a in {"en": "thersandoi", "fr": "éèlaoueux"}.items()}
    text = lambda k, n: " ".join(r.choice(words[k]) for _ in range(n))
    items = [(i, text("en", 40)) for i in range(5)]
    rows, planted = [], {"exact": [], "near": [], "leak": [], "odd": []}
    for i in range(300):
        k = "en" if i % 3 else "fr"
        rows.append([i, text(k, 120), k, f"s{i % 3}", 0])
    for i in range(20):
        rows.append([1000 + i, rows[i][1].replace(" ", "  "), rows[i][2], "s0", 0])
        planted["exact"].append(1000 + i)
        near = rows[40 + i][1].split()
        near[60 + i] = "changed"
        rows.append([2000 + i, " ".join(near), rows[40 + i][2], "s1", 0])
        planted["near"].append(2000 + i)
        rows.append([3000 + i, text("en", 50) + " " + items[i % 5][1].upper() + " " + text("en", 50), "en", "s2", 0])
        planted["leak"].append(3000 + i)
    rows.append([4000, "123 ...", "en", "s0", 0])
    planted["odd"].append(4000)
    folder = tmp_path_factory.mktemp("corpus")
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return str(folder), rows, planted


def test_pipeline(spark, corpus):
    """Each stage drops what was planted for it, and nothing else; the mix tells of all that is left."""
    import corpus_pipeline as cp

    folder, rows, planted = corpus
    left = {r[0] for r in rows}
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    columns = docs.columns
    for (name, step), kind in zip(cp.STAGES[:-1], ("odd", "exact", "near", "leak"), strict=True):
        docs = cp.stage(step(spark, docs, folder), name)
        now = {r.doc_id for r in docs.select("doc_id").collect()}
        assert docs.columns == columns and left - now == set(planted[kind]), name
        left = now
    out = cp.run(spark, folder).collect()
    assert {r.doc_id for r in out} == left and len(out) == len(left)
    sizes = {r[0]: len(r[1].split()) for r in rows}
    assert all(r["size"] == sizes[r.doc_id] and r.taken <= 3 * r["size"] for r in out)


def test_recall_of_near_copies(spark):
    """All pairs by brute force: every link of five-word shingles at 0.8 or more is found."""
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(5))
    rows = []
    for b in range(12):
        base = [word() for _ in range(150)]
        for c in range(5):
            own = list(base)
            for _ in range(c):
                own[r.randrange(len(own))] = word()
            rows.append((b * 10 + c, " ".join(own)))
    sets = {d: {tuple(t.split()[i : i + 5]) for i in range(len(t.split()) - 4)} for d, t in rows}
    links = [(a, b) for a in sets for b in sets if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])]
    got = {x.doc_id: x.component_id for x in near_dedup.similar_components(spark.createDataFrame(rows, "doc_id long, text string"), words=5).collect()}
    assert len(links) > 40 and all(got[a] == got[b] for a, b in links)
    assert BYTE_CODES.dtype == np.uint64
