"""Cases that operators once got wrong."""

from __future__ import annotations

from regroup.llm import decontaminate, exact_dedup, html_tree, near_dedup


def test_html_head_may_end_without_its_tag():
    for page in ("<html><head><title>x</title><body><p>hi</p>", "<head><meta a=b><p>hi</p></head>", "<head><title>x</title>hi", "<head><link><div></head>hi</div>", "<head></body>hi", "<p>hi<head></p>"):
        assert html_tree.read(page).run_text == ["hi"], page
    assert html_tree.read("<head> <title>x</title><style>p</style> <noscript><p>no</p></noscript></head><body>hi").run_text == ["hi"]


def test_short_benchmark_items_match_as_whole_words():
    hits = lambda items, text: {x[0] for x in decontaminate.Matcher(list(enumerate(items))).matches(text)}
    items = ["What is 2+2?", "cat", "", None, " ", "数学", "abcdefghijklmnopqr"]
    assert hits(items, "So: what  IS 2+2? I ask") == {0}
    assert hits(items, "concatenate cats") == set() and hits(items, "concat, (cat)") == {1} and hits(items, "cat") == {1}
    assert hits(items, "我爱数学吗") == {5} and hits(items, "xx abcdefghiXklmnopqr") == set()


def test_verdicts_hold_where_ids_are_null_or_repeat(spark):
    base = [f"w{i}" for i in range(100)]
    near = " ".join([*base[:-1], "end"])
    rows = [(3, " ".join(base), "a"), (7, "a clean text of its own", "b"), (7, near, "c"), (None, near + "s", "d"), (None, "another text", "e"), (None, "more", "f"), (None, "more", "g"), (9, None, "h")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, mark string")
    kept = near_dedup.near_dedup(docs)
    assert kept.columns == docs.columns and sorted(r.mark for r in kept.collect()) == ["a", "b", "e", "f", "g", "h"]
    once = exact_dedup.exact_dedup(docs)
    marks = {r.mark for r in once.collect()}
    assert once.columns == docs.columns and len(marks & {"f", "g"}) == 1 and marks >= {"a", "b", "c", "d", "e", "h"}
