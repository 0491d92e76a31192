"""The opN_ queries: each operator, with production parameters, over its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from regroup.llm.common import table


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.token_counts import default_vocabulary, read_pieces, token_counts

    return token_counts(table(spark, sf_dir, "documents"), read_pieces(default_vocabulary()))


def op2_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.mixing import mixture_digest

    return mixture_digest(table(spark, sf_dir, "documents"))


def op3_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.near_dedup import similar_components

    return similar_components(table(spark, sf_dir, "documents"), words=2)


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.pii import digest

    return digest(table(spark, sf_dir, "documents"))


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.language_id import identify

    return identify(table(spark, sf_dir, "documents"))


def op6_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.html_extract import extract_pages

    return extract_pages(table(spark, sf_dir, "pages"))


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.decontaminate import contaminated

    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.exact_dedup import exact_duplicates

    return exact_duplicates(table(spark, sf_dir, "documents"))


def op9_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.repeats import repeats_digest

    return repeats_digest(table(spark, sf_dir, "documents"))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from regroup.llm.quality import fit, score

    docs = table(spark, sf_dir, "documents")
    return score(docs, fit(docs, table(spark, sf_dir, "labels")))


QUERIES = {f.__name__: f for f in (op1_token_counts, op2_mix_sources, op3_minhash_near_dedup, op4_pii, op5_language_id, op6_html_extraction, op7_decontaminate, op8_exact_dedup, op9_suffix_array_dedup, op10_quality)}

ORACLE_SQL = {
    "op3_minhash_near_dedup": r"""
        WITH RECURSIVE w AS (
            SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws
            FROM documents),
        s AS (
            SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) = 1 THEN ws
                ELSE list_distinct(list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1])) END AS items FROM w),
        e AS (SELECT doc_id, len(items) AS n, md5(unnest(items)) AS item FROM s),
        p AS (
            SELECT a.doc_id AS x, b.doc_id AS y, any_value(a.n) AS n, any_value(b.n) AS m, count(*) AS k
            FROM e a JOIN e b ON a.item = b.item AND a.doc_id < b.doc_id AND least(a.n, b.n) * 100 >= greatest(a.n, b.n) * 80
            GROUP BY ALL HAVING 100 * count(*) >= 80 * (any_value(a.n) + any_value(b.n) - count(*))),
        g AS (SELECT x, y FROM p UNION ALL SELECT y, x FROM p),
        r AS (SELECT doc_id AS id, doc_id AS root FROM documents UNION SELECT g.y, r.root FROM r JOIN g ON g.x = r.id),
        c AS (SELECT id, min(root) AS component_id FROM r GROUP BY id)
        SELECT s.doc_id, CAST(len(items) AS BIGINT) AS n_shingles, component_id, component_id = s.doc_id AS kept FROM s JOIN c ON c.id = s.doc_id""",
    "op9_suffix_array_dedup": r"""
        WITH pw AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
        pg AS (SELECT doc_id, s, md5(array_to_string(ws[s + 1:s + 50], ' ')) AS h FROM (SELECT doc_id, ws, unnest(range(0, len(ws) - 49)) AS s FROM pw WHERE len(ws) >= 50)),
        pr AS (SELECT doc_id, s FROM (SELECT doc_id, s, min(doc_id) OVER (PARTITION BY h) AS lo, max(doc_id) OVER (PARTITION BY h) AS hi FROM pg) WHERE lo < hi),
        pc AS (SELECT doc_id, sum(least(50, coalesce(nxt - s, 50))) AS words FROM (SELECT doc_id, s, lead(s) OVER (PARTITION BY doc_id ORDER BY s) AS nxt FROM pr) GROUP BY doc_id),
        d AS (SELECT doc_id, encode(coalesce(text, '')) AS b FROM documents),
        n AS (SELECT doc_id, b, octet_length(b) AS n FROM d),
        w AS (SELECT doc_id, s, md5(b[s + 1:s + 400]) AS h FROM (SELECT doc_id, b, unnest(range(0, n - 399)) AS s FROM n WHERE n >= 400)),
        r AS (SELECT doc_id, s FROM (SELECT doc_id, s, count(*) OVER (PARTITION BY h) AS k FROM w) WHERE k > 1),
        g AS (SELECT doc_id, s, CASE WHEN s - lag(s) OVER (PARTITION BY doc_id ORDER BY s) <= 400 THEN 0 ELSE 1 END AS fresh FROM r),
        i AS (SELECT doc_id, s, sum(fresh) OVER (PARTITION BY doc_id ORDER BY s) AS run FROM g),
        u AS (SELECT doc_id, run, min(s) AS lo, max(s) + 400 AS hi FROM i GROUP BY ALL),
        p AS (SELECT doc_id, lo, hi, coalesce(lag(hi) OVER (PARTITION BY doc_id ORDER BY lo), 0) AS since FROM u),
        k AS (
            SELECT p.doc_id, sum(hi - lo) AS n_removed, count(*) AS n_spans,
                string_agg(CASE WHEN lo > since THEN hex(b[since + 1:lo]) ELSE '' END, '' ORDER BY lo) || CASE WHEN max(hi) < any_value(n) THEN hex(any_value(b)[max(hi) + 1:any_value(n)]) ELSE '' END AS kept
            FROM p JOIN n ON n.doc_id = p.doc_id GROUP BY p.doc_id)
        SELECT n.doc_id, CAST(n AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans,
            CASE WHEN k.doc_id IS NULL THEN sha256(b) ELSE sha256(unhex(kept)) END AS kept_sha256, CAST(coalesce(pc.words, 0) AS BIGINT) AS n_passage_words
        FROM n LEFT JOIN k ON k.doc_id = n.doc_id LEFT JOIN pc ON pc.doc_id = n.doc_id""",
    "op8_exact_dedup": """
        WITH d AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]+', ' ', 'g')) AS text_sha256 FROM documents)
        SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, text_sha256
        FROM d WINDOW w AS (PARTITION BY text_sha256)""",
}
