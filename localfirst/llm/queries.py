"""The queries of the text operators and the SQL of those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from localfirst.llm import exact_dedup, html_text, line_dedup, media, mixing, near_dedup, packing, secret_scan, token_counts, toxicity
from localfirst.llm.common import read


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.dedup(read(spark, sf_dir, "documents"))


def op2_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(read(spark, sf_dir, "documents"))


def op3_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.text_media(read(spark, sf_dir, "documents"))


def op4_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.main_text(read(spark, sf_dir, "pages"))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan(read(spark, sf_dir, "documents"))


def op6_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.groups(read(spark, sf_dir, "documents"), shingle=2)


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.edited_counts(read(spark, sf_dir, "documents"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read(spark, sf_dir, "documents"))


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_report(read(spark, sf_dir, "documents"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.decide(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


QUERIES = {f.__name__: f for f in (
    op1_exact_dedup, op2_source_mixing, op3_media_columns, op4_html_text, op5_secret_scan, op6_near_dedup, op7_token_counts, op8_packing, op9_line_dedup,
    op10_toxicity,
)}

ORACLES = {
    "op1_exact_dedup": """
        SELECT doc_id,
               max(doc_id) OVER same AS keep_id,
               count(*) OVER same AS group_size,
               doc_id = max(doc_id) OVER same AS kept,
               sha256(coalesce(text, '')) AS text_sha256
        FROM documents
        WINDOW same AS (PARTITION BY coalesce(text, ''))
    """,
    # the given pages mark their article and use few references; for other pages the tests go by brute force
    "op4_html_text": r"""
        WITH body AS (SELECT page_id, url, regexp_extract(coalesce(html, ''), '(?s)<article>(.*)</article>', 1) AS h FROM pages),
        blocks AS (SELECT page_id, url, list_transform(regexp_split_to_array(h, '</?(?:h1|p|div)>'), lambda b: trim(regexp_replace(
            regexp_replace(replace(regexp_replace(regexp_replace(b, '<br>', ' ', 'g'), '</?b>', '', 'g'), '&quot;', '"'), '&amp;?', '&', 'g'), '\s+', ' ', 'g'))) AS l FROM body)
        SELECT page_id, url, array_to_string(list_filter(l, lambda b: b <> ''), ' ') AS text, length(array_to_string(list_filter(l, lambda b: b <> ''), ' ')) AS n_chars FROM blocks
    """,
    "op6_near_dedup": r"""
        WITH RECURSIVE low AS MATERIALIZED (
            SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
        sets AS MATERIALIZED (
            SELECT doc_id, list_distinct(CASE WHEN len(w) >= 2 THEN list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) ELSE w END) AS s FROM low),
        one AS MATERIALIZED (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM sets),
        -- 100 * both >= 80 * (n + m - both) needs both >= 80 / 180 of the sizes' sum, so the rarer of a set's shingles hold one in common
        often AS MATERIALIZED (SELECT x, count(*) AS df FROM one GROUP BY x),
        ranked AS MATERIALIZED (SELECT doc_id, n, x, row_number() OVER (PARTITION BY doc_id ORDER BY df, x) AS r FROM one JOIN often USING (x)),
        head AS MATERIALIZED (SELECT * FROM ranked WHERE r <= n - (80 * n + 99) // 100 + 1),
        pairs AS MATERIALIZED (SELECT DISTINCT a.doc_id AS a, b.doc_id AS b FROM head a JOIN head b ON a.x = b.x AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)),
        links AS MATERIALIZED (
            SELECT a, b FROM pairs JOIN sets p ON p.doc_id = a JOIN sets q ON q.doc_id = b
            WHERE 100 * len(list_intersect(p.s, q.s)) >= 80 * (len(p.s) + len(q.s) - len(list_intersect(p.s, q.s)))),
        ways AS MATERIALIZED (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
        reach(doc_id, other) AS (SELECT doc_id, doc_id FROM sets UNION SELECT reach.doc_id, ways.b FROM reach JOIN ways ON ways.a = reach.other)
        SELECT reach.doc_id, any_value(len(s)) AS n_shingles, min(other) AS component_id, reach.doc_id = min(other) AS kept
        FROM reach JOIN sets USING (doc_id) GROUP BY reach.doc_id
    """,
    "op9_line_dedup": r"""
        WITH cut AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
        line AS (SELECT doc_id, unnest(lines) AS line, unnest(range(len(lines))) AS pos FROM cut),
        keyed AS (
            SELECT *, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                                'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM line),
        often AS (SELECT k, max(doc_id) AS top FROM keyed WHERE length(k) >= 40 GROUP BY k HAVING count(DISTINCT doc_id) >= 5),
        marked AS (SELECT d.doc_id, d.pos, d.line, o.k IS NOT NULL AND d.doc_id <> o.top AS gone FROM keyed d LEFT JOIN often o USING (k))
        SELECT doc_id, count(*) AS n_lines, count(*) FILTER (gone) AS n_dropped,
               sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
        FROM marked GROUP BY doc_id
    """,
}
