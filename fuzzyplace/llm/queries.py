"""Registered queries of the corpus operators: each applies one operator to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fuzzyplace.llm import bpe, html_blocks, langid, mpeg_audio, ngram_join, packing, pii, secret_ledger, topk, warc
from fuzzyplace.llm.common import load


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document in a token-budget batch of its length bucket."""
    return packing.pack(load(spark, sf_dir, "documents"))


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Archive every page, read the archives back, reassemble, and give each page's digest."""
    return warc.digest(load(spark, sf_dir, "pages"))


def op3_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The language of every whole text, learned from the documents that are not held out."""
    return langid.identify(load(spark, sf_dir, "documents"))


def op4_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Byte-level BPE ids of every whole text, decoded again."""
    return bpe.round_trip(load(spark, sf_dir, "documents"))


def op5_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets in every whole text, through a fresh ledger."""
    return secret_ledger.digest(load(spark, sf_dir, "documents"))


def op6_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text stored as MPEG audio and read back."""
    return mpeg_audio.digest(load(spark, sf_dir, "documents"))


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of the documents whose 5-word shingle sets have a Jaccard similarity of 0.8 or more."""
    return ngram_join.join_components(load(spark, sf_dir, "documents"))


def op7_ngram_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many other documents each one links with by the same similarity: every link is counted."""
    return ngram_join.link_counts(load(spark, sf_dir, "documents"))


def op8_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in every whole text."""
    return pii.digest(load(spark, sf_dir, "documents"))


def op9_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 5 highest inner products of every 50th vector against all others."""
    vectors = load(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return topk.top_k(vectors, vectors.where(F.col("vec_id") % 50 == 0), k=5)


def op10_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of every page."""
    return html_blocks.extract(load(spark, sf_dir, "pages"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_packing": op1_packing,
    "op2_warc": op2_warc,
    "op3_langid": op3_langid,
    "op4_bpe": op4_bpe,
    "op5_secrets": op5_secrets,
    "op6_media": op6_media,
    "op7_ngram_join": op7_ngram_join,
    "op7_ngram_links": op7_ngram_links,
    "op8_pii": op8_pii,
    "op9_topk": op9_topk,
    "op10_html": op10_html,
}

def _secret_spans() -> str:
    """Every match of each base rule with its start: gaps and matches in turn, lengths summed."""
    parts = []
    for place, rule in enumerate(secret_ledger.BASE_RULES):
        pattern = f"(?s)(.*?)({rule.pattern})".replace("'", "''")
        parts.append(f"""
            SELECT doc_id, {place} AS place, '{rule.kind}' AS kind, unnest(list_transform(range(1, len(h) + 1), lambda i: {{
                'e': list_sum(list_transform(g[:i], lambda x: length(x))) + list_sum(list_transform(h[:i], lambda x: length(x))), 'n': length(h[i]), 'c': length(c[i])}})) AS m, {rule.least} AS least
            FROM (SELECT doc_id, regexp_extract_all(t, '{pattern}', 1) AS g, regexp_extract_all(t, '{pattern}', 2) AS h, regexp_extract_all(t, '{pattern}', {2 + rule.group}) AS c FROM d)""")
    return " UNION ALL ".join(parts)


ORACLES: dict[str, str] = {
    "op5_secrets": f"""
        WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
        s AS (SELECT doc_id, place, kind, (m.e - m.n)::BIGINT AS a, m.e::BIGINT AS e FROM ({_secret_spans()}) WHERE m.c >= least),
        j AS (
            SELECT doc_id, count(*) FILTER (place = 0) AS n_assign, count(*) FILTER (place = 1) AS n_access, count(*) FILTER (place = 2) AS n_hex,
                   string_agg(kind || ':' || a || ':' || e, ',' ORDER BY a, place) AS spans
            FROM s GROUP BY doc_id
        )
        SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex,
               sha256(coalesce(spans, '')) AS base_sha256, coalesce(spans, '') AS spans
        FROM d LEFT JOIN j USING (doc_id)
    """,
    "op7_ngram_join": r"""
        WITH RECURSIVE w AS (
            SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
            FROM documents
        ), s AS (
            SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
                ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))) END AS s
            FROM w
        ), t AS MATERIALIZED (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM s),
        links AS MATERIALIZED (
            SELECT a.doc_id AS x, b.doc_id AS y FROM t a JOIN t b ON a.g = b.g AND a.doc_id <> b.doc_id
            GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))
        ), reach AS (
            SELECT x, y FROM links UNION SELECT r.x, l.y FROM reach r JOIN links l ON r.y = l.x
        )
        SELECT doc_id, len(s)::BIGINT AS n_shingles, least(doc_id, coalesce((SELECT min(y) FROM reach WHERE reach.x = s.doc_id), doc_id)) AS component_id
        FROM s
    """,
    "op9_topk": """
        WITH v AS (
            SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e
            FROM embeddings
            WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
        ), s AS (
            SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e)::BIGINT AS score
            FROM v q JOIN v c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id
        )
        SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score
        FROM s
        QUALIFY rank <= 5
    """,
}
