"""Queries of the operators, one ``opN_`` each over its whole table, and SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, decontam, jaccard, langid, linededup, lm, mpegts, secrets, toxicity, warcindex
from .frames import table


def language_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return langid.spans(docs, langid.train(docs))


def repeated_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.duplicates(table(spark, sf_dir, "documents"))


def toxic_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.offending(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def transport_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document as a stream of its lines; one in 16 loses a packet."""
    media = mpegts.multiplex(table(spark, sf_dir, "documents"), lose_every=16)
    units = mpegts.demultiplex(media)
    return units.select("doc_id", "pid", "stream_type", "pts", "random_access", "lost_before", F.octet_length("payload").cast("bigint").alias("n_bytes"), F.md5("payload").alias("digest"))


def capture_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pages as captures; the table has no capture times, so they follow from the page id."""
    pages = table(spark, sf_dir, "pages")
    seconds = F.lit(1704067200) + F.pmod(F.col("page_id") * 7919, F.lit(31536000))
    ts = F.date_format(F.timestamp_seconds(seconds).cast("timestamp_ntz"), "yyyyMMddHHmmss")
    return warcindex.merge(pages.select("page_id", "url", ts.alias("ts"), F.md5("html").alias("digest")))


def secret_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return secrets.scan(docs, secrets.train(docs))


def token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode(table(spark, sf_dir, "documents"))


def language_model_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.scores(table(spark, sf_dir, "documents"))


def benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def near_copy_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.groups(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_language_spans": language_spans,
    "op2_repeated_lines": repeated_lines,
    "op3_toxic_sentences": toxic_sentences,
    "op4_transport_streams": transport_streams,
    "op5_capture_index": capture_index,
    "op6_secret_tokens": secret_tokens,
    "op7_bpe_token_ids": token_ids,
    "op8_lm_scores": language_model_scores,
    "op9_benchmark_leaks": benchmark_leaks,
    "op10_near_copy_groups": near_copy_groups,
}

ORACLE_SQL: dict[str, str] = {
    "op2_repeated_lines": """
        WITH lines AS (
            SELECT doc_id, unnest(string_split(text, chr(10))) AS line, unnest(range(len(string_split(text, chr(10))))) AS i FROM documents
        ), d AS (
            SELECT line, strlen(line) AS n, min((doc_id, i)) AS first FROM lines WHERE line <> '' GROUP BY line
        ), close AS (
            SELECT x.line, min((y.first, levenshtein(x.line, y.line))) AS kept
            FROM d x JOIN d y ON y.n BETWEEN x.n - 2 AND x.n + 2 AND y.first < x.first
            WHERE x.n >= 16 AND y.n >= 16 AND levenshtein(x.line, y.line) <= 2 GROUP BY x.line
        )
        SELECT DISTINCT l.doc_id, l.i::INT AS line_no, coalesce(kept[1], first)[1] AS kept_doc_id, coalesce(kept[1], first)[2]::INT AS kept_line_no,
               coalesce(kept[2], 0)::INT AS distance
        FROM lines l JOIN d USING (line) LEFT JOIN close USING (line)
        WHERE kept IS NOT NULL OR (l.doc_id, l.i) <> first
    """,
    "op4_transport_streams": """
        WITH lines AS (
            SELECT doc_id, unnest(string_split(text, chr(10))) AS line, unnest(range(len(string_split(text, chr(10))))) AS i FROM documents
        )
        SELECT doc_id, 257 AS pid, 6 AS stream_type, i * 3600 AS pts, i % 10 = 0 AS random_access,
               CASE WHEN doc_id % 16 = 5 AND i = 2 THEN 1 ELSE 0 END::BIGINT AS lost_before,
               strlen(line)::BIGINT AS n_bytes, md5(line) AS digest
        FROM lines WHERE NOT (doc_id % 16 = 5 AND i = 1)
    """,
    "op5_capture_index": r"""
        WITH a AS (
            SELECT page_id, strftime(make_timestamp((1704067200 + page_id * 7919 % 31536000) * 1000000), '%Y%m%d%H%M%S') AS ts, md5(html) AS digest,
                   regexp_replace(regexp_replace(lower(url), '^[a-z][a-z0-9+.-]*://', ''), '#.*$', '') AS bare
            FROM pages WHERE url IS NOT NULL
        ), b AS (
            SELECT page_id, ts, digest,
                   regexp_replace(regexp_replace(regexp_extract(bare, '^([^/?]*)', 1), ':[0-9]*$', ''), '^www\.', '') AS host,
                   regexp_replace(regexp_extract(bare, '^[^/?]*(.*)$', 1), '^/$', '') AS rest
            FROM a
        ), c AS (
            SELECT array_to_string(list_reverse(string_split(host, '.')), ',') || ')' || rest AS url_key, ts, page_id, digest FROM b
        )
        SELECT row_number() OVER (ORDER BY url_key, ts, page_id, digest) AS seq, url_key, ts, page_id, digest,
               row_number() OVER (PARTITION BY url_key ORDER BY ts, page_id, digest) AS capture_no
        FROM c
    """,
}
