"""The registered queries of the training-data operators, and the SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import fresh_path
from . import exact_dedup, language_id, language_model, line_dedup, mixing, packing, quality_rules, simhash, token_files, warc


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.DigestIndex(spark).absorb(_documents(spark, sf_dir))


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_classes(_documents(spark, sf_dir), shingle=3, radius=2, seed=42)


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(_documents(spark, sf_dir))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir)
    model = language_id.fit(docs, "lang")
    return language_id.identify(docs, model, host=F.col("source")).select("doc_id", "lang", "confidence", "kept", "trigrams")


def langid_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of raw pages: all four kinds of evidence, host priors under the domain's."""
    docs, pages = _documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/pages.parquet")
    model = language_id.fit(docs, "lang")
    host = language_id.host_of(F.col("url"))
    return language_id.identify(
        pages.withColumn("text", F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1>|<[^>]*>", " ")),
        model,
        id_col="page_id",
        declared=language_id.html_language(F.col("html")),
        suffix=language_id.address_suffix(F.col("url")),
        host=host,
        parent=F.regexp_extract(host, r"([^.]+\.[^.]+)$", 1),
    ).select(F.col("doc_id").alias("page_id"), "lang", "confidence", "kept")


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = packing.pack(_documents(spark, sf_dir))
    return packed.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.decisions(_documents(spark, sf_dir))


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "warc")
    warc.write(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    return warc.read(spark, path)


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "token-files")
    token_files.write(_documents(spark, sf_dir), path)
    return token_files.checksums(token_files.read(spark, path))


def op9_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_model.score(_documents(spark, sf_dir))


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.replicate(_documents(spark, sf_dir), alpha=0.7, seed=0)
    return mixed.select("doc_id", "source", "copy", "shuffle_key", F.md5("text").alias("text_md5"), "lang", "n_chars")


def queries() -> dict:
    return {
        f.__name__: f
        for f in (
            op1_exact_dedup, op2_simhash, op3_quality_rules, op4_language_id, langid_pages, op5_packing, op6_line_dedup,
            op7_warc, op8_token_files, op9_language_model, op10_mixing,
        )
    }


_WS = r"[\x20\x09-\x0D]+"

ORACLES = {
    "op1_exact_dedup": rf"""
        WITH d AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '{_WS}', ' ', 'g')) AS h FROM documents),
        g AS (SELECT h, min(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY h)
        SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, h AS text_sha256 FROM d JOIN g USING (h)""",
    "op3_quality_rules": rf"""
        WITH d AS (
          SELECT doc_id, coalesce(source, '') AS host, coalesce(text, '') AS t FROM documents),
        w AS (SELECT doc_id, list_filter(regexp_split_to_array(t, '{_WS}'), lambda x: x <> '') AS words FROM d),
        grams AS (
          SELECT doc_id, i, words[i:i+4] AS g FROM w, unnest(range(1, len(words) - 3)) AS r(i) WHERE len(words) >= 5),
        twice AS (SELECT doc_id, g FROM grams GROUP BY ALL HAVING count(*) > 1),
        covered AS (
          SELECT doc_id, count(DISTINCT i + k) AS n FROM grams JOIN twice USING (doc_id, g), unnest(range(0, 5)) AS o(k) GROUP BY doc_id),
        raw AS (SELECT doc_id, host, md5(t) AS content, unnest(string_split(t, chr(10))) AS line FROM d),
        dup AS (
          SELECT doc_id, count(*) - count(DISTINCT line) AS n FROM raw WHERE regexp_replace(line, '{_WS}', '', 'g') <> '' GROUP BY doc_id),
        clean AS (
          SELECT DISTINCT doc_id, host, content, trim(regexp_replace(lower(line), '{_WS}', ' ', 'g')) AS line FROM raw
          WHERE regexp_replace(line, '{_WS}', '', 'g') <> ''),
        hosts AS (SELECT host, count(DISTINCT md5(t)) AS n FROM d GROUP BY host),
        frequent AS (
          SELECT host, line FROM (SELECT host, line, count(DISTINCT content) AS c FROM clean GROUP BY ALL) JOIN hosts USING (host)
          WHERE c >= 5 AND (c > 0.1 * n OR c >= 10000)),
        sums AS (
          SELECT doc_id, sum(len(string_split(line, ' '))) AS all_words,
                 sum(len(string_split(line, ' '))) FILTER (WHERE (host, line) IN (SELECT (host, line) FROM frequent)) AS lost
          FROM clean GROUP BY doc_id),
        base AS (
          SELECT d.doc_id, len(words) AS n_words,
                 length(regexp_replace(t, '{_WS}', '', 'g')) AS word_chars,
                 length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) AS n_symbols,
                 coalesce(dup.n, 0) AS n_dup_lines, coalesce(covered.n, 0) AS n_repeat_words
          FROM d JOIN w USING (doc_id) LEFT JOIN dup USING (doc_id) LEFT JOIN covered USING (doc_id)),
        failed AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM base)
        SELECT doc_id, CAST(n_words AS BIGINT) AS n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols,
               CAST(n_dup_lines AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words, base_failed,
               NOT base_failed AND NOT coalesce(lost IS NOT NULL AND (all_words - lost < 10 OR all_words - lost < 0.5 * all_words), false) AS kept,
               CAST(coalesce(all_words, 0) - coalesce(lost, 0) AS BIGINT) AS words_left, CAST(coalesce(lost, 0) AS BIGINT) AS words_removed
        FROM failed LEFT JOIN sums USING (doc_id)""",
    "op7_warc": """
        WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
        q AS (SELECT page_id, CAST(strlen(h) AS BIGINT) AS payload_bytes, sha256(h) AS payload_digest, min(page_id) OVER (PARTITION BY h) AS first FROM p)
        SELECT page_id, payload_bytes, payload_digest,
               CASE WHEN payload_bytes >= 100 AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
               CASE WHEN payload_bytes >= 100 AND page_id <> first THEN first END AS refers_to
        FROM q""",
    "op10_mixing": """
        WITH n AS (SELECT coalesce(source, '') AS s, count(*) AS n FROM documents GROUP BY 1),
        t AS (SELECT sum(n) AS total, sum(pow(CAST(n AS DOUBLE), 0.7)) AS weights FROM n),
        r AS (SELECT s, pow(CAST(n AS DOUBLE), 0.7) * total / weights / n AS rate FROM n, t),
        k AS (SELECT s, rate, unnest(range(0, CAST(ceil(rate + 10 * sqrt(rate) + 20) AS INT) + 1)) AS k FROM r),
        p AS (SELECT s, k, exp(k * ln(rate) - rate - lgamma(k + 1)) AS p FROM k),
        c AS (SELECT s, k, sum(p) OVER (PARTITION BY s ORDER BY k) AS c FROM p),
        u AS (
          SELECT *, coalesce(source, '') AS s,
                 CAST(('0x' || substr(md5('0|' || CAST(doc_id AS VARCHAR) || '|0'), 1, 13)) AS BIGINT) / 4503599627370496.0 AS u FROM documents),
        counted AS (SELECT u.doc_id, u.source, u.text, u.lang, u.n_chars, count(*) AS copies FROM u JOIN c ON u.s = c.s AND c.c <= u.u GROUP BY ALL)
        SELECT doc_id, source, CAST(x AS INT) AS copy, md5('0|order|' || CAST(doc_id AS VARCHAR) || '|' || CAST(x AS VARCHAR)) AS shuffle_key,
               md5(text) AS text_md5, lang, n_chars
        FROM counted, unnest(range(1, copies + 1)) AS e(x)""",
}


def oracle_sql() -> dict:
    return dict(ORACLES)
