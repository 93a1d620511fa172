"""The queries of the corpus operators, with production parameters over whole tables, and their SQL."""

from __future__ import annotations

from rivulet import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import extraction, packing, quality, segmentation, sharding, simhash, syncmers, toxicity, urlfilter, warc
from .common import table


def op1_sum_of_squares_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), with_ids=False)


def op2_simhash_pivots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op10_gated_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", toxicity.held_out(F.col("doc_id")).alias("held_out"), F.col("__score").alias("score"), (F.col("__score") >= toxicity.THRESHOLD).cast("int").alias("predicted"))


def op6_quality_outliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality(table(spark, sf_dir, "documents"))


def op9_hypergeometric_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.col("text").cast("binary")
    size = (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long")
    rows = table(spark, sf_dir, "documents").select("doc_id", size.alias("size"), F.crc32(F.coalesce(text, F.lit(b""))).alias("text_crc32"))
    return sharding.dealt(rows).select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_closed_syncmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return syncmers.compared(table(spark, sf_dir, "documents"))


def op7_text_to_tag_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extraction.extracted(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))


def op5_merkle_fixity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The archives of all pages against a replica in which the first character of every 97th page's content has changed."""
    pages = table(spark, sf_dir, "pages")
    hurt = F.when(F.col("page_id") % 97 == 13, F.concat(F.lit("?"), F.substring(F.coalesce("html", F.lit("")), 2, 2**31 - 1))).otherwise(F.col("html"))
    found = warc.audit(warc.archived(pages), warc.archived(pages.withColumn("html", hurt)))
    return found.select(F.col("key").alias("page_id"), "archive", "number", "offset", "length", "sha256", "intact")


#: Listed besides single pages: whole hosts by their roots, a folder and a page.
LISTED_URLS = ["http://spam-farm.example.org/", "http://cheap-pills.example.com/", "http://casino-win.example.com/", "http://ads-track.example.com/", "http://blog.theres.example.com/es/", "https://therha.example.com/en/676"]
#: Of every so many page ids one whose URL is listed.
LISTED_EVERY, LISTED_REST = 23, 5


def op8_bloom_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The blocked list grows with the table: the URL of one page in LISTED_EVERY, and LISTED_URLS."""
    pages = table(spark, sf_dir, "pages")
    urls = pages.filter(F.col("page_id") % LISTED_EVERY == LISTED_REST).select("url").unionByName(spark.createDataFrame([(u,) for u in LISTED_URLS], "url string"))
    return urlfilter.judged(pages, urls)


def op3_gumbel_segmentations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segmentation.sampled(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


QUERIES = {"op1_sum_of_squares_packing": op1_sum_of_squares_packing, "op2_simhash_pivots": op2_simhash_pivots, "op10_gated_toxicity": op10_gated_toxicity, "op6_quality_outliers": op6_quality_outliers, "op9_hypergeometric_sharding": op9_hypergeometric_sharding, "op4_closed_syncmers": op4_closed_syncmers, "op7_text_to_tag_extraction": op7_text_to_tag_extraction, "op5_merkle_fixity": op5_merkle_fixity, "op8_bloom_url_filter": op8_bloom_url_filter, "op3_gumbel_segmentations": op3_gumbel_segmentations}
ORACLES = {
    "op5_merkle_fixity": r"""
        WITH records AS (
            SELECT page_id, CAST(floor(page_id / 1000) AS BIGINT) AS archive,
                'WARC/1.1' || chr(13) || chr(10) || 'WARC-Type: resource' || chr(13) || chr(10) || 'WARC-Record-ID: <urn:record:' || page_id || '>'
                || chr(13) || chr(10) || 'WARC-Date: 2024-01-01T00:00:00Z' || chr(13) || chr(10) || 'WARC-Target-URI: ' || coalesce(url, '')
                || chr(13) || chr(10) || 'Content-Type: text/html' || chr(13) || chr(10) || 'Content-Length: ' || octet_length(encode(coalesce(html, '')))
                || chr(13) || chr(10) || chr(13) || chr(10) || coalesce(html, '') || chr(13) || chr(10) || chr(13) || chr(10) AS record
            FROM pages),
        hashed AS (SELECT page_id, archive, CAST(octet_length(encode(record)) AS BIGINT) AS length, sha256(record) AS sha256 FROM records)
        SELECT page_id, archive, row_number() OVER w - 1 AS number,
            CAST(coalesce(sum(length) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS "offset",
            length, sha256, page_id % 97 <> 13 AS intact
        FROM hashed WINDOW w AS (PARTITION BY archive ORDER BY page_id, sha256)""",
    "op8_bloom_url_filter": r"""
        WITH parts AS (
            SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) END AS rest,
                split_part(url, '#', 1) AS bare FROM pages),
        named AS (
            SELECT page_id, bare, coalesce(lower(regexp_extract(rest, '^[^/?#]*')), '') AS host, coalesce(regexp_extract(split_part(split_part(rest, '?', 1), '#', 1), '/.*$'), '') AS path
            FROM parts),
        ruled AS (
            SELECT *, regexp_replace(host, '^www\.', '') AS own,
                CASE WHEN (host = 'example.net' OR host LIKE '%.example.net') AND path LIKE '/en/%' THEN 'example.net/en/'
                     WHEN (host = 'example.com' OR host LIKE '%.example.com') AND path LIKE '/de/%' THEN 'example.com/de/'
                     WHEN (host = 'org' OR host LIKE '%.org') AND path LIKE '/fr/%' THEN 'org/fr/'
                     WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/%' THEN 'net/' END AS rule
            FROM named),
        spelt AS (
            SELECT page_id, own, CASE WHEN path = '' THEN '/' ELSE path END AS whole, CASE WHEN instr(bare, '?') > 0 THEN substr(bare, instr(bare, '?')) ELSE '' END AS query
            FROM ruled WHERE own <> ''),
        listed(site, tail) AS (
            VALUES ('spam-farm.example.org', '/'), ('cheap-pills.example.com', '/'), ('casino-win.example.com', '/'), ('ads-track.example.com', '/'), ('blog.theres.example.com', '/es/'), ('therha.example.com', '/en/676')
            UNION SELECT own, whole || query FROM spelt WHERE page_id % 23 = 5),
        hit AS (
            SELECT DISTINCT page_id FROM spelt JOIN listed ON own = site OR own LIKE '%.' || site
            WHERE tail IN (whole, whole || query) OR (tail LIKE '%/' AND starts_with(whole, tail)))
        SELECT page_id, host, path, rule,
            CASE WHEN rule IN ('example.net/en/', 'org/fr/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block'
                 WHEN hit.page_id IS NOT NULL THEN 'block' ELSE 'allow' END AS verdict
        FROM ruled LEFT JOIN hit USING (page_id)""",
}
