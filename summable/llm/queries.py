"""The operators applied to their whole tables, with the SQL that checks them."""

from __future__ import annotations

from summable import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, licenses, mixing, quality_rules, simhash, substrings, token_store, toxicity, warc, weak_quality
from .common import table


def op1_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.token_ids(spark, table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_weak_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return weak_quality.classify(table(spark, sf_dir, "documents"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.rules(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op7_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents")).drop("detections")


def op8_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.remove_repeats(table(spark, sf_dir, "documents"))


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents")).drop("fp", "text_hash")


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = warc.archive_pages(spark, table(spark, sf_dir, "pages"))
    return found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP10_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS body FROM pages),
s AS (SELECT page_id, octet_length(body) AS n, sha256(body) AS d FROM p),
f AS (SELECT d, min(page_id) AS first FROM s WHERE n >= 100 GROUP BY d)
SELECT s.page_id, s.n AS payload_bytes, s.d AS payload_digest,
       CASE WHEN f.first < s.page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN f.first < s.page_id THEN f.first END AS refers_to
FROM s LEFT JOIN f ON s.d = f.d AND s.n >= 100
"""


OP8_SQL = r"""
WITH d AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[ \t-\r]+'), lambda x: x <> '') AS w FROM documents),
win AS (SELECT doc_id, t.i AS i, array_to_string(w[t.i:t.i + 34], ' ') AS k FROM d, unnest(generate_series(1, len(w) - 34)) AS t(i)),
dup AS (SELECT k FROM win GROUP BY k HAVING count(*) > 1),
cov AS (SELECT DISTINCT doc_id, i + j.j AS p FROM win JOIN dup USING (k), range(0, 35) AS j(j)),
words AS (SELECT doc_id, unnest(w) AS word, generate_subscripts(w, 1) AS p FROM d),
kept AS (SELECT doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY p) AS s FROM words ANTI JOIN cov USING (doc_id, p) GROUP BY doc_id)
SELECT d.doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(s, '')) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)
"""


def queries() -> dict:
    return {f.__name__: f for f in (op1_token_ids, op2_decontaminate, op3_weak_quality, op4_toxicity, op5_quality_rules, op6_mixing, op7_licenses, op8_substrings, op9_simhash, op10_warc)}


def oracle_sql() -> dict:
    return {"op6_mixing": mixing.oracle(), "op8_substrings": OP8_SQL, "op10_warc": OP10_SQL}
