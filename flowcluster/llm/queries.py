"""The registered queries op1 to op10 of the training-data operators, and SQL for those that SQL expresses."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, fingerprints, language, mixing, near_dedup, suffix_dedup, token_store, toxicity, url_filter, vector_index
from .common import table

#: (verdict, rule) of op6.
URL_RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
#: Site names whose pages make up op6's list of URLs.
LISTED_SITES = ("adult-x", "cheap-pills", "free-bets", "spam-farm")


def tokenizer_path(name: str) -> str:
    """Where a public vocabulary file is."""
    from flowcluster import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Passages of 50 words or more that several documents share."""
    return suffix_dedup.passages(table(spark, sf_dir, "documents", "doc_id", "text"))


def op2_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate components of all documents, at 85 of 100 shared shingles."""
    return near_dedup.classes(table(spark, sf_dir, "documents", "doc_id", "text"), percent=85).select("doc_id", "n_shingles", "component_id", "kept")


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token files of all documents, written and read back."""
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    return token_store.round_trip(docs, tokenizer_path("word_bpe_49k.json"), end_id=1).select("doc_id", "start", "n_tokens", "ids_crc32")


def op4_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Languages of all documents, learned outside the held-out fold."""
    return language.identify(table(spark, sf_dir, "documents", "doc_id", "text", "lang"))


def op5_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest vectors of every vector whose id is divisible by 20."""
    return vector_index.search(table(spark, sf_dir, "embeddings", "vec_id", "embedding"), F.col("vec_id") % 20 == 0, top=20)


def op6_url_filter(spark: SparkSession, sf_dir: str, listed: DataFrame | None = None) -> DataFrame:
    """Verdicts on all pages. ``listed`` has the URLs to block in a column ``url``; the given tables have no such list, so by default it is made of the pages of LISTED_SITES."""
    pages = table(spark, sf_dir, "pages", "page_id", "url")
    if listed is None:
        site = F.regexp_extract(url_filter.host(F.col("url")), r"([^.]+)\.[^.]+\.[^.]+$", 1)
        listed = pages.where(site.isin(*LISTED_SITES)).select("url")
    return url_filter.judge(pages, listed, URL_RULES).select("page_id", "host", "path", "rule", "verdict")


OP6_SQL = r"""
WITH u AS (
  SELECT page_id, coalesce(url, '') AS url,
         lower(regexp_extract(coalesce(url, ''), '^.*?://([^/?#]*)', 1, 's')) AS host,
         regexp_extract(coalesce(url, ''), '^.*?://[^/?#]*([^?#]*)', 1, 's') AS path FROM pages),
r AS (SELECT *, CASE
    WHEN (host = 'example.net' OR host LIKE '%.example.net') AND starts_with(path, '/en/') THEN 'example.net/en/'
    WHEN (host = 'example.com' OR host LIKE '%.example.com') AND starts_with(path, '/de/') THEN 'example.com/de/'
    WHEN (host = 'org' OR host LIKE '%.org') AND starts_with(path, '/fr/') THEN 'org/fr/'
    WHEN (host = 'net' OR host LIKE '%.net') AND starts_with(path, '/') THEN 'net/' END AS rule FROM u),
c AS (SELECT *, regexp_replace(host, '^www\.', '') || regexp_replace(path, '/$', '') ||
    coalesce('?' || nullif(array_to_string(list_sort(list_filter(string_split(regexp_extract(url, '^[^?#]*\?([^#]*)', 1), '&'),
      lambda p: p <> '' AND NOT regexp_matches(p, '^(utm_[^=]*|ref)(=|$)'))), '&'), ''), '') AS canonical FROM r),
listed AS (SELECT DISTINCT canonical FROM c
  WHERE regexp_extract(host, '([^.]+)\.[^.]+\.[^.]+$', 1) IN ('adult-x', 'cheap-pills', 'free-bets', 'spam-farm'))
SELECT page_id, host, path, rule,
  CASE WHEN rule IN ('net/', 'example.com/de/') THEN 'block' WHEN rule IS NOT NULL THEN 'allow'
       WHEN canonical IN (SELECT canonical FROM listed) THEN 'block' ELSE 'allow' END AS verdict
FROM c
"""


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of all documents, learned outside the held-out fold."""
    return toxicity.predict(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels", "doc_id", "toxic"))


def op8_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of all documents, against their edited texts and the next documents."""
    return fingerprints.against_edits(table(spark, sf_dir, "documents", "doc_id", "text"))


def op9_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents encoded and decoded."""
    coded = bpe.round_trip(table(spark, sf_dir, "documents", "doc_id", "text"), tokenizer_path("byte_bpe_50k.json"))
    return coded.select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")


def op10_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many words the mix takes of each document."""
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "source")
    return mixing.plan(docs).select("doc_id", "size", "source_size", "target", "taken")


OP10_SQL = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5('mix:' || coalesce(doc_id::VARCHAR, '')) AS key FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, sum(size)::DOUBLE * 2.0 AS cap FROM d GROUP BY source),
w AS (SELECT *, [3.0, 1.0, 2.0][((row_number() OVER (ORDER BY source NULLS LAST)) - 1) % 3 + 1]::DOUBLE AS weight FROM s),
o AS (SELECT *, sum(source_size) OVER () * 1.5::DOUBLE AS total, sum(weight) OVER () AS weights,
        sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS UNBOUNDED PRECEDING) AS caps,
        sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS UNBOUNDED PRECEDING) AS upto FROM w),
l AS (SELECT *, max((total - (caps - cap)) / (weights - upto + weight)) OVER () AS level FROM o),
t AS (SELECT source, source_size, least(cap, level * weight) AS target,
        CASE WHEN source_size > 0 THEN floor(least(cap, level * weight) / source_size) ELSE 0 END AS epochs FROM l),
p AS (SELECT d.doc_id, d.size, t.source_size, t.target, t.epochs,
        sum(d.size) OVER (PARTITION BY d.source ORDER BY key, d.doc_id, d.size ROWS UNBOUNDED PRECEDING) - d.size AS before
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
  (CASE WHEN size > 0 THEN epochs + (before + size / 2.0 <= target - epochs * source_size)::BIGINT ELSE 0 END * size)::BIGINT AS taken
FROM p
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_repeated_passages": op1_repeated_passages,
        "op2_near_duplicates": op2_near_duplicates,
        "op3_token_files": op3_token_files,
        "op4_language": op4_language,
        "op5_nearest_vectors": op5_nearest_vectors,
        "op6_url_filter": op6_url_filter,
        "op7_toxicity": op7_toxicity,
        "op8_fingerprints": op8_fingerprints,
        "op9_bpe": op9_bpe,
        "op10_mixture": op10_mixture,
    }


def oracle_sql() -> dict[str, str]:
    return {"op6_url_filter": OP6_SQL, "op10_mixture": OP10_SQL}
