"""The ``opN_<name>`` queries and the SQL that some of them can be checked with."""

from __future__ import annotations

from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

from . import media, mixing, ngram_join, packing, quality, sharding, suffix_index, toxicity, url_filter, warc
from .common import load

#: (verdict, host and path)
URL_RULES = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/")]
#: hosts that are blocked with their subdomains where no rule fits
LISTED_HOSTS = ["adult-x.example.com", "ads-track.example.com", "casino-win.example.net", "cheap-pills.example.net", "free-bets.example.net", "spam-farm.example.org"]


def tokenizer_json(path: str | None = None) -> str:
    """Contents of the tokenizer's file, read on the driver and shipped to the tasks."""
    if path is None:
        from tidemark import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")
    return Path(path).read_text()


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge_urls(load(spark, sf_dir, "pages", "page_id", "url"), URL_RULES, LISTED_HOSTS)


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(load(spark, sf_dir, "documents", "doc_id", "text"), 24)


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents", "doc_id", "text", "lang")
    return quality.quality_rules(docs, load(spark, sf_dir, "labels", "doc_id", "quality"))


def op4_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_index.shared_report(load(spark, sf_dir, "documents", "doc_id", "text"), 400)


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents", "doc_id", "text")
    return toxicity.score_documents(docs, toxicity.train(docs, load(spark, sf_dir, "labels", "doc_id", "toxic")))


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(load(spark, sf_dir, "documents", "doc_id", "source", "text")).drop("uid")


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.link_documents(load(spark, sf_dir, "documents", "doc_id", "text"), 4, 85).select("doc_id", "n_shingles", "component_id", "cls")


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(load(spark, sf_dir, "pages", "page_id", "url", "html"))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load(spark, sf_dir, "documents", "doc_id", "text"), tokenizer_json())


def op10_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.media_features(media.store_texts(load(spark, sf_dir, "documents", "doc_id", "text")))


def queries() -> dict:
    return {f.__name__: f for f in (op1_url_filter, op2_sharding, op3_quality_rules, op4_suffix_dedup, op5_toxicity, op6_mixing, op7_ngram_join, op8_warc, op9_packing, op10_media)}


_LISTED = ", ".join(f"'{h}'" for h in LISTED_HOSTS)


def oracle_sql() -> dict[str, str]:
    fits = lambda rule: (lambda h, p: f"((host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}'))")(rule[: rule.index("/")], rule[rule.index("/") :])
    ordered = sorted(URL_RULES, key=lambda r: -len(r[1]))
    rule = " ".join(f"WHEN {fits(r)} THEN '{r}'" for _, r in ordered)
    verdict = " ".join(f"WHEN rule = '{r}' THEN '{v}'" for v, r in ordered)
    listed = " OR ".join(f"host = '{h}' OR ends_with(host, '.{h}')" for h in LISTED_HOSTS)
    host = "translate(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return {
        "op1_url_filter": f"""
            WITH u AS (SELECT page_id, coalesce({host}, '') AS host, coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 2), '') AS path FROM pages),
                 r AS (SELECT *, CASE {rule} END AS rule, ({listed}) AS listed FROM u)
            SELECT page_id, host, path, rule, listed, CASE {verdict} WHEN listed THEN 'block' ELSE 'allow' END AS verdict FROM r""",
        "op8_warc": """
            WITH p AS (SELECT page_id, coalesce(html, '') AS html FROM pages),
                 d AS (SELECT page_id, CAST(octet_length(encode(html)) AS BIGINT) AS payload_bytes, sha256(html) AS payload_digest FROM p),
                 m AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first_id FROM d)
            SELECT page_id, payload_bytes, payload_digest,
                   CASE WHEN payload_bytes >= 100 AND page_id <> first_id THEN 'revisit' ELSE 'response' END AS record_type,
                   CASE WHEN payload_bytes >= 100 AND page_id <> first_id THEN first_id END AS refers_to
            FROM m""",
    }
