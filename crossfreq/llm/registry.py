"""Queries of the corpus operators, each over its whole table, and the SQL that checks them where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crossfreq.llm import exact, mixing, packing, pii, quality, secrets, simhash, syncmers, tokens, warc
from crossfreq.llm.common import table

#: Key of the surrogates in the registered query; a user passes a secret one.
DEMO_KEY = b"registered-query"


def op1_arc_to_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page as an ARC record, converted to WARC and read back; null payloads are empty, odd URLs are percent-encoded."""
    return warc.round_trip(table(spark, sf_dir, "pages"))


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base patterns and random strings of every text; a null text has no spans."""
    return secrets.scan(table(spark, sf_dir, "documents"))


def op3_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text with surrogates; a null text stays null."""
    return pii.replace_all(table(spark, sf_dir, "documents"), DEMO_KEY)


def op4_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document; null and blank texts have fingerprint zero and link."""
    return simhash.near_groups(table(spark, sf_dir, "documents")).drop("_x")


def op5_closed_syncmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of every text and of its edited text; a null text is empty."""
    return syncmers.edit_report(table(spark, sf_dir, "documents"))


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts of every text; a null text has none."""
    from crossfreq import _tokenizer_assets

    return tokens.token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op7_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Copies of every document under the corpus weights; a null text costs nothing, unknown sources and languages have branches of their own."""
    return mixing.plan_mix(table(spark, sf_dir, "documents"), mixing.corpus_tree(), weights=mixing.corpus_weights).drop("_x")


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every piece of every text with its place; a null or empty text is one piece in no sequence."""
    return packing.pack(table(spark, sf_dir, "documents"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A score for every document; null and empty texts are scored like any other."""
    docs = table(spark, sf_dir, "documents")
    return quality.score(docs, quality.train(docs, table(spark, sf_dir, "labels")))


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Group and decision of every document; a null text is empty."""
    return exact.exact_groups(table(spark, sf_dir, "documents")).drop("_x")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_arc_to_warc, op2_secret_scan, op3_pii_surrogates, op4_simhash_near_dedup, op5_closed_syncmers, op6_token_counts, op7_mix_sources, op8_best_fit_packing, op9_quality_rules, op10_exact_dedup)}

SQL: dict[str, str] = {
    "op10_exact_dedup": r"""
WITH d AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents),
g AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size, sha256(t) AS text_sha256 FROM d)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM g
""",
}
