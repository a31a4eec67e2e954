"""Registered queries of the corpus operators and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rankstream.llm import decontaminate, fingerprints, licences, lm, neardup, packing, quality, sharding, toxicity, urls
from rankstream.llm.common import table


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every occurrence of a benchmark item in a document: (doc_id, item_id, containment ...). Null and empty texts have none."""
    return decontaminate.search(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A score of every document, learned outside the held-out fold. Null and empty texts are scored like any other."""
    documents = table(spark, sf_dir, "documents")
    return quality.score(documents, quality.train(documents, table(spark, sf_dir, "labels")))


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every piece of every document in its sequence. Null and empty texts are their end token alone."""
    return packing.pack(table(spark, sf_dir, "documents"))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every row's shard and slot, law ``bytes``. Rows of equal text stay together; null texts are a group of their own."""
    return sharding.assign(table(spark, sf_dir, "documents"))


def op5_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's fingerprint beside its edited text's and the next document's."""
    return fingerprints.edited_likeness(table(spark, sf_dir, "documents"))


def op6_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page's verdict: the longest fitting rule's, else its host's reputation's. Null urls have an empty host and path."""
    pages = table(spark, sf_dir, "pages")
    seen = urls.outcomes(pages, urls.label_outcomes(table(spark, sf_dir, "labels")))
    return urls.judge(pages, urls.reputations(seen))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A score of every document, learned outside the held-out fold. Null and empty texts have the score of no match."""
    documents = table(spark, sf_dir, "documents")
    return toxicity.score(documents, toxicity.train(documents, table(spark, sf_dir, "labels")))


def op8_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every licence that a document holds, with its best template. Null and empty texts hold none."""
    return licences.scan(table(spark, sf_dir, "documents"))


def op9_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's unigram base score and model score, learned outside the held-out fold."""
    return lm.score(table(spark, sf_dir, "documents"))


def op10_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's class; classes are named by the place of their first row, so null and repeated ids do no harm."""
    return neardup.classes(table(spark, sf_dir, "documents")).select("doc_id", "class_id")


def queries() -> dict:
    return {k: f for k, f in globals().items() if k.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    return {"op1_decontamination": decontaminate.search_sql(), "op8_licences": licences.scan_sql()}
