"""The corpus pipeline: stages applied in turn to the table of documents.

Each stage takes (spark, docs, sf_dir) and returns the rows it keeps, with all
columns of documents; the last returns the packed pieces of what is left. Every
result is written as Parquet and reread, so a lost executor costs one stage.

Nulls, empty texts, ties, repeated rows, empty tables and other columns are the
operators' matter: a null text counts as empty in every stage; a null or repeated
doc_id changes no decision but that rows labelled by id are learned from; repeated
rows are one class, of which the first row stays; columns that documents have
beside their own go through all stages but the last, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rankstream.llm import decontaminate, neardup, packing, quality, toxicity
from rankstream.llm.common import table
from rankstream.plans.ship import ship
from rankstream.plans.stage import settled


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts; it learns from the whole table's labels."""
    model = quality.train(table(ship(spark), sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return quality.keep(docs, model)


def not_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which the toxicity grammar matches too little to reject them."""
    model = toxicity.train(table(ship(spark), sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return toxicity.keep(docs, model)


def distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near-duplicates."""
    ship(spark)
    return neardup.keep_one(docs)


def clean_of_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that contain no benchmark item."""
    return decontaminate.keep(docs, table(ship(spark), sf_dir, "benchmark"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of power-of-two length of each document."""
    ship(spark)
    return packing.pack(docs)


STAGES = [
    ("quality classifier", good_quality),
    ("toxicity", not_toxic),
    ("MinHash near-dedup", distinct),
    ("benchmark decontamination", clean_of_benchmark),
    ("packing", packed),
]
#: Trained models, signatures and token ids are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = settled(spark, lambda stage=stage, docs=docs: stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return docs
