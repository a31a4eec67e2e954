"""What the corpus operators share: tables, hold-out folds, labels."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rankstream.plans.stage import cut

DOC_COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def replayable(documents: DataFrame) -> DataFrame:
    """The table itself if its plan only scans, filters and projects; else a written copy, whose rows keep their places."""
    nodes = {re.sub(r"^[\s:+-]*", "", x).split(" ")[0].split("[")[0] for x in documents._jdf.queryExecution().optimizedPlan().toString().splitlines()}
    return documents if nodes <= {"Project", "Filter", "Relation", ""} else cut(documents, "documents")


def fold(doc_id: Column, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``; a null id falls in fold -1."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(parts)), F.lit(-1))


def labelled_sample(labels: DataFrame, column: str, parts: int, held: int, bound: int) -> DataFrame:
    """At most ``bound`` (doc_id, label) rows outside the held-out fold, chosen by a hash of the id.

    Ids with several labels take the largest; null ids and labels are left out.
    """
    usable = labels.where(F.col("doc_id").isNotNull() & F.col(column).isNotNull()).where(fold(F.col("doc_id"), parts) != held)
    one = usable.groupBy("doc_id").agg(F.max(F.col(column).cast("int")).alias("label"))
    return one.orderBy(F.xxhash64("doc_id"), "doc_id").limit(bound)


def training_texts(documents: DataFrame, labels: DataFrame, column: str, parts: int, held: int, bound: int) -> DataFrame:
    """(doc_id, label, text) of the sampled documents, one text for each id: at most ``bound`` rows.

    The ids are few by the bound, so they are broadcast; of rows that share an id
    the one with the least hash of its text counts.
    """
    ids = labelled_sample(labels, column, parts, held, bound)
    rows = documents.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).join(F.broadcast(ids), "doc_id")
    return rows.groupBy("doc_id", "label").agg(F.min_by("text", F.struct(F.xxhash64("text"), "text")).alias("text"))
