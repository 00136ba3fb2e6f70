"""A corpus pipeline out of the corpus operators: every stage works on all that
its predecessor kept, and is written to the cluster's shared folder before the
next one reads it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.llm import decontaminate, near_dedup, packing, quality, secret_scan
from deltainfer.llm.common import materialize, table


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier accepts."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near-duplicates, the one of the smallest doc_id.
    Rows have a key of their own, since ids may be null or repeated."""
    rows, _ = materialize(docs.withColumn("_row", F.monotonically_increasing_id()), "rows")
    groups = near_dedup.near_duplicates(rows.select(F.col("_row").alias("doc_id"), "text")).select(F.col("doc_id").alias("_row"), "component_id")
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "_row")
    first = rows.select("_row", "doc_id").join(groups, "_row").groupBy("component_id").agg(F.min(order)["_row"].alias("_row"))
    held, _ = materialize(first.select("_row"), "held")
    return holding(rows, held).select(*docs.columns)


def holding(rows: DataFrame, held: DataFrame) -> DataFrame:
    """The *rows* whose unique _row is one of *held*. Their texts are not shuffled
    while the ids that stay, or those that go, may be broadcast."""
    stay = held.count()
    go = rows.count() - stay
    if go <= min(stay, near_dedup.FEW):
        gone, _ = materialize(rows.select("_row").join(held, "_row", "left_anti"), "gone")
        return rows.join(F.broadcast(gone), "_row", "left_anti")
    return rows.join(F.broadcast(held) if stay <= near_dedup.FEW else held, "_row", "left_semi")


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no copy of a benchmark item."""
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark")).select(*docs.columns)


def secret_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with the secrets in their texts masked and n_chars set anew."""
    return secret_scan.mask(docs).withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in their sequences."""
    return packing.pack(docs)


STAGES = [
    ("quality", quality_stage),
    ("near_duplicates", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("secrets", secret_stage),
    ("packing", packing_stage),
]

#: Trained models and token ids are beyond SQL; the tests check each stage by brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs, _ = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
