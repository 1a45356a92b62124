"""The corpus pipeline: five stages, each written and read again as the next one's documents."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pdq.llm import decontaminate, mixing, quality
from pdq.llm.common import table, written
from pdq.llm.neardup import NearDuplicates
from pdq.llm.substrings import remove_repeats

#: Strings of so many bytes count as repeated passages: a passage of over 50 words has at least 101. Op2 has 50, which also cuts short lines that ordinary documents share.
PASSAGE_BYTES = 100
ORACLE_SQL = None


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the quality rules reject."""
    return quality.assess(docs, keep_only=True)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document, that of the smallest id, of each class of near-duplicates; rows of null id or without a word are kept.

    A document is an id with its text: rows of one id with different texts are documents of their own, which in a class without another id go by a hash of both. Rows that are equal in both
    are repeats, of which one stays, that of the smallest hash over all columns.
    """
    texts = docs.filter("doc_id is not null").groupBy("doc_id").agg(F.min(F.xxhash64("text")).alias("low"), F.max(F.xxhash64("text")).alias("high"))
    clashes = written(texts.filter("low <> high").select(F.col("doc_id").alias("__id")), "clashes")
    own = F.xxhash64("doc_id", "text").bitwiseAND(F.lit((1 << 62) - 1)).bitwiseOR(F.lit(1 << 62))  # above all usual ids
    if clashes.isEmpty():
        keyed = docs.withColumn("__key", F.col("doc_id").cast("bigint"))
    else:
        keyed = docs.join(clashes, docs["doc_id"] == clashes["__id"], "left").withColumn("__key", F.when(F.col("__id").isNotNull(), own).otherwise(F.col("doc_id"))).drop("__id")
    classes = NearDuplicates(keyed.select("__key", "text"), key="__key").classes()
    classes = classes.filter("doc is not null").groupBy(F.col("doc").alias("__doc")).agg(F.first("class_id").alias("__class"), F.count("*").alias("__n"))
    classes = written(classes.filter("__doc <> __class or __n > 1"), "duplicates")
    same = F.col("__key") == F.col("__doc")
    kept = keyed.join(classes.filter("__doc <> __class"), same, "left_anti")
    again = classes.filter("__doc = __class")
    if not again.isEmpty():
        first = Window.partitionBy("__key").orderBy(F.xxhash64(*docs.columns))
        some = kept.join(again, same, "left_semi").withColumn("__row", F.row_number().over(first)).filter("__row = 1").drop("__row")
        kept = kept.join(again, same, "left_anti").unionByName(some)
    return kept.select(*docs.columns)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts passages of at least PASSAGE_BYTES that a document of a smaller id has too; a document of which only white space is left goes, as do empty ones."""
    return remove_repeats(docs, length=PASSAGE_BYTES, replace=True).filter(F.col("text").rlike(r"[^\x20\x09-\x0D]"))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that hold a benchmark item."""
    return decontaminate.screen(docs, table(spark, sf_dir, "benchmark"), keep_only=True)


def target_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Adds rate and copies of each document, and drops those without a copy."""
    return mixing.mix(docs, mixing.labelled_domains(docs, table(spark, sf_dir, "labels")), mixing.TARGETS, keep_only=True)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("repeated_passages", repeated_passages),
    ("decontamination", decontamination),
    ("target_mix", target_mix),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
