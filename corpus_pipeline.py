"""The corpus pipeline: five stages, each on all that the one before it kept.

Each stage takes (spark, docs, sf_dir); its result is written as Parquet and read again as the next
stage's ``docs``.  All but the last keep the columns of ``documents``; ``n_chars`` follows the text.
"""

from __future__ import annotations

import importlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CAPACITY, END = 4096, 1


def _sized(docs: DataFrame) -> DataFrame:
    return docs.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else docs


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules or the line labeller reject go."""
    from subsetsum.llm.common import documents, ship
    from subsetsum.llm.line_crf import fit_field, judged

    ship(spark)
    rules = judged(docs, fit_field(docs, documents(spark, sf_dir, "labels")))
    return rules.where("__rules.kept").select(docs.columns)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go; a document that loses its last word goes with them."""
    from subsetsum.llm.common import ship
    from subsetsum.llm.line_dedup import dedup_lines

    ship(spark)
    cleaned = dedup_lines(docs)
    left = (F.col("__lines.n_dropped") == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]")
    return _sized(cleaned.where(left).select(docs.columns))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays."""
    from subsetsum.llm.common import ship
    from subsetsum.llm.ngram_join import one_of_each

    ship(spark)
    return one_of_each(docs)


def redact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data gives way to the name of its kind."""
    from subsetsum.llm.common import ship
    from subsetsum.llm.pii import redacted

    ship(spark)
    return _sized(redacted(docs))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token sequences of at most 4096 ids."""
    from subsetsum.llm.common import ship
    from subsetsum.llm.packing import pack_documents

    ship(spark)
    return pack_documents(docs, importlib.import_module("subsetsum._tokenizer_assets").path("word_bpe_49k.json"), END, CAPACITY)


STAGES = [("quality_rules", quality_rules), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("pii", redact), ("packing", pack)]

#: The line labeller, union-find and packing are beyond SQL; tests hold the stages against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``, each written and read again; a stage's rows go once the next one is written."""
    from subsetsum.llm.common import delete, documents, folder

    docs, before = documents(spark, sf_dir), None
    for name, stage in STAGES:
        target = folder(spark, f"pipeline_{name}")
        stage(spark, docs, sf_dir).write.parquet(target)
        docs = spark.read.parquet(target)
        if before is not None:
            delete(spark, before)
        before = target
    return docs
