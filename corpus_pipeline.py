"""The corpus pipeline: five stages, each of which works on all that the one before kept.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the
last return the columns of ``docs``.  ``run`` applies them to the documents
table and writes what each stage returns as Parquet in the shared folder, so a
lost executor never costs more than one stage.

Every row is judged by itself: rows that share an id, or have none, are told
apart by their texts.  Columns of any name are carried.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dictspan.llm.common import crc_mod, shared_folder, table
from dictspan.llm.decontaminate import without_leaks
from dictspan.llm.langid import UNKNOWN, identify
from dictspan.llm.mixing import mixed_documents
from dictspan.llm.pii import find_pii
from dictspan.llm.simhash import one_of_each

#: Share of a text that may be in none of the learned languages.
FOREIGN = 0.75


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without letters and those that are mostly in none of the learned languages."""
    names = tuple(docs.columns)
    found = identify(docs, docs.where(crc_mod("doc_id", 4) != 2), keep=names)
    kept = found.where((F.col("language") != UNKNOWN) & (F.col("foreign") <= FOREIGN))
    return kept.select(*(F.col(f"kept_{c}").alias(c) for c in names))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies: the one of the smallest id, null last, then by a hash of the text."""
    return one_of_each(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark passage."""
    return without_leaks(docs, table(spark, sf_dir, "benchmark"))


def personal_data_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data by its kind; keeps every document."""
    names = tuple(docs.columns)
    found = find_pii(docs, redact=True, keep=tuple(c for c in names if c != "text"))
    changed = {"text": F.col("redacted"), "n_chars": F.length("redacted").cast("long")}
    return found.select(*(changed.get(c, F.col(f"kept_{c}") if c != "text" else None).alias(c) for c in names))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """How many words of each document the mix takes."""
    return mixed_documents(docs)


STAGES = [
    ("language identification", language_stage),
    ("simhash near-duplicates", near_duplicate_stage),
    ("benchmark decontamination", decontamination_stage),
    ("personal data", personal_data_stage),
    ("source mixing", mixing_stage),
]

#: The stages hold trained networks and fingerprints, which SQL does not express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, folder = table(spark, sf_dir, "documents"), f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES[:-1]):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return STAGES[-1][1](spark, docs, sf_dir)
