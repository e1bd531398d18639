"""A training corpus in five stages: quality rules, line dedup, near dedup, secret removal and packing.

Each stage takes (spark, docs, sf_dir) and works on all rows the stage before it kept.  ``run`` writes every
stage's rows as Parquet in the shared folder, reads them again for the next and removes what the stage before left there.  Null texts are
empty texts from the line stage on; an empty table passes through all stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from redundancy_lens.llm import line_dedup, near_dups, quality, secrets
from redundancy_lens.llm.queries import SHARED_MEMO, packed
from redundancy_lens.llm.shared import MADE, documents, drop_all_but_last, materialise
from redundancy_lens.shipping import ship


def _recounted(rows: DataFrame, like: DataFrame) -> DataFrame:
    """The columns of ``like``, with the character count of the new text."""
    if "n_chars" in like.columns:
        rows = rows.withColumn("n_chars", F.char_length("text").cast(like.schema["n_chars"].dataType))
    return rows.select(*(F.col(f"`{c}`") for c in like.columns))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go."""
    ship(spark)
    return quality.keep_good(docs)


def line_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines found in too many documents go, but for the document with the largest id."""
    out = line_dedup.dedup_lines(docs)
    return _recounted(out.select(*(F.col("kept").alias("text") if c == "text" else F.col(f"row.`{c}`").alias(c) for c in docs.columns)), docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays: the one with the smallest id."""
    ship(spark)
    return near_dups.one_of_each(docs)


def secret_spans(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets, also those in encoded layers, are masked in the text."""
    ship(spark)
    return _recounted(secrets.redact(docs), docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences."""
    ship(spark)
    return packed(docs, SHARED_MEMO)


STAGES = [
    ("quality rules", quality_rules),
    ("line dedup", line_rules),
    ("near dedup", near_copies),
    ("secret scan", secret_spans),
    ("packing", packing),
]

#: Tokens and decoded layers are beyond SQL; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, start = documents(spark, sf_dir), len(MADE)
    for name, stage in STAGES:
        rows = materialise(stage(spark, rows, sf_dir), name.replace(" ", "-"))
        drop_all_but_last(spark, start)
    return rows
