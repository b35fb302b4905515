"""A training corpus from ``documents``: five stages, each written as Parquet and read again by the next.

Defined cases, for every stage: a null text is no text and fails the quality rules; handed
to a later stage it stays null and counts as empty; empty and very long texts are taken
whole; rows without doc_id are kept as they are by the join and handled like others
elsewhere; repeated rows and ties are decided alike (the smallest id stays); columns of
any other name pass through all stages but the last; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pagestruct.llm import jaccard, line_dedup, packing, pii, quality
from pagestruct.llm._common import documents, materialise, release, scratch
from pagestruct.llm.queries import byte_bpe

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def _recount(docs: DataFrame) -> DataFrame:
    """``n_chars`` follows a changed text."""
    return docs.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else docs


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules reject go."""
    return quality.filter_documents(docs)


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated and near-repeated lines go; a document of which only white space is left goes with them."""
    done = line_dedup.dedup(docs, equal_words=line_dedup.EQUAL_WORDS)
    emptied = (F.col("__lines.n_removed") > 0) & ~F.coalesce(F.col("text").rlike(r"[^\x20\x09-\x0D]"), F.lit(False))
    return _recount(done.where(~emptied).select(*docs.columns))


def jaccard_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays: the one with the smallest id.

    Documents are compared by the texts handed on and by those that stood in the table: of
    a near copy line dedup leaves little but the lines that differ, and these no longer
    tell what it is a copy of; others become near duplicates only by the lines that went.
    """
    return jaccard.keep_first(docs, former=documents(spark, sf_dir))


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data gives way to the name of its kind."""
    return _recount(pii.redact(docs))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in sequences of 2048 tokens."""
    return packing.pack(docs, byte_bpe())


STAGES: list[tuple[str, Stage]] = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup_stage),
    ("jaccard_join", jaccard_stage),
    ("pii", pii_stage),
    ("packing", packing_stage),
]

#: SQL cannot express the tokenizer, the classifier or the dynamic programme.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows. A stage's own tables and its predecessor's rows go once it is written."""
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        with scratch(spark) as own:
            done = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
            own.pop()
        release(docs)
        docs = done
    return docs
