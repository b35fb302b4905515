"""The thin driver queries of the training-data operators and their SQL, where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat, html_text, jaccard, line_dedup, media, packing, pii, quality, suffix_dedup
from ._common import documents


def byte_bpe() -> str:
    """The tokenizer file of the box; a parameter of every operator that encodes."""
    from pagestruct import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.dedup(documents(spark, sf_dir)).drop("kept")


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir), byte_bpe())


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.detect(documents(spark, sf_dir))


def op4_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.format_conversations(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_digests(documents(spark, sf_dir), byte_bpe())


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.dedup(documents(spark, sf_dir).select("doc_id", "text"), equal_words=line_dedup.EQUAL_WORDS)
    return done.select("doc_id", "__lines.*", F.sha2("text", 256).alias("text_sha256"))


def op7_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.main_text(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = quality.score(documents(spark, sf_dir), carry=("doc_id",))
    q = F.col("quality")
    return scored.select("doc_id", *[q[k].alias(k) for k in quality.FEATURES], q["base_failed"].alias("base_failed"), q["kept"].alias("kept"), q["p_good"].alias("p_good"))


def op9_audio_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.digests(documents(spark, sf_dir))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.near_duplicates(documents(spark, sf_dir))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_suffix_array_dedup": op1_suffix_array_dedup,
    "op2_packing": op2_packing,
    "op3_pii": op3_pii,
    "op4_chat_formatting": op4_chat_formatting,
    "op5_bpe": op5_bpe,
    "op6_line_dedup": op6_line_dedup,
    "op7_html_extraction": op7_html_extraction,
    "op8_quality_rules": op8_quality_rules,
    "op9_audio_features": op9_audio_features,
    "op10_jaccard_join": op10_jaccard_join,
}

ORACLES: dict[str, str] = {
    "op4_chat_formatting": chat.FORMAT_SQL,
}
