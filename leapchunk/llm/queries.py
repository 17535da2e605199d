"""The registered queries of the ten operators, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import merkle, quality_rules, substring_dedup
from .common import documents


def op1_merkle_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .merkle import edited_fingerprints

    return edited_fingerprints(documents(spark, sf_dir))


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from leapchunk import _tokenizer_assets

    from .token_counts import count_tokens

    return count_tokens(documents(spark, sf_dir), _tokenizer_assets.path("piece_bpe_32k.model"))


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from leapchunk import _tokenizer_assets

    from .byte_bpe import encode_digests

    return encode_digests(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from leapchunk import _tokenizer_assets

    from .packing import pack, pieces_of

    return pack(pieces_of(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json")))


def op5_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .simhash import near_duplicates

    return near_duplicates(documents(spark, sf_dir)).selectExpr("doc_id", "lower(lpad(hex(fp), 16, '0')) AS fingerprint", "component_id")


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .kneser_ney import classify

    return classify(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op7_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .html_text import extract_pages

    return extract_pages(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substring_dedup import removal_digests

    return removal_digests(documents(spark, sf_dir))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality_rules import judge

    return judge(documents(spark, sf_dir)).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language import held_out, identify, train

    docs = documents(spark, sf_dir)
    model = train(docs.where(~held_out(F.col("doc_id"))))
    return identify(docs, model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_merkle_fingerprints, op2_token_counts, op3_byte_bpe, op4_best_fit_packing, op5_simhash_groups, op6_quality_classifier, op7_html_text, op8_substring_dedup, op9_quality_rules, op10_language_id)}
ORACLES: dict[str, str] = {"op1_merkle_fingerprints": merkle.ORACLE_SQL, "op8_substring_dedup": substring_dedup.ORACLE_SQL, "op9_quality_rules": quality_rules.ORACLE_SQL}
