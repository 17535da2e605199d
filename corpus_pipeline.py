"""A corpus pipeline from five of the training-data operators.

``STAGES`` lists (name, function); each function takes (spark, docs, sf_dir) and returns a DataFrame, which
is written as Parquet and reread as the next one's docs. All stages but the last return the columns of
documents; the last returns packed pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from leapchunk.llm import kneser_ney, packing, quality_rules, simhash, substring_dedup
from leapchunk.llm.common import Scratch, documents


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality_rules.keep_good(docs)


def classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return kneser_ney.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_one(docs)


def substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return substring_dedup.strip_repeats(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from leapchunk import _tokenizer_assets

    # workers keep their caches while other stages run, so this one is kept small
    return packing.pack(packing.pieces_of(docs, _tokenizer_assets.path("word_bpe_49k.json"), cache_bytes=60_000_000))


STAGES = [("quality rules", rules), ("quality classifier", classifier), ("near dedup", near_dedup), ("substring dedup", substrings), ("best-fit packing", pack)]

#: SQL cannot express the perplexity, the fingerprints or the tokenizer.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the table of documents, each stage's result written to the shared folder and reread."""
    scratch, df = Scratch(spark, "pipeline"), documents(spark, sf_dir)
    for _, stage in STAGES:
        df = scratch.keep(stage(spark, df, sf_dir))
    return df
