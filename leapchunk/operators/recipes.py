"""Recipes, the chunk store, and restoring files."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .chunkers import KEYS, project
from .pool import pool_of


def build_recipes(chunks: DataFrame) -> DataFrame:
    """(keys, seq, fp, size): what rebuilds each file."""
    return chunks.select(*KEYS, "seq", "fp", F.col("length").alias("size"))


def build_store(files: DataFrame, chunks: DataFrame) -> DataFrame:
    """(fp2, fp, bytes): the first copy of each chunk. Only files that own a first copy are cut."""
    owners = pool_of(chunks).select("dataset", "fp", "first_pos.*")
    spans = chunks.join(owners, ["dataset", "fp", "generation", "lineage", "file_id", "seq"], "left_semi").groupBy(*KEYS).agg(F.collect_list(F.struct("fp", "offset", "length")).alias("spans"))
    cut = project(files).join(spans, list(KEYS)).select("content", F.explode("spans").alias("s"))
    return cut.select(F.substring("s.fp", 1, 2).alias("fp2"), F.col("s.fp").alias("fp"), F.substring("content", (F.col("s.offset") + 1).cast("int"), F.col("s.length")).alias("bytes"))


def write_store(store: DataFrame, path: str) -> None:
    """Parquet, partitioned by the first two digits of the fingerprint; adds to what is there."""
    store.repartition("fp2").write.partitionBy("fp2").mode("append").parquet(path)


def restore(recipes: DataFrame, store: DataFrame) -> DataFrame:
    """(keys, content): every file put together from the store."""
    parts = recipes.join(store.select("fp", "bytes").dropDuplicates(["fp"]), "fp").groupBy(*KEYS).agg(F.array_sort(F.collect_list(F.struct("seq", "bytes"))).alias("parts"))
    return parts.select(*KEYS, F.aggregate("parts", F.lit(b""), lambda a, x: F.concat(a, x["bytes"])).alias("content"))
