"""Fingerprints, duplicates and the hint lists as relations.

The order of arrival is (generation, file_id, seq) inside a dataset; the first chunk of a fingerprint is the one
that is stored. Aggregations on fingerprints combine before the shuffle, so a fingerprint with very many references
costs each task one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .chunkers import KEYS

ARRIVAL = ("generation", "lineage", "file_id", "seq")


def arrival() -> Column:
    return F.struct(*ARRIVAL)


def pool_of(chunks: DataFrame) -> DataFrame:
    """(dataset, fp, length, first_pos, refs): one row for each stored chunk."""
    return chunks.groupBy("dataset", "fp").agg(F.max("length").alias("length"), F.min(arrival()).alias("first_pos"), F.count("*").alias("refs"))


def mark_duplicates(chunks: DataFrame) -> DataFrame:
    """Adds is_dup: the fingerprint has come before in the dataset's order of arrival."""
    first = chunks.groupBy("dataset", "fp").agg(F.min(arrival()).alias("_first"))
    return chunks.join(first, ["dataset", "fp"]).withColumn("is_dup", arrival() != F.col("_first")).drop("_first")


def successors(chunks: DataFrame, also: tuple[str, ...] = ()) -> DataFrame:
    """(lineage, fp, size, last_byte, generation, file_id, seq, other columns asked for): each chunk's follower in its file."""
    w = Window.partitionBy(*KEYS).orderBy("seq")
    return chunks.select(*KEYS, *[c for c in also if c not in KEYS], "fp", "seq", F.lead("length").over(w).alias("size"), F.lead("last_byte").over(w).alias("next_last")).where("size is not null")


def learn_hints(chunks: DataFrame, k: int = 2, min_size: int = 0, by: tuple[str, ...] = ("fp",)) -> DataFrame:
    """(by..., hints): the ``k`` most recent distinct sizes of the follower, newest first, with its last byte."""
    s = successors(chunks).where(F.col("size") >= min_size)
    recent = s.groupBy(*by, "size").agg(F.max(F.struct("generation", "file_id", "seq", "next_last")).alias("at"))
    # by now at most one row for each size that a chunk can have
    ranked = recent.groupBy(*by).agg(F.reverse(F.array_sort(F.collect_list(F.struct("at", "size")))).alias("all"))
    return ranked.select(*by, F.transform(F.slice("all", 1, k), lambda x: F.struct(x["size"].alias("size"), x["at"]["next_last"].alias("last_byte"))).alias("hints"))


def lru_touch(items: Column, size: Column, k: int) -> Column:
    """An array of sizes after one more use of ``size``."""
    return F.slice(F.array_prepend(F.array_remove(items, size), size), 1, k)


def hints_from_recipes(recipes: DataFrame) -> DataFrame:
    """(fp, hint): the follower's size in the first recipe record of each fingerprint, by way of the recipe.

    The plain alternative to size lists: it joins through recipes, and a recipe that is deleted takes its hints along.
    """
    w = Window.partitionBy("file_id").orderBy("seq")
    chained = recipes.select("fp", "file_id", "seq", F.lead("size").over(w).alias("next_size"))
    return chained.where("next_size is not null").groupBy("fp").agg(F.min_by("next_size", F.struct("file_id", "seq")).alias("hint"))


#: Bytes of a pool entry in a broadcast hash table, and the most that are broadcast.
ENTRY_BYTES, BROADCAST_BYTES = 200, 64 << 20


def lookup(chunks: DataFrame, pool: DataFrame, how: str = "merge") -> DataFrame:
    """Joins chunks with the pool's entries; ``how`` hints the join: shuffle_hash, merge, or broadcast.

    A pool is broadcast only if its entries, which are counted first, are few enough; else the join is by merge.
    """
    if how == "broadcast" and pool.count() * ENTRY_BYTES > BROADCAST_BYTES:
        how = "merge"
    return chunks.join(pool.select("dataset", "fp", "refs", "first_pos").hint(how), ["dataset", "fp"])


def dup_chunks(chunks: DataFrame, known: DataFrame) -> DataFrame:
    return chunks.join(known.select("fp"), "fp", "left_semi")


def new_chunks(chunks: DataFrame, known: DataFrame) -> DataFrame:
    return chunks.join(known.select("fp"), "fp", "left_anti")
