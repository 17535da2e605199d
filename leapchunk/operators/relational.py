"""Operators around the methods: joins, reports and set operations over chunk relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .chunkers import KEYS
from .measures import dedup_ratio
from .locality import running_sums
from .pool import mark_duplicates


def file_similarity(chunks: DataFrame, least: int = 2, hot: int = 1000) -> DataFrame:
    """(a, b, shared): pairs of files with different numbers of chunks that share more than ``least`` distinct chunks.

    A pair shares at least one chunk, so files meet on fingerprints. A fingerprint in more than ``hot`` files would make
    a pair of each two, chunk by chunk; its files are paired by their other chunks, and the hot chunks they share are added by
    comparing the short sorted arrays of hot chunks that each file carries. For pairs that share hot chunks only, files of
    one set of hot chunks are a class: classes meet on the rarest of their chunks, all but ``least``, and those that share enough give their files' pairs.
    """
    per = chunks.select("file_id", "fp").distinct()
    n = chunks.groupBy("file_id").agg(F.count("*").alias("n"))
    refs = per.groupBy("fp").agg(F.count("*").alias("files")).where("files > 1")
    d = per.join(refs, "fp")
    cold, hots = d.where(F.col("files") <= hot), d.where(F.col("files") > hot)
    a, b = cold.select("fp", F.col("file_id").alias("a")), cold.select("fp", F.col("file_id").alias("b"))
    pairs = a.join(b, "fp").where("a < b").groupBy("a", "b").agg(F.count("*").alias("shared"))
    carry = hots.groupBy("file_id").agg(F.collect_set("fp").alias("h"))
    none = F.array().cast("array<string>")
    pairs = pairs.join(carry.select(F.col("file_id").alias("a"), F.col("h").alias("ha")), "a", "left").join(carry.select(F.col("file_id").alias("b"), F.col("h").alias("hb")), "b", "left")
    pairs = pairs.withColumn("shared", F.col("shared") + F.size(F.array_intersect(F.coalesce("ha", none), F.coalesce("hb", none))))
    sets = carry.select("file_id", F.array_sort("h").alias("h")).where(F.size("h") > least)
    classes = sets.select("h").distinct()
    rare = hots.select("fp", "files").distinct()
    order = classes.select("h", F.explode("h").alias("fp")).join(rare, "fp").groupBy("h").agg(F.array_sort(F.collect_list(F.struct("files", "fp"))).alias("o"))
    heads = order.select("h", F.explode(F.slice("o.fp", F.lit(1), F.size("o") - least)).alias("fp"))
    met = heads.withColumnRenamed("h", "ha").join(heads.withColumnRenamed("h", "hb"), "fp").select("ha", "hb").distinct()
    met = met.withColumn("shared", F.size(F.array_intersect("ha", "hb")).cast("bigint")).where(F.col("shared") > least)
    both = met.join(sets.select(F.col("file_id").alias("a"), F.col("h").alias("ha")), "ha").join(sets.select(F.col("file_id").alias("b"), F.col("h").alias("hb")), "hb").where("a < b")
    pairs = pairs.select("a", "b", "shared").unionByName(both.select("a", "b", "shared").join(pairs.select("a", "b"), ["a", "b"], "left_anti"))
    sizes = lambda k: n.select(F.col("file_id").alias(k), F.col("n").alias(f"n_{k}"))
    return pairs.join(sizes("a"), "a").join(sizes("b"), "b").where((F.col("shared") > least) & (F.col("n_a") != F.col("n_b"))).select("a", "b", "shared")


def version_delta(chunks: DataFrame) -> DataFrame:
    """(lineage, generation, kept, added): distinct chunks of each generation that the one before has, and has not."""
    now = chunks.select("lineage", "generation", "fp").distinct()
    before = now.select("lineage", (F.col("generation") + 1).alias("generation"), "fp", F.lit(True).alias("old"))
    j = now.join(before, ["lineage", "generation", "fp"], "left")
    return j.groupBy("lineage", "generation").agg(F.count(F.when(F.col("old"), 1)).alias("kept"), F.count(F.when(F.col("old").isNull(), 1)).alias("added"))


def version_setops(chunks: DataFrame, g: int, op: str) -> DataFrame:
    """(lineage, fp) of generation g against g - 1. op: union, union_all, intersect, intersect_all, except, except_all."""
    of = lambda k: chunks.where(F.col("generation") == k).select("lineage", "fp")
    a, b = of(g), of(g - 1)
    return {
        "union": lambda: a.union(b).distinct(),
        "union_all": lambda: a.unionAll(b),
        "intersect": lambda: a.intersect(b),
        "intersect_all": lambda: a.intersectAll(b),
        "except": lambda: a.subtract(b),
        "except_all": lambda: a.exceptAll(b),
    }[op]()


def ratio_cube(chunks: DataFrame, by: tuple[str, str], how: str = "cube") -> DataFrame:
    """Input and stored bytes by grouping sets of two columns; a stored chunk belongs to the group of its first file."""
    d = mark_duplicates(chunks).withColumn("stored", F.when(F.col("is_dup"), 0).otherwise(F.col("length")))
    g = d.cube(*by) if how == "cube" else d.rollup(*by)
    return g.agg(F.sum(F.col("length").cast("bigint")).alias("input_bytes"), F.sum(F.col("stored").cast("bigint")).alias("stored_bytes"), F.grouping_id().alias("level"))


def top_chunks(chunks: DataFrame, k: int = 10) -> DataFrame:
    """The ``k`` most referenced chunks."""
    return chunks.groupBy("fp").agg(F.count("*").alias("refs"), F.max("length").alias("length")).orderBy(F.desc("refs"), "fp").limit(k)


def running_unique_bytes(chunks: DataFrame) -> DataFrame:
    """(keys, bytes, unique_bytes, running_bytes, running_unique): bytes so far after each file of a lineage."""
    d = mark_duplicates(chunks).withColumn("u", F.when(F.col("is_dup"), 0).otherwise(F.col("length")))
    per = d.groupBy(*KEYS).agg(F.sum(F.col("length").cast("bigint")).alias("bytes"), F.sum(F.col("u").cast("bigint")).alias("unique_bytes"))
    return running_sums(per, {"bytes": "running_bytes", "unique_bytes": "running_unique"}).select(*KEYS, "bytes", "unique_bytes", "running_bytes", "running_unique")


def nearby_bytes(chunks: DataFrame, span: int = 65536) -> DataFrame:
    """Bytes of chunks that begin within ``span`` bytes before each chunk: a frame by value."""
    w = Window.partitionBy(*KEYS).orderBy("offset").rangeBetween(-span, 0)
    return chunks.select(*KEYS, "seq", F.sum(F.col("length").cast("bigint")).over(w).alias("nearby"))


def rank_chunks(chunks: DataFrame) -> DataFrame:
    """Ranks of a file's distinct chunks by references inside the file."""
    d = chunks.groupBy(*KEYS, "fp").agg(F.count("*").alias("refs"))
    w = Window.partitionBy(*KEYS).orderBy(F.desc("refs"), "fp")
    r = Window.partitionBy(*KEYS).orderBy(F.desc("refs"))
    return d.select(*KEYS, "fp", "refs", F.row_number().over(w).alias("place"), F.rank().over(r).alias("rank"), F.dense_rank().over(r).alias("dense"), F.ntile(4).over(w).alias("quarter"), F.percent_rank().over(r).alias("percent"), F.cume_dist().over(r).alias("cume"))


def compare_methods(results: DataFrame, value: str = "ratio", methods: tuple[str, ...] = ("regular", "FF", "RWT", "MT", "FPT")) -> DataFrame:
    """Methods as columns."""
    return results.groupBy("dataset").pivot("method", list(methods)).agg(F.first(value))


def uncompare(wide: DataFrame, methods: tuple[str, ...] = ("regular", "FF", "RWT", "MT", "FPT"), value: str = "ratio") -> DataFrame:
    return wide.unpivot(["dataset"], list(methods), "method", value)


def approx_ratio(chunks: DataFrame, error: float = 0.02) -> DataFrame:
    """Ratio of chunk counts from a HyperLogLog of fingerprints: sketches are merged, fingerprints are not shuffled."""
    return chunks.groupBy("dataset").agg((F.count("*") / F.approx_count_distinct("fp", error)).alias("approx_ratio"), F.percentile_approx("length", [0.1, 0.5, 0.9], 10000).alias("length_percentiles"))


def size_percentiles(chunks: DataFrame, by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    q = F.percentile("length", F.array(F.lit(0.1), F.lit(0.5), F.lit(0.9)))
    return chunks.groupBy(*by).agg(q.alias("q"), F.count_distinct("length").alias("sizes")).select(*by, F.col("q")[0].alias("p10"), F.col("q")[1].alias("p50"), F.col("q")[2].alias("p90"), "sizes")


def slot_map(costs: DataFrame) -> DataFrame:
    """(dataset, hits: map of slot to hits, empty slots left out)."""
    d = costs.select("dataset", F.posexplode("hits").alias("slot", "n")).groupBy("dataset", "slot").agg(F.sum("n").alias("n"))
    return d.groupBy("dataset").agg(F.map_filter(F.map_from_entries(F.array_sort(F.collect_list(F.struct("slot", "n")))), lambda k, v: v > 0).alias("hits"))


def ratio_by_label(chunks: DataFrame, labels: DataFrame) -> DataFrame:
    """Ratio within each quality and toxicity label; files without label form a group."""
    d = chunks.join(labels.select(F.col("doc_id").alias("file_id"), "quality", "toxic"), "file_id", "left")
    return dedup_ratio(d, ("quality", "toxic"))
