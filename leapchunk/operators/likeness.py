"""How near one chunking's boundaries are to another's."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .chunkers import KEYS
from .measures import dedup_ratio


def boundary_likeness(a: DataFrame, b: DataFrame) -> DataFrame:
    """(dataset, both, only_a, only_b, jaccard): boundaries of the two chunkings of the same files."""
    ends = lambda c, n: c.select(*KEYS, (F.col("offset") + F.col("length")).alias("end"), F.lit(True).alias(n))
    j = ends(a, "in_a").join(ends(b, "in_b"), [*KEYS, "end"], "full_outer")
    both, in_a, in_b = (F.count(F.when(c, 1)) for c in (F.col("in_a") & F.col("in_b"), F.col("in_a"), F.col("in_b")))
    return j.groupBy("dataset").agg(both.alias("both"), (in_a - both).alias("only_a"), (in_b - both).alias("only_b"), (both / F.count("*")).alias("jaccard"))


def chunk_set_likeness(a: DataFrame, b: DataFrame) -> DataFrame:
    """(dataset, jaccard, ratio_a, ratio_b, ratio_kept) over distinct fingerprints."""
    s = lambda c, n: c.select("dataset", "fp").distinct().withColumn(n, F.lit(True))
    j = s(a, "in_a").join(s(b, "in_b"), ["dataset", "fp"], "full_outer").groupBy("dataset").agg((F.count(F.when(F.col("in_a") & F.col("in_b"), 1)) / F.count("*")).alias("jaccard"))
    r = lambda c, n: dedup_ratio(c).select("dataset", F.col("ratio").alias(n))
    return j.join(r(a, "ratio_a"), "dataset").join(r(b, "ratio_b"), "dataset").withColumn("ratio_kept", F.col("ratio_a") / F.col("ratio_b"))


def nearest_boundary(a: DataFrame, b: DataFrame) -> DataFrame:
    """(keys, end, nearest): for each boundary of ``a`` the last boundary of ``b`` at or before it (null if none).

    An as-of join as one union and one window, so that no pair of rows is made.
    """
    mark = lambda c, side: c.select(*KEYS, (F.col("offset") + F.col("length")).alias("end"), F.lit(side).alias("side"))
    w = Window.partitionBy(*KEYS).orderBy("end", "side").rowsBetween(Window.unboundedPreceding, 0)
    both = mark(b, 0).unionByName(mark(a, 1))
    return both.withColumn("nearest", F.last(F.when(F.col("side") == 0, F.col("end")), ignorenulls=True).over(w)).where("side = 1").drop("side")


def resync_distance(a: DataFrame, b: DataFrame) -> DataFrame:
    """(dataset, boundaries, off, mean_distance): how far boundaries of ``a`` lie after the last one of ``b``."""
    gap = F.col("end") - F.coalesce("nearest", F.lit(0))
    return nearest_boundary(a, b).groupBy("dataset").agg(F.count("*").alias("boundaries"), F.sum((gap > 0).cast("bigint")).alias("off"), F.avg(gap).alias("mean_distance"))
