"""Choices made before a run: whether leaping pays, and for whom."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.chunkers import cdc_chunks
from ..operators.leap import leap_chunks
from ..operators.measures import dedup_ratio, total_costs
from ..operators.summary import Feed, summarise
from ..params import SMALL, ChunkParams, HintParams
from ..sources.scratch import cut_lineage

#: Below this ratio there is next to nothing to leap over, and ordering the files costs a shuffle of their bytes.
LEAST_RATIO = 1.2


def sampled_ratio(chunks: DataFrame, prefix: str = "0", by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    """Ratio over the chunks whose fingerprint starts with ``prefix``: all copies of a chunk are in the sample or none, so
    it is unbiased by chunks, at 1/16 of the shuffle for one digit. An estimator that is a sample by design."""
    return dedup_ratio(chunks.where(F.col("fp").startswith(prefix)), by)


def plan_lineages(files: DataFrame, params: ChunkParams = SMALL) -> DataFrame:
    """(dataset, lineage, ratio, choice): leap where the ratio of all chunks promises duplicates, else regular. Every lineage has a row."""
    r = dedup_ratio(cdc_chunks(files, params), ("dataset", "lineage"))
    r = files.select("dataset", "lineage").distinct().join(r, ["dataset", "lineage"], "left")
    return r.select("dataset", "lineage", "ratio", F.when(F.col("ratio") >= LEAST_RATIO, "leap").otherwise("regular").alias("choice"))


def planned_chunks(files: DataFrame, params: ChunkParams = SMALL, hints: HintParams = HintParams(), accept: str = "MT") -> DataFrame:
    """Leaps in the lineages where it pays and rolls in the others, which are then neither ordered nor shuffled."""
    choice = plan_lineages(files, params).where("choice = 'leap'").select("dataset", "lineage")
    leap, rest = files.join(choice, ["dataset", "lineage"], "left_semi"), files.join(choice, ["dataset", "lineage"], "left_anti")
    return leap_chunks(leap, params, hints, accept).unionByName(cdc_chunks(rest, params))


def planned_ratios(feed: Feed, params: ChunkParams = SMALL, hints: HintParams = HintParams(), accept: str = "MT") -> DataFrame:
    """``dedup_ratio`` by lineage of ``planned_chunks``, for a feed whose datasets are the lineages: (lineage, input_bytes, ..., redundancy).

    Every lineage is rolled for its exact ratio; only those that it promises duplicates are made again, to leap.
    """

    def ratios(feed: Feed, method: str) -> DataFrame:
        costs, stored = summarise(feed, (method,), params, hints)
        d = total_costs(costs).select("dataset", F.col("n_bytes").alias("input_bytes"), "chunks")
        s = stored.withColumnRenamed("dataset", "_d").drop("method")
        d = d.join(s, F.col("dataset").eqNullSafe(F.col("_d")))
        d = d.select(F.col("dataset").alias("lineage"), "input_bytes", "stored_bytes", "chunks", "unique_chunks")
        return cut_lineage(d.withColumn("ratio", F.col("input_bytes") / F.col("stored_bytes")).withColumn("redundancy", 1 - F.col("stored_bytes") / F.col("input_bytes")))

    rolled = ratios(feed, "regular")
    pays = [r.lineage for r in rolled.where((F.col("ratio") >= LEAST_RATIO) & F.col("lineage").isNotNull()).select("lineage").collect()]
    if not pays:
        return rolled
    own = F.col("dataset").isin(pays)
    return rolled.where(F.coalesce(~F.col("lineage").isin(pays), F.lit(True))).unionByName(ratios(Feed(feed.rows.where(own), feed.runs), accept))
