"""How duplicates cluster: runs of duplicates that follow a duplicate.

A duplicate is a member of a run if the chunk before it in its file is a duplicate too; runs do not cross files.
Whether a chunk is a duplicate depends only on chunks before it, so prefix sums over files give every
checkpoint in one pass.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .chunkers import KEYS

THRESHOLDS = (1, 2, 4, 8, 16, 32, 64, 128, 256, 512)


def mark_lq(marked: DataFrame) -> DataFrame:
    """marked: chunks with is_dup. Adds in_lq, is_head and run_id (heads so far in the file, null outside runs)."""
    w = Window.partitionBy(*KEYS).orderBy("seq")
    before = F.coalesce(F.lag("is_dup").over(w), F.lit(False))
    d = marked.withColumn("in_lq", F.col("is_dup") & before).withColumn("is_head", F.col("is_dup") & ~before)
    heads = F.sum(F.col("is_head").cast("bigint")).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return d.withColumn("run_id", F.when(F.col("is_dup"), heads))


def lq_runs(lq: DataFrame) -> DataFrame:
    """(keys, run_id, head_seq, run_len): run_len counts the members after the head."""
    return lq.where("is_dup").groupBy(*KEYS, "run_id").agg(F.min("seq").alias("head_seq"), (F.count("*") - 1).alias("run_len"))


def running_sums(per: DataFrame, sums: dict[str, str]) -> DataFrame:
    """Adds running sums over the files of each lineage, in order: column to name of its sum.

    In two levels: sums within a generation, and the sums of the generations before it, so that no task sees a whole lineage's files.
    """
    gen = per.groupBy("dataset", "lineage", "generation").agg(*[F.sum(c).alias(f"_{c}") for c in sums])
    before = Window.partitionBy("dataset", "lineage").orderBy("generation").rowsBetween(Window.unboundedPreceding, -1)
    gen = gen.select("dataset", "lineage", "generation", *[F.coalesce(F.sum(f"_{c}").over(before), F.lit(0)).alias(f"_{c}") for c in sums])
    within = Window.partitionBy("dataset", "lineage", "generation").orderBy("file_id").rowsBetween(Window.unboundedPreceding, 0)
    return per.join(gen, ["dataset", "lineage", "generation"]).select(*per.columns, *[(F.sum(c).over(within) + F.col(f"_{c}")).alias(to) for c, to in sums.items()])


def profile(lq: DataFrame) -> DataFrame:
    """(dataset, lineage, generation, file_id, files, chunks, upper, lower, lower_incl_head, isolated) after each file, in percent of chunks."""
    per = lq.groupBy(*KEYS).agg(
        F.count("*").alias("n"),
        F.sum(F.col("is_dup").cast("bigint")).alias("d"),
        F.sum(F.col("in_lq").cast("bigint")).alias("m"),
        # heads that a member follows
        F.count_distinct(F.when(F.col("in_lq"), F.col("run_id"))).alias("h"),
        F.lit(1).cast("bigint").alias("one"),
    )
    p = running_sums(per, {"one": "files", "n": "chunks", "d": "_td", "m": "_tm", "h": "_th"})
    pct = lambda x: F.lit(100.0) * x / F.col("chunks")
    return p.select(*KEYS, "files", "chunks", pct(F.col("_td")).alias("upper"), pct(F.col("_tm")).alias("lower"), pct(F.col("_tm") + F.col("_th")).alias("lower_incl_head"), pct(F.col("_td") - F.col("_tm")).alias("isolated"))


def locality_profile(lq: DataFrame, checkpoints: int = 10) -> DataFrame:
    """``profile`` at each tenth (or other share) of a lineage's files."""
    p = profile(lq)
    n = p.groupBy("dataset", "lineage").agg(F.max("files").alias("_n"))
    p = p.join(n, ["dataset", "lineage"]).withColumn("checkpoint", F.ceil(F.col("files") * checkpoints / F.col("_n"))).drop("_n", *KEYS[2:])
    others = [c for c in p.columns if c not in ("dataset", "lineage", "checkpoint")]
    last = p.groupBy("dataset", "lineage", "checkpoint").agg(F.max_by(F.struct(*others), "files").alias("_l"))
    return last.select("dataset", "lineage", *[f"_l.{c}" for c in others], "checkpoint")


def lq_cdf(lq: DataFrame, thresholds: tuple[int, ...] = THRESHOLDS) -> DataFrame:
    """(dataset, lineage, threshold, share): the share of run members in runs shorter than each threshold."""
    runs = lq_runs(lq).where("run_len > 0")
    d = runs.select("dataset", "lineage", "run_len", F.explode(F.array(*map(F.lit, thresholds))).alias("threshold"))
    return d.groupBy("dataset", "lineage", "threshold").agg((F.sum(F.when(F.col("run_len") < F.col("threshold"), F.col("run_len")).otherwise(0)) / F.sum("run_len")).alias("share"))
