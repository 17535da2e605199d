"""The experiments: one row for each dataset, method and parameter point."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.chunkers import cdc_chunks, fixed_chunks, ideal_chunks
from ..operators.leap import leap_chunks
from ..operators.likeness import boundary_likeness, chunk_set_likeness, resync_distance
from ..operators.locality import locality_profile, lq_cdf, mark_lq
from ..operators.measures import cpu_breakdown, dedup_ratio, hit_ratios, to_costs, total_costs, work
from ..operators.pool import mark_duplicates
from ..operators.summary import REGULAR_CHUNKS, Feed, feed_of, regular_chunks, summarise
from ..params import ACCEPT, SMALL, SMALL_WIDE, STANDARD, ChunkParams, HintParams
from ..sources.scratch import cut_lineage
from . import workload

TWO = HintParams(k=2)


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def chunk_by(files: DataFrame, method: str, params: ChunkParams, hints: HintParams = TWO) -> DataFrame:
    """method: regular, fixed, or an acceptance test."""
    if method == "regular":
        return cdc_chunks(files, params)
    if method == "fixed":
        return fixed_chunks(files, params.avg_size)
    return leap_chunks(files, params, hints, method)


def compare(files: DataFrame | Feed | list[Feed], methods: tuple[str, ...] = ("regular", *ACCEPT), params: ChunkParams = SMALL, hints: HintParams = TWO, least: tuple[int, ...] = ()) -> DataFrame:
    """(dataset, method, ratio, chunks, bytes_rolled, tests, hits, misses, work, speedup, rolled_ratio, ratio_kept) of each method on each dataset.

    least: least chunk sizes, all in one pass over the files, each with rows of its own and a column min_size.
    """
    own = tuple(f"{m}@{n}" for n in least for m in methods) if least else methods
    costs, stored = summarise(feed_of(files, params) if isinstance(files, DataFrame) else files, own, params, hints)
    costs = total_costs(costs, ("dataset", "method")).withColumn("work", work(params.effective_window, params.hash))
    d = cut_lineage(stored.join(costs, ["dataset", "method"]).withColumn("ratio", F.col("n_bytes") / F.col("stored_bytes")))
    d = d.select(
        "dataset", "method", "ratio", "n_bytes", "stored_bytes", "chunks", "bytes_rolled", (F.col("window_tests") + F.col("marker_tests") + F.col("fp_tests")).alias("tests"), F.col("jumps").alias("hits"), F.col("fallbacks").alias("misses"), "work",
    )
    columns, by, size = d.columns, ["dataset"], []
    if least:
        d = d.withColumn("min_size", F.substring_index("method", "@", -1).cast("int")).withColumn("method", F.substring_index("method", "@", 1))
        by, size = ["dataset", "min_size"], ["min_size"]
    base = d.where("method = 'regular'").select(*by, F.col("work").alias("_w"), F.col("bytes_rolled").alias("_b"), F.col("ratio").alias("_r"))
    one = F.lit(1.0)
    return d.join(base, by).select(*columns, (F.col("_w") / F.greatest("work", one)).alias("speedup"), (F.col("_b") / F.greatest(F.col("bytes_rolled"), one)).alias("rolled_ratio"), (F.col("ratio") / F.col("_r")).alias("ratio_kept"), *size)


def _chains(spark: SparkSession, sf_dir: str, **kw) -> Feed:
    return workload.edit_feed(spark, sf_dir, **kw)


def _real(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut_lineage(workload.real_files(spark, sf_dir))


def _marked(spark: SparkSession, sf_dir: str, params: ChunkParams) -> DataFrame:
    """Regular chunks of the collections, written once, with their duplicates and runs marked."""
    return mark_lq(mark_duplicates(cut_lineage(regular_chunks(workload.real_feeds(spark, sf_dir, params, REGULAR_CHUNKS), params))))


def fig_locality(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL) -> DataFrame:
    """Share of duplicates and of run members as files are admitted."""
    return locality_profile(_marked(spark, sf_dir, params))


def fig_lq_cdf(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL) -> DataFrame:
    """Distribution of run lengths."""
    return lq_cdf(_marked(spark, sf_dir, params))


def fig_edits(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL, hints: HintParams = TWO) -> DataFrame:
    """Rising numbers of edits, insertions and deletions or overwrites."""
    return compare(_chains(spark, sf_dir), params=params, hints=hints)


def measured(files: DataFrame | Feed, methods: tuple[str, ...], params: ChunkParams, hints: HintParams = TWO) -> DataFrame:
    """(dataset, method, ratio, n_bytes, stored_bytes, seconds, mb_s, speedup, rolled_ratio, ratio_kept): chunking timed, not modelled.

    Each lineage's files are chunked in order, in one task, by every method in turn. The time of a file is that of its chunking less that of
    the SHA-1 of its chunks, which every method needs. Seconds differ from run to run; all else does not.
    """
    costs, stored = summarise(feed_of(files, params) if isinstance(files, DataFrame) else files, methods, params, hints, timed=True)
    costs = costs.groupBy("dataset", "method").agg(F.sum("n_bytes").alias("n_bytes"), F.sum("bytes_rolled").alias("bytes_rolled"), F.sum("seconds").alias("seconds"))
    d = cut_lineage(stored.join(costs, ["dataset", "method"]).select("dataset", "method", "n_bytes", "stored_bytes", "bytes_rolled", "seconds"))
    d = d.withColumn("ratio", F.col("n_bytes") / F.col("stored_bytes")).withColumn("mb_s", F.col("n_bytes") / 1e6 / F.col("seconds"))
    base = d.where("method = 'regular'").select("dataset", F.col("seconds").alias("_s"), F.col("bytes_rolled").alias("_b"), F.col("ratio").alias("_r"))
    return d.join(base, "dataset").select(*d.columns, (F.col("_s") / F.col("seconds")).alias("speedup"), (F.col("_b") / F.greatest("bytes_rolled", F.lit(1))).alias("rolled_ratio"), (F.col("ratio") / F.col("_r")).alias("ratio_kept"))


def fig_edits_standard(spark: SparkSession, sf_dir: str, params: ChunkParams = STANDARD, hints: HintParams = TWO, edit_bytes: int = 100, kinds: tuple[str, ...] = ("id", "overwrite"), shares: tuple[float, ...] = workload.SHARES) -> DataFrame:
    """The edits at the published chunk sizes and edit length, on all documents, with measured chunking time."""
    return measured(_chains(spark, sf_dir, kinds=kinds, shares=shares, edit_bytes=edit_bytes, avg_size=params.avg_size), ("regular", *ACCEPT), params, hints)


def fig_region(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL, hints: HintParams = TWO) -> DataFrame:
    """The same number of edits, confined to the first part of the file."""
    return compare(_chains(spark, sf_dir, kinds=("id",), shares=(0.016,), regions=(0.1, 0.25, 0.5, 1.0)), params=params, hints=hints)


def fig_min_size(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL_WIDE, hints: HintParams = TWO) -> DataFrame:
    """Rising least chunk size with a wide range of sizes."""
    files = _chains(spark, sf_dir, kinds=("id",), shares=(0.016,))
    return compare(files, params=params, hints=hints, least=(64, 128, 256))


def fig_hash(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL, hints: HintParams = TWO) -> DataFrame:
    """Both window hashes."""
    files = _chains(spark, sf_dir, kinds=("id",))
    return union([compare(files, params=params.with_hash(h), hints=hints).withColumn("hash", F.lit(h)) for h in ("rabin", "gear")])


def fig_worst_case(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL, hints: HintParams = TWO) -> DataFrame:
    """Every hint tested and then rejected."""
    return compare(_chains(spark, sf_dir, kinds=("id",)), ("regular", "RWT", "MT", "FPT"), params, replace(hints, force_miss=True))


def fig_real(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL, hints: HintParams = TWO) -> DataFrame:
    """All tests on the collections of files."""
    return compare(workload.real_feeds(spark, sf_dir, params), params=params, hints=hints)


def fig_slots(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL, k: int = 4) -> DataFrame:
    """Where accepted hints stood, with lists of four."""
    costs, _ = summarise(workload.real_feeds(spark, sf_dir, params), ("RWT",), params, HintParams(k=k), slots=k)
    return hit_ratios(costs)


def fig_list_len(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL) -> DataFrame:
    """Longer size lists."""
    feeds = [*workload.real_feeds(spark, sf_dir, params), _chains(spark, sf_dir, kinds=("id",), shares=(0.08,))]
    d = compare(feeds, ("regular", *[f"RWT/{k}" for k in (1, 2, 4, 8)]), params).where("method != 'regular'")
    return d.withColumn("k", F.substring_index("method", "/", -1).cast("int")).withColumn("method", F.lit("RWT"))


def _models(spark: SparkSession, sf_dir: str, methods: tuple[str, ...], params: ChunkParams, hints: HintParams = TWO) -> DataFrame:
    """``cpu_breakdown`` of each method on the collections, all chunked in one pass."""
    by = ("dataset", "method")
    cut = tuple(m for m in methods if m != "ideal")
    costs, stored = summarise(workload.real_feeds(spark, sf_dir, params), cut, params, hints)
    costs = cut_lineage(total_costs(costs, by))
    stored = cut_lineage(stored)
    if "ideal" in methods:
        # the regular chunks, at boundaries that are known beforehand: nothing is rolled
        free = lambda d: d.where("method = 'regular'").withColumn("method", F.lit("ideal"))
        costs = costs.unionByName(free(costs).withColumn("bytes_rolled", F.lit(0).cast("bigint")))
        stored = stored.unionByName(free(stored))
    ratios = stored.join(costs.select(*by, "n_bytes"), list(by)).withColumn("ratio", F.col("n_bytes") / F.col("stored_bytes")).drop("n_bytes")
    d = cpu_breakdown(costs, ratios, hash=params.hash, by=by)
    return d.select(*[c for c in d.columns if c != "method"], "method")


def fig_breakdown(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL) -> DataFrame:
    """Shares of time in chunking, fingerprinting and writing, regular and leap."""
    return _models(spark, sf_dir, ("regular", "FF"), params)


def fig_cpu(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL) -> DataFrame:
    """Speed of chunking and fingerprinting together, against regular chunking."""
    cpu = F.col("chunking_s") + F.col("fingerprint_s")
    each = _models(spark, sf_dir, ("regular", *ACCEPT), params).where("device = 'hdd'")
    base = each.where("method = 'regular'").select("dataset", cpu.alias("_base"))
    return each.where("method != 'regular'").join(base, "dataset").select("dataset", "method", (F.col("_base") / cpu).alias("cpu_speedup"))


def fig_throughput(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL) -> DataFrame:
    """Throughput on three devices: fixed size, regular, leap, and chunking for free."""
    return _models(spark, sf_dir, ("fixed", "regular", "FF", "ideal"), params).select("dataset", "device", "method", "ratio", "mb_s")


def likeness(spark: SparkSession, sf_dir: str, params: ChunkParams = SMALL, hints: HintParams = TWO) -> DataFrame:
    """How near each test's chunks are to regular ones."""
    files = _real(spark, sf_dir)
    regular = cut_lineage(cdc_chunks(files, params))
    out = []
    for m in ACCEPT:
        own = cut_lineage(leap_chunks(files, params, hints, m))
        d = boundary_likeness(own, regular).join(chunk_set_likeness(own, regular).withColumnRenamed("jaccard", "chunk_jaccard"), "dataset").join(resync_distance(own, regular), "dataset")
        out.append(d.withColumn("accept", F.lit(m)))
    return union(out)


def worker_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Files for runs with more workers (see bench.py): every source is a lineage, so lineages run side by side."""
    return cut_lineage(workload.tables.release_files(spark, sf_dir))
