"""Cost and accuracy measures over chunks and cost records."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..params import DEVICES
from .chunkers import KEYS

#: Work of one byte hashed by SHA-1 relative to one byte rolled by Rabin: chunking is 60 % of the CPU time over
#: about half the bytes, fingerprinting the rest over all of them.
FP_WEIGHT = 0.33
#: Gear rolls a byte at a third of Rabin's cost.
HASH_WEIGHT = {"rabin": 1.0, "gear": 1 / 3}


def unique_bytes(chunks: DataFrame, by: tuple[str, ...]) -> DataFrame:
    per = chunks.groupBy(*by, "fp").agg(F.max("length").alias("length"), F.sum(F.col("length").cast("bigint")).alias("total"), F.count("*").alias("n"))
    return per.groupBy(*by).agg(F.sum("total").alias("input_bytes"), F.sum(F.col("length").cast("bigint")).alias("stored_bytes"), F.sum("n").alias("chunks"), F.count("*").alias("unique_chunks"))


def dedup_ratio(chunks: DataFrame, by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    """(by..., input_bytes, stored_bytes, chunks, unique_chunks, ratio, redundancy): ratio of input to stored bytes within each group."""
    return unique_bytes(chunks, by).withColumn("ratio", F.col("input_bytes") / F.col("stored_bytes")).withColumn("redundancy", 1 - F.col("stored_bytes") / F.col("input_bytes"))


def to_costs(chunks: DataFrame, k: int = 4) -> DataFrame:
    """(keys, n_bytes, chunks, bytes_rolled, tests, hits by slot, list_misses, jumps, fallbacks): one cost record for each file."""
    missed = (F.col("offered") > 0) & (F.col("slot") < 0)
    return chunks.groupBy(*KEYS).agg(
        F.sum(F.col("length").cast("bigint")).alias("n_bytes"), F.count("*").alias("chunks"), F.sum("rolled").alias("bytes_rolled"),
        *[F.sum(F.col(c).cast("bigint")).alias(c) for c in ("window_tests", "marker_tests", "fp_tests", "fp_test_bytes", "offered")],
        F.array(*[F.count(F.when(F.col("slot") == j, 1)) for j in range(k)]).alias("hits"),
        F.array(*[F.count(F.when(F.when(F.col("slot") >= 0, F.col("slot") + 1).otherwise(F.col("offered")) > j, 1)) for j in range(k)]).alias("tries"),
        F.sum(F.col("listless").cast("bigint")).alias("list_misses"), F.count(F.when(F.col("slot") >= 0, 1)).alias("jumps"), F.count(F.when(missed, 1)).alias("fallbacks"),
        F.sum(F.when(F.col("slot") < 0, F.col("window_tests")).otherwise(0)).cast("bigint").alias("wasted_window_tests"), F.sum(F.when(F.col("slot") < 0, F.col("fp_test_bytes")).otherwise(0)).alias("wasted_fp_bytes"),
    )


SUMMED = ("n_bytes", "chunks", "bytes_rolled", "window_tests", "marker_tests", "fp_tests", "fp_test_bytes", "offered", "list_misses", "jumps", "fallbacks", "wasted_window_tests", "wasted_fp_bytes")


def total_costs(costs: DataFrame, by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    return costs.groupBy(*by).agg(*[F.sum(c).alias(c) for c in SUMMED])


def work(window: int = 48, hash: str = "rabin", alpha: float = FP_WEIGHT) -> Column:
    """Chunking work in bytes rolled by Rabin: rolling, window tests, marker tests, and digests of rejected ranges.

    The digest of an accepted range serves the deduplication and costs nothing extra.
    """
    h = HASH_WEIGHT[hash]
    return (F.col("bytes_rolled") + window * F.col("window_tests")) * h + 0.1 * F.col("marker_tests") + alpha * F.col("wasted_fp_bytes")


def speedup(costs: DataFrame, base: DataFrame, hash: str = "rabin", by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    """(by..., work, base_work, speedup, rolled_ratio): chunking speed against regular chunking of the same data."""
    own = total_costs(costs, by).withColumn("work", work(hash=hash)).select(*by, "work", "bytes_rolled")
    ref = total_costs(base, by).withColumn("base_work", work(hash=hash)).select(*by, "base_work", F.col("bytes_rolled").alias("_b"))
    return own.join(ref, list(by)).select(*by, "work", "base_work", (F.col("base_work") / F.greatest(F.col("work"), F.lit(1.0))).alias("speedup"), (F.col("_b") / F.greatest(F.col("bytes_rolled"), F.lit(1))).alias("rolled_ratio"))


def hit_ratios(costs: DataFrame, by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    """(by..., slot, hits, of_lookups, of_tries): where accepted hints stood in their list."""
    d = costs.select(*by, (F.col("jumps") + F.col("fallbacks")).alias("lookups"), F.posexplode(F.arrays_zip("hits", "tries")).alias("slot", "x"))
    return d.groupBy(*by, "slot").agg(F.sum("x.hits").alias("hits"), F.try_divide(F.sum("x.hits"), F.sum("lookups")).alias("of_lookups"), F.try_divide(F.sum("x.hits"), F.sum("x.tries")).alias("of_tries"))


def miss_penalty(costs: DataFrame, by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    """(by..., fallbacks, tests and digest bytes wasted for each)."""
    t = total_costs(costs, by)
    return t.select(*by, "fallbacks", F.try_divide("wasted_window_tests", "fallbacks").alias("window_tests_each"), F.try_divide("wasted_fp_bytes", "fallbacks").alias("fp_bytes_each"))


def scanned_fraction(costs: DataFrame, by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    return costs.groupBy(*by).agg((F.sum("bytes_rolled") / F.sum("n_bytes")).alias("scanned"))


def devices(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(DEVICES, "name string, write_mb_s double, read_mb_s double")


def cpu_breakdown(costs: DataFrame, ratios: DataFrame, cpu_mb_s: float = 250.0, hash: str = "rabin", by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    """(by..., device, chunking_s, fingerprint_s, disk_s, shares, elapsed_s, disk_utilisation): a model, not a measurement.

    cpu_mb_s: MB rolled a second. CPU and disk overlap, so the slower one sets the elapsed time.
    """
    t = total_costs(costs, by).withColumn("chunking_s", work(hash=hash) / 1e6 / cpu_mb_s).withColumn("fingerprint_s", F.col("n_bytes") * FP_WEIGHT / 1e6 / cpu_mb_s)
    d = t.join(ratios.select(*by, "stored_bytes", "ratio"), list(by)).crossJoin(F.broadcast(devices(costs.sparkSession)))
    cpu = F.col("chunking_s") + F.col("fingerprint_s")
    return d.withColumn("disk_s", F.col("stored_bytes") / 1e6 / F.col("write_mb_s")).withColumn("elapsed_s", F.greatest(cpu, F.col("disk_s"))).select(
        *by, F.col("name").alias("device"), "ratio", "chunking_s", "fingerprint_s", "disk_s", (F.col("chunking_s") / cpu).alias("chunking_share"), (F.col("fingerprint_s") / cpu).alias("fingerprint_share"), "elapsed_s", (F.col("disk_s") / F.col("elapsed_s")).alias("disk_utilisation"), (F.col("n_bytes") / 1e6 / F.col("elapsed_s")).alias("mb_s"), "n_bytes"
    )


def cpu_speedup(own: DataFrame, base: DataFrame, by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    """own, base: cpu_breakdown results. (by..., device, cpu_speedup) of chunking and fingerprinting together."""
    cpu = lambda d, n: d.select(*by, "device", (F.col("chunking_s") + F.col("fingerprint_s")).alias(n))
    return cpu(own, "own").join(cpu(base, "base"), [*by, "device"]).select(*by, "device", (F.col("base") / F.col("own")).alias("cpu_speedup"))


def throughput(costs: DataFrame, ratios: DataFrame, **kw) -> DataFrame:
    return cpu_breakdown(costs, ratios, **kw).select("dataset", "device", "ratio", "mb_s")


def hint_bytes(pool: DataFrame, hints: DataFrame, marker: bool = False) -> DataFrame:
    """(fingerprints, hints, hint_bytes, digest_bytes, overhead): two bytes for a size, one for a marker, 20 for a digest."""
    n = hints.agg(F.coalesce(F.sum(F.size("hints")), F.lit(0)).alias("hints"))
    d = pool.agg(F.count("*").alias("fingerprints")).crossJoin(n)
    each = 3 if marker else 2
    return d.select("fingerprints", "hints", (F.col("hints") * each).alias("hint_bytes"), (F.col("fingerprints") * 20).alias("digest_bytes"), (F.col("hints") * each / (F.col("fingerprints") * 20)).alias("overhead"))


def ratio_preservation(own: DataFrame, base: DataFrame, by: tuple[str, ...] = ("dataset",)) -> DataFrame:
    return own.select(*by, F.col("ratio").alias("own")).join(base.select(*by, F.col("ratio").alias("base")), list(by)).select(*by, (F.col("own") / F.col("base")).alias("kept"))
