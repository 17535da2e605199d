"""Functions for SQL: scalar, aggregate and table functions, and the views they are used with."""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf, udtf

from ..operators import pool as P
from ..operators import recipes as R
from ..operators.chunkers import cdc_chunks
from ..params import SMALL, ChunkParams
from .kernel import cdc_file


def boundaries_udf(params: ChunkParams = SMALL):
    """cdc_boundaries(content) -> ends of the chunks."""

    @arrow_udf("array<int>")
    def cdc_boundaries(content: pa.Array) -> pa.Array:
        return pa.array([None if c is None else [x[1] + x[2] for x in cdc_file(c, params)] for c in content.to_pylist()], pa.list_(pa.int32()))

    return cdc_boundaries


def merge_hints_udaf(k: int = 2):
    """merge_hints(size, at): the ``k`` most recent distinct sizes, newest first. Its built-in twin is ``pool.learn_hints``."""

    @arrow_udf("array<int>")
    def merge_hints(size: pa.Array, at: pa.Array) -> pa.Scalar:
        newest: list[int] = []
        for _, s in sorted(((t, s) for s, t in zip(size.to_pylist(), at.to_pylist()) if s is not None and t is not None), reverse=True):
            if s not in newest:
                newest.append(s)
            if len(newest) == k:
                break
        return pa.scalar(newest, pa.list_(pa.int32()))

    return merge_hints


def native_merge_hints(df: DataFrame, by: str, size: str, at: str, k: int = 2) -> DataFrame:
    recent = df.where(F.col(size).isNotNull() & F.col(at).isNotNull()).groupBy(by, size).agg(F.max(at).alias("_at"))
    ranked = recent.groupBy(by).agg(F.reverse(F.array_sort(F.collect_list(F.struct("_at", F.col(size).alias("s"))))).alias("a"))
    return ranked.select(by, F.transform(F.slice("a", 1, k), lambda x: x["s"]).alias("hints"))


@udtf(returnType="seq: int, offset: bigint, length: int, fp: string")
class CdcTable:
    """cdc(content, min, avg, max): the regular chunks of a binary. By row, since a lateral join takes no Arrow table function."""

    def eval(self, content: bytes, least: int, avg: int, most: int):
        if content:
            # the power of two nearest to what is rolled on average
            p = ChunkParams(least, avg, most, 1 << max(1, round(math.log2(max(2, avg - least)))))
            for x in cdc_file(bytes(content), p):
                yield x[0], x[1], x[2], x[3]


def register_all(spark: SparkSession, files: DataFrame | None = None, params: ChunkParams = SMALL) -> None:
    """Registers cdc_boundaries, merge_hints and cdc; with ``files`` also the views files, chunks, pool, recipes and hints."""
    spark.udf.register("cdc_boundaries", boundaries_udf(params))
    spark.udf.register("merge_hints", merge_hints_udaf())
    spark.udtf.register("cdc", CdcTable)
    if files is not None:
        chunks = cdc_chunks(files, params)
        for name, df in {"files": files, "chunks": chunks, "pool": P.pool_of(chunks), "recipes": R.build_recipes(chunks), "hints": P.learn_hints(chunks)}.items():
            df.createOrReplaceTempView(name)
