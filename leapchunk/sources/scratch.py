"""Cutting lineage in the folder that all executors share."""

from __future__ import annotations

import atexit
import contextlib
import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_paths: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; only a local session, as in tests, may leave it unset."""
    if given := spark.conf.get("spark.checkpoint.dir", None):
        return given
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return os.path.join(tempfile.gettempdir(), "leapchunk-shared")


def cut_lineage(df: DataFrame, by: str | None = None) -> DataFrame:
    """Writes ``df`` as a table in the shared folder, a folder for each value of ``by`` if given, and rereads it. The table goes when the driver's Python ends."""
    spark = df.sparkSession
    path = folder(spark)
    out = df.write
    if "content" in df.columns:
        # files may be large: row groups are closed by bytes after few rows, as a reader takes up to a whole group at a time
        out = out.option("parquet.block.size", 8 << 20).option("parquet.page.size.row.check.min", 1)
    (out.partitionBy(by) if by else out).parquet(path)
    made = spark.read.schema(df.schema).parquet(path)
    made.written_to = path
    return made


def together(tables: list[DataFrame]) -> DataFrame:
    """Tables of one schema that ``cut_lineage`` wrote, read as one: a plan of one scan, however many they are."""
    return tables[0].sparkSession.read.schema(tables[0].schema).parquet(*[t.written_to for t in tables])


def folder(spark: SparkSession) -> str:
    """A new name in the shared folder, which goes when the driver's Python ends."""
    path = f"{shared_dir(spark)}/leap-{uuid.uuid4().hex}"
    _paths.append((spark, path))
    return path


def drop(spark: SparkSession, path: str) -> None:
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


@atexit.register
def _clean() -> None:
    for spark, path in _paths:
        with contextlib.suppress(Exception):
            drop(spark, path)
