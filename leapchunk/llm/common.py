"""Helpers that several operators share."""

from __future__ import annotations

import atexit
import contextlib
import os
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space between words: U+0020 and U+0009 to U+000D. ``bytes.split()`` uses the same six.
SPACES = " \t\n\x0b\x0c\r"

_paths: list[tuple[SparkSession, str]] = []


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def words_of(text: Column) -> Column:
    """The words of a text as an array, empty for null."""
    flat = F.translate(F.coalesce(text, F.lit("")), SPACES, " " * len(SPACES))
    return F.array_remove(F.split(flat, " "), "")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir. Only a local session, as in tests, may leave it unset."""
    if given := spark.conf.get("spark.checkpoint.dir", None):
        return given
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return os.path.join(tempfile.gettempdir(), "leapchunk-shared")


class Scratch:
    """Tables written to the shared folder, so that lineage ends there and a lost executor costs no rerun.

    ``keep`` writes and rereads a frame, ``drop`` removes one that no later frame needs. What is
    left goes when the driver's Python ends.
    """

    def __init__(self, spark: SparkSession, what: str):
        self.spark, self.root, self.made = spark, f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}", 0
        _paths.append((spark, self.root))

    def keep(self, df: DataFrame) -> DataFrame:
        self.made += 1
        path = f"{self.root}/{self.made}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def drop(self, df: DataFrame) -> None:
        remove(self.spark, df._scratch_path)


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


@atexit.register
def _clean() -> None:
    for spark, path in _paths:
        with contextlib.suppress(Exception):
            remove(spark, path)


#: What a cache entry takes beside its characters.
ENTRY_BYTES = 200


class Memo(dict):
    """A cache of ``make(key)``, emptied when its entries pass ``most_bytes``; keys over ``longest`` characters are not kept."""

    def __init__(self, make, most_bytes: int = 120_000_000, longest: int = 64):
        super().__init__()
        self.make, self.most_bytes, self.longest, self.held = make, most_bytes, longest, 0

    def __missing__(self, key):
        out = self.make(key)
        if len(key) <= self.longest:
            if self.held > self.most_bytes:
                self.clear()
                self.held = 0
            self[key] = out
            self.held += ENTRY_BYTES + len(key)
        return out


def places_of_none(items: list) -> list[int]:
    out, k = [], -1
    try:
        while True:
            k = items.index(None, k + 1)
            out.append(k)
    except ValueError:
        return out
