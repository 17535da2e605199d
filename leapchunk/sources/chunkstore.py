"""The chunk store as a data source.

``spark.read.format("chunkstore").option("path", p).load()`` restores files from recipes and store, a partition for each range of
files; a filter on file_id is pushed down. ``df.write.format("chunkstore").mode("append").option("path", p).save()`` deduplicates
files (lineage, generation, file_id, content) into it.

A write is committed as a whole: tasks write recipes into a folder of the write's own, and the driver moves those of the attempts that
won in one by one; what failed or lost attempts left is removed. Chunks may be left by them too: nothing refers to those, or they are
the same bytes as a stored chunk. The source reads and writes through pyarrow's file systems (a plain path, or a URI), in a folder that all executors share.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.dataset as ds
import pyarrow.fs as fs
import pyarrow.parquet as pq
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, EqualTo, InputPartition, WriterCommitMessage

from ..functions.kernel import cdc_file
from ..params import PRESETS

SCHEMA = "lineage string, generation int, file_id bigint, content binary"
RECIPES = pa.schema([("lineage", pa.string()), ("generation", pa.int32()), ("file_id", pa.int64()), ("fps", pa.list_(pa.string()))])
CHUNKS = pa.schema([("fp", pa.string()), ("bytes", pa.binary())])


def opened(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path) if "://" in path else (fs.LocalFileSystem(), path.removeprefix("file:"))


class ChunkStore(DataSource):
    @classmethod
    def name(cls) -> str:
        return "chunkstore"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> ChunkStoreReader:
        return ChunkStoreReader(self.options)

    def writer(self, schema, overwrite: bool) -> ChunkStoreWriter:
        return ChunkStoreWriter(self.options)


class Part(InputPartition):
    def __init__(self, file: str, file_id: int | None):
        self.file, self.file_id = file, file_id


class ChunkStoreReader(DataSourceReader):
    #: Recipes that are restored at a time.
    BATCH = 64

    def __init__(self, options):
        self.path, self.file_id = options["path"], None

    def pushFilters(self, filters):
        for f in filters:
            if isinstance(f, EqualTo) and f.attribute == ("file_id",):
                self.file_id = f.value
            else:
                yield f

    def partitions(self):
        at, root = opened(self.path)
        return [Part(f, self.file_id) for f in ds.dataset(f"{root}/recipes", format="parquet", filesystem=at).files]

    def read(self, partition: Part) -> Iterator[tuple]:
        at, root = opened(self.path)
        keep = None if partition.file_id is None else ds.field("file_id") == partition.file_id
        store = ds.dataset(f"{root}/chunks", format="parquet", partitioning="hive", schema=CHUNKS.append(pa.field("fp2", pa.string())), filesystem=at)
        for batch in ds.dataset(partition.file, schema=RECIPES, format="parquet", filesystem=at).to_batches(filter=keep, batch_size=self.BATCH):
            recipes = batch.to_pylist()
            wanted = sorted({fp for r in recipes for fp in r["fps"]})
            found: dict[str, bytes] = {}
            for prefix in sorted({fp[:2] for fp in wanted}):
                here = [fp for fp in wanted if fp[:2] == prefix]
                t = store.to_table(columns=["fp", "bytes"], filter=(ds.field("fp2") == prefix) & ds.field("fp").isin(here))
                found.update(zip(t["fp"].to_pylist(), t["bytes"].to_pylist()))
            for r in recipes:
                yield r["lineage"], r["generation"], r["file_id"], b"".join(found[fp] for fp in r["fps"])


class Written(WriterCommitMessage):
    def __init__(self, names: list[str]):
        self.names = names


class ChunkStoreWriter(DataSourceArrowWriter):
    """Each task stores what is new to it; a chunk that two tasks store is the same bytes twice and is read once."""

    def __init__(self, options):
        self.path, self.params, self.write_id = options["path"], PRESETS[options.get("preset", "SMALL")], uuid.uuid4().hex

    def _staged(self, root: str) -> str:
        return f"{root}/_staged/{self.write_id}"

    def write(self, batches: Iterator[pa.RecordBatch]) -> Written:
        at, root = opened(self.path)
        seen, names = set(), []
        for batch in batches:
            fresh, recipes = [], []
            for r in batch.to_pylist():
                fps = []
                for c in cdc_file(r["content"] or b"", self.params):
                    piece = r["content"][c[1] : c[1] + c[2]]
                    fp = hashlib.sha1(piece).hexdigest()
                    fps.append(fp)
                    if fp not in seen:
                        seen.add(fp)
                        fresh.append({"fp": fp, "bytes": piece, "fp2": fp[:2]})
                recipes.append({"lineage": r["lineage"], "generation": r["generation"], "file_id": r["file_id"], "fps": fps})
            name = f"{uuid.uuid4().hex}.parquet"
            if fresh:
                table = pa.Table.from_pylist(fresh, CHUNKS.append(pa.field("fp2", pa.string())))
                parts = ds.partitioning(pa.schema([("fp2", pa.string())]), flavor="hive")
                ds.write_dataset(table, f"{root}/chunks", format="parquet", partitioning=parts, basename_template=f"{name[:-8]}-{{i}}.parquet", existing_data_behavior="overwrite_or_ignore", filesystem=at)
            if recipes:
                at.create_dir(self._staged(root), recursive=True)
                pq.write_table(pa.Table.from_pylist(recipes, RECIPES), f"{self._staged(root)}/{name}", filesystem=at)
                names.append(name)
        return Written(names)

    def commit(self, messages: list[Written | None]) -> None:
        at, root = opened(self.path)
        at.create_dir(f"{root}/recipes", recursive=True)
        for name in [n for m in messages if m is not None for n in m.names]:
            at.move(f"{self._staged(root)}/{name}", f"{root}/recipes/{name}")
        self.abort(messages)

    def abort(self, messages: list[Written | None]) -> None:
        at, root = opened(self.path)
        if at.get_file_info(self._staged(root)).type == fs.FileType.Directory:
            at.delete_dir(self._staged(root))


def register(spark) -> None:
    """Registers the source and turns on the pushdown of filters to Python sources, which it needs."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(ChunkStore)
