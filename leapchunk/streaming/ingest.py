"""Ingestion as Structured Streaming: each micro-batch is a round against the hints learnt before it."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.kernel import FIELDS, SizeList, leap_file
from ..operators.chunkers import CHUNK_COLUMNS, CHUNK_SCHEMA, KEYS
from ..operators.leap import HINT_ROWS, leap_round, learnt, merge_hints
from ..params import SMALL, ChunkParams, HintParams

FILES_SCHEMA = "dataset string, lineage string, generation int, file_id bigint, content binary, n_bytes bigint"


def file_stream(spark: SparkSession, path: str, per_batch: int = 1) -> DataFrame:
    """Relations of files that arrive in ``path`` as Parquet, oldest first."""
    return spark.readStream.schema(FILES_SCHEMA).option("maxFilesPerTrigger", per_batch).parquet(path)


def ingest_rounds(files: DataFrame, store: str, checkpoint: str, params: ChunkParams = SMALL, hints: HintParams = HintParams(), accept: str = "MT"):
    """Starts a query that chunks every micro-batch against the hints of ``store``/hints and appends to ``store``/chunks.

    A batch writes into folders named by its id, so a batch that runs again after a failure replaces its own output only.
    """

    def round(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        pool = spark.read.schema(spark.createDataFrame([], HINT_ROWS).schema).parquet(f"{store}/hints/{batch_id - 1}") if batch_id else spark.createDataFrame([], HINT_ROWS)
        leap_round(batch, pool, params, hints, accept).write.mode("overwrite").parquet(f"{store}/chunks/batch={batch_id}")
        chunks = spark.read.parquet(f"{store}/chunks/batch={batch_id}")
        merge_hints(pool, learnt(chunks, params.min_size), hints.k).write.mode("overwrite").parquet(f"{store}/hints/{batch_id}")

    return files.writeStream.foreachBatch(round).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def ingest_stateful(files: DataFrame, params: ChunkParams = SMALL, hints: HintParams = HintParams(), accept: str = "MT", idle: str | None = None) -> DataFrame:
    """Chunks of a stream of files, with each lineage's hints as state.

    With ``idle`` (such as '1 hour') the state of a lineage, fingerprints with their size lists, is dropped when nothing of it came for so
    long in processing time: hints go cold, the store keeps everything. Such a query always has a next batch to run, so
    it suits continuous triggers and never ends by itself.
    """
    millis = int(pd.Timedelta(idle).total_seconds() * 1000) if idle else 0

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        pool = {bytes.fromhex(fp): SizeList([tuple(x) for x in items]) for fp, items in json.loads(state.get[0]).items()} if state.exists else {}
        rows = pd.concat(list(frames)).sort_values(["generation", "file_id"])
        out = []
        for r in rows.itertuples(index=False):
            for c in leap_file(bytes(r.content or b""), pool, params, hints, accept):
                out.append((key[0], key[1], r.generation, r.file_id, *c))
        state.update((json.dumps({fp.hex(): v.items for fp, v in pool.items()}),))
        if millis:
            state.setTimeoutDuration(millis)
        yield pd.DataFrame(out, columns=list(CHUNK_COLUMNS))

    return files.select(*KEYS, "content").groupBy("dataset", "lineage").applyInPandasWithState(run, CHUNK_SCHEMA, "pool string", "append", GroupStateTimeout.ProcessingTimeTimeout if idle else GroupStateTimeout.NoTimeout)


def stateful_processor(params: ChunkParams = SMALL, hints: HintParams = HintParams(), accept: str = "MT"):
    """The same with a map state, one entry for each fingerprint, for state stores that hold it outside memory (RocksDB).

    Use with ``files.groupBy('dataset', 'lineage').transformWithStateInPandas``; entries expire by the state's time to live.
    """
    from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

    class MapPool:
        """The kernel's pool over a map state, read and written entry by entry."""

        def __init__(self, state):
            self.state, self.now = state, {}

        def __contains__(self, fp):
            return fp in self.now or self.state.containsKey((fp.hex(),))

        def __getitem__(self, fp):
            if fp not in self.now:
                self.now[fp] = SizeList([tuple(x) for x in json.loads(self.state.getValue((fp.hex(),))[0])])
            return self.now[fp]

        def __setitem__(self, fp, value):
            self.now[fp] = value

        def __len__(self):
            return len(self.now)

        def flush(self):
            for fp, v in self.now.items():
                self.state.updateValue((fp.hex(),), (json.dumps(v.items),))

    class LeapProcessor(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.state = handle.getMapState("pool", "fp string", "items string")

        def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
            pool, out = MapPool(self.state), []
            for r in pd.concat(list(rows)).sort_values(["generation", "file_id"]).itertuples(index=False):
                out += [(key[0], key[1], r.generation, r.file_id, *c) for c in leap_file(bytes(r.content or b""), pool, params, hints, accept)]
            pool.flush()
            yield pd.DataFrame(out, columns=list(CHUNK_COLUMNS))

        def close(self) -> None:
            pass

    return LeapProcessor()


def new_chunks_once(chunks: DataFrame, at: str = "ts", late: str = "1 hour") -> DataFrame:
    """Drops repeats of a fingerprint that come within the watermark; later ones meet the pool by a join."""
    return chunks.withWatermark(at, late).dropDuplicatesWithinWatermark(["fp"])


def with_pool(stream: DataFrame, pool: DataFrame) -> DataFrame:
    """Stream-static join: chunks of the stream with the references the pool holds."""
    return stream.join(pool.select("fp", "refs"), "fp", "left")


def chunks_with_recipes(chunks: DataFrame, recipes: DataFrame, late: str = "1 hour") -> DataFrame:
    """Stream-stream join: chunks (file_id, seq, fp, ts) with the recipe records (file_id, seq, size, at) that come within ``late`` of them."""
    left, right = chunks.withWatermark("ts", late), recipes.withWatermark("at", late).withColumnsRenamed({"file_id": "r_file", "seq": "r_seq"})
    near = F.expr(f"at BETWEEN ts - INTERVAL {late} AND ts + INTERVAL {late}")
    return left.join(right, (F.col("file_id") == F.col("r_file")) & (F.col("seq") == F.col("r_seq")) & near).drop("r_file", "r_seq")


# -- the ingest log: what came when, and how much of it was new -----------------------------------------------------


def ingest_log(events: DataFrame, files: DataFrame, n_files: int) -> DataFrame:
    """(ts, user_id, file_id, n_bytes): every event brings the file whose number is its id modulo the number of files."""
    e = events.select(F.col("ts").cast("timestamp").alias("ts"), "user_id", (F.col("event_id") % n_files).alias("file_id"))
    return e.join(files.select("file_id", "n_bytes"), "file_id")


def _windowed(log: DataFrame, window) -> DataFrame:
    g = log.groupBy(window.alias("w")).agg(F.count("*").alias("files"), F.sum("n_bytes").alias("bytes"))
    return g.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "files", "bytes")


def tumbling(log: DataFrame, size: str = "1 day", late: str | None = None) -> DataFrame:
    d = log.withWatermark("ts", late) if late else log
    return _windowed(d, F.window("ts", size))


def sliding(log: DataFrame, size: str = "1 day", step: str = "6 hours", late: str | None = None) -> DataFrame:
    d = log.withWatermark("ts", late) if late else log
    return _windowed(d, F.window("ts", size, step))


def sessions(log: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    d = log.withWatermark("ts", late) if late else log
    g = d.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("files"), F.sum("n_bytes").alias("bytes"))
    return g.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "files", "bytes")
