"""SQL functions, the data source, streams, and the registered queries."""

import os

import pytest
from pyspark.sql import functions as F

from leapchunk import oracles
from leapchunk.functions import registry
from leapchunk.operators.chunkers import cdc_chunks
from leapchunk.operators.leap import leap_chunks
from leapchunk.queries import QUERIES
from leapchunk.sources import chunkstore
from leapchunk.sources import tables as T
from leapchunk.streaming import ingest as S

KEYS = ["lineage", "generation", "file_id", "seq"]
SLOW = {q for q in oracles.ORACLES if "RECURSIVE" in oracles.ORACLES[q]}


def rows_of(df):
    return sorted(map(tuple, df.select(*KEYS, "offset", "length", "fp").collect()))


def test_sql_functions(spark, sf):
    files = T.documents_files(spark, sf)
    registry.register_all(spark, files)
    n = spark.sql("SELECT sum(size(cdc_boundaries(content))) AS n FROM files").first().n
    assert n == spark.sql("SELECT count(*) AS n FROM chunks").first().n == cdc_chunks(files).count()
    assert spark.sql("SELECT count(*) AS n FROM pool").first().n == spark.sql("SELECT count(DISTINCT fp) AS n FROM recipes").first().n
    events = spark.read.parquet(f"{sf}/events.parquet").select("user_id", F.round("value").cast("int").alias("s"), "event_id")
    a = {r.user_id: r.h for r in events.groupBy("user_id").agg(registry.merge_hints_udaf(3)("s", "event_id").alias("h")).collect()}
    assert a == {r.user_id: r.hints for r in registry.native_merge_hints(events, "user_id", "s", "event_id", 3).collect()}


def test_chunk_store_source(spark, sf, tmp_path):
    chunkstore.register(spark)
    files = T.documents_files(spark, sf).select("lineage", "generation", "file_id", "content")
    files.write.format("chunkstore").mode("append").option("path", str(tmp_path)).save()
    back = spark.read.format("chunkstore").option("path", str(tmp_path)).load()
    assert {r.file_id: bytes(r.content) for r in back.collect()} == {r.file_id: bytes(r.content) for r in files.collect()}
    one = spark.read.format("chunkstore").option("path", str(tmp_path)).load().where("file_id = 7")
    assert [r.file_id for r in one.collect()] == [7]


def test_chunk_store_keeps_one_attempt_of_a_task(tmp_path):
    """A task that dies after it wrote, and is run again; then a write that fails as a whole."""
    import pyarrow as pa

    batch = pa.RecordBatch.from_pylist([{"lineage": "l", "generation": 0, "file_id": k, "content": bytes(range(256)) * 9} for k in range(3)])
    w = chunkstore.ChunkStoreWriter({"path": str(tmp_path)})
    w.write(iter([batch]))
    w.commit([w.write(iter([batch])), None])
    failed = chunkstore.ChunkStoreWriter({"path": str(tmp_path)})
    failed.abort([failed.write(iter([batch]))])
    read = chunkstore.ChunkStoreReader({"path": str(tmp_path)})
    rows = [r for p in read.partitions() for r in read.read(p)]
    assert sorted(r[2] for r in rows) == [0, 1, 2] and all(r[3] == bytes(range(256)) * 9 for r in rows)
    assert not list((tmp_path / "_staged").iterdir())


def test_raw_files(spark, tmp_path):
    for k in range(3):
        (tmp_path / f"f{k}.bin").write_bytes(b"abc" * 500 * (k + 1))
    (tmp_path / "skip.txt").write_text("no\nlines\n")
    files = T.binary_files(spark, str(tmp_path), "*.bin")
    assert cdc_chunks(files).agg(F.sum("length")).first()[0] == 9000
    assert T.line_files(spark, str(tmp_path / "skip.txt")).count() == 2


def test_stream_rounds_equal_snapshot(spark, sf, tmp_path):
    files = T.release_files(spark, sf).where("generation <= 3")
    for g in (1, 2, 3):
        out = tmp_path / "in"
        files.where(F.col("generation") == g).coalesce(1).write.mode("append").parquet(str(out))
        for f in os.listdir(out):
            if f.endswith(".parquet") and not f.startswith("g"):
                os.rename(out / f, out / f"g{g}.parquet")
                os.utime(out / f"g{g}.parquet", (1_700_000_000 + g, 1_700_000_000 + g))
            elif not f.startswith("g"):
                os.remove(out / f)
    S.ingest_rounds(S.file_stream(spark, str(tmp_path / "in")), str(tmp_path / "store"), str(tmp_path / "cp")).awaitTermination()
    got = spark.read.parquet(*[str(tmp_path / "store" / "chunks" / f"batch={b}") for b in range(3)])
    assert rows_of(got) == rows_of(leap_chunks(files, exec="snapshot"))
    q = S.ingest_stateful(S.file_stream(spark, str(tmp_path / "in"))).writeStream.format("memory").queryName("leapt").outputMode("append").option("checkpointLocation", str(tmp_path / "cp2")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert rows_of(spark.table("leapt")) == rows_of(leap_chunks(files))


def test_stateful_map_state(spark, sf, tmp_path):
    pytest.importorskip("google.protobuf")
    files = T.release_files(spark, sf).where("generation <= 2").coalesce(1)
    files.orderBy("generation").write.parquet(str(tmp_path / "in"))
    from leapchunk.operators.chunkers import CHUNK_SCHEMA

    stream = S.file_stream(spark, str(tmp_path / "in")).groupBy("dataset", "lineage")
    out = stream.transformWithStateInPandas(S.stateful_processor(), CHUNK_SCHEMA, "append", "none")
    q = out.writeStream.format("memory").queryName("tws").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert rows_of(spark.table("tws")) == rows_of(leap_chunks(files))


def test_windows_as_stream_equal_batch(spark, sf, tmp_path):
    files = T.documents_files(spark, sf)
    n = files.count()
    events = spark.read.parquet(f"{sf}/events.parquet")
    events.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "ev"))
    live = spark.readStream.schema(events.schema).parquet(str(tmp_path / "ev"))
    for name, build in (("tumbling", S.tumbling), ("sliding", S.sliding), ("sessions", S.sessions)):
        q = build(S.ingest_log(live, files, n), late="1 hour").writeStream.format("memory").queryName(f"s_{name}").outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination()
        want = set(map(tuple, build(S.ingest_log(events, files, n)).collect()))
        got = set(map(tuple, spark.table(f"s_{name}").collect()))
        assert got <= want and len(got) >= 0.8 * len(want)  # the last windows stay open behind the watermark


def test_late_copies_are_dropped_within_the_watermark(spark, sf, tmp_path):
    rows = [("2024-01-01 00:00:00", "a"), ("2024-01-01 00:10:00", "a"), ("2024-01-01 00:20:00", "b")]
    spark.createDataFrame(rows, "ts string, fp string").select(F.to_timestamp("ts").alias("ts"), "fp").coalesce(1).write.parquet(str(tmp_path / "c"))
    live = spark.readStream.schema("ts timestamp, fp string").parquet(str(tmp_path / "c"))
    q = S.with_pool(S.new_chunks_once(live), spark.createDataFrame([("b", 3)], "fp string, refs bigint")).writeStream.format("memory").queryName("once").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((r.fp, r.refs) for r in spark.table("once").collect()) == [("a", None), ("b", 3)]


def test_chunks_meet_their_recipes(spark, tmp_path):
    at = lambda c: F.to_timestamp(F.lit(c))
    base = spark.createDataFrame([(1, 0, "a"), (1, 1, "b")], "file_id bigint, seq int, fp string")
    base.withColumn("ts", at("2024-01-01 00:00:00")).coalesce(1).write.parquet(str(tmp_path / "c"))
    r = base.select("file_id", "seq", F.lit(9).alias("size")).withColumn("at", F.when(F.col("seq") == 0, at("2024-01-01 00:30:00")).otherwise(at("2024-01-01 05:00:00")))
    r.coalesce(1).write.parquet(str(tmp_path / "r"))
    live = lambda d: spark.readStream.schema(spark.read.parquet(str(tmp_path / d)).schema).parquet(str(tmp_path / d))
    q = S.chunks_with_recipes(live("c"), live("r")).writeStream.format("memory").queryName("met").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(60)
    assert [(x.fp, x["size"]) for x in spark.table("met").collect()] == [("a", 9)]


@pytest.fixture(scope="module")
def duck(sf):
    import duckdb

    c = duckdb.connect()
    for n in os.listdir(sf):
        c.sql(f"CREATE VIEW {n.removesuffix('.parquet')} AS FROM '{sf}/{n}'")
    return c


@pytest.mark.parametrize("name", sorted(set(oracles.ORACLES) - SLOW) + ["cdc_gear_chunks", "cdc_rabin_chunks"])
def test_query_equals_sql(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    r = duck.execute(oracles.ORACLES[name])
    cols = [x[0] for x in r.description]
    assert sorted(cols) == sorted(df.columns)
    f = lambda v: round(v, 9) if isinstance(v, float) else v
    want = sorted((tuple(f(x[cols.index(c)]) for c in df.columns) for x in r.fetchall()), key=str)
    assert sorted((tuple(map(f, x)) for x in df.collect()), key=str) == want


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 2
    assert set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("hot", [1, 3])
def test_files_that_share_hot_chunks_only(spark, sf, duck, hot):
    from leapchunk.operators.relational import file_similarity
    from leapchunk.queries import turns

    got = sorted(map(tuple, file_similarity(turns(spark, sf), hot=hot).collect()))
    want = sorted(duck.execute(oracles.ORACLES["file_similarity"]).fetchall())
    assert want and got == want
