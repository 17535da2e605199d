"""Chunkers over a relation of files: fixed size, regular content-defined, ideal.

files: (dataset, lineage, generation, file_id, content). All chunkers return chunks with the columns of ``CHUNK_COLUMNS``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.kernel import FIELDS, cdc_file
from ..functions.rolling import gear_table, positions
from ..params import SMALL, ChunkParams

KEYS = ("dataset", "lineage", "generation", "file_id")
CHUNK_COLUMNS = (*KEYS, *FIELDS)
_KINDS = {"fp": pa.string(), "cut": pa.string(), "mode": pa.string(), "offset": pa.int64(), "rolled": pa.int64(), "fp_test_bytes": pa.int64()}
FIELD_TYPES = {f: _KINDS.get(f, pa.int32()) for f in FIELDS}
_SQL = {pa.string(): "string", pa.int64(): "bigint", pa.int32(): "int"}
CHUNK_SCHEMA = "dataset string, lineage string, generation int, file_id bigint, " + ", ".join(f"{f} {_SQL[t]}" for f, t in FIELD_TYPES.items())


def project(files: DataFrame) -> DataFrame:
    """The columns a kernel needs, in order: pruning does not reach through Python stages."""
    return files.select(*KEYS, F.coalesce("content", F.lit(b"")).alias("content"))


def chunk_batch(batch: pa.RecordBatch, rows: list[list[tuple]]) -> pa.RecordBatch:
    """Chunk rows of each file of a batch, with the file's keys repeated."""
    repeat = np.repeat(np.arange(batch.num_rows), [len(r) for r in rows])
    flat = [x for r in rows for x in r]
    cols = list(zip(*flat)) or [()] * len(FIELDS)
    keys = [batch.column(k).take(pa.array(repeat, pa.int64())) for k in range(len(KEYS))]
    return pa.RecordBatch.from_arrays([*keys, *[pa.array(c, FIELD_TYPES[f]) for f, c in zip(FIELDS, cols)]], list(CHUNK_COLUMNS))


def fixed_chunks(files: DataFrame, size: int = 256) -> DataFrame:
    """Cuts every ``size`` bytes; all in Catalyst."""
    n = F.octet_length("content")
    spans = F.sequence(F.lit(0), F.col("_n") - 1, F.lit(size))
    d = project(files).withColumn("_n", n).where("_n > 0").select("*", F.posexplode(spans).alias("seq", "_at"))
    length = F.least(F.lit(size), F.col("_n") - F.col("_at"))
    return d.select(*KEYS, "seq", F.col("_at").cast("bigint").alias("offset"), length.alias("length"), F.substring("content", F.col("_at") + 1, length).alias("_bytes"), F.when(F.col("_at") + size >= F.col("_n"), "eof").otherwise("fixed").alias("cut")).select(
        *KEYS, "seq", "offset", "length", F.sha1("_bytes").alias("fp"), last_byte(F.col("_bytes")).alias("last_byte"), "cut",
        F.lit("roll").alias("mode"), F.lit(-1).alias("slot"), F.lit(0).cast("bigint").alias("rolled"), *[F.lit(0).alias(c) for c in ("offered", "window_tests", "marker_tests", "fp_tests")], F.lit(0).cast("bigint").alias("fp_test_bytes"), F.lit(0).alias("listless"),
    )


def last_byte(content: Column) -> Column:
    return F.conv(F.hex(F.substring(content, F.octet_length(content), F.lit(1))), 16, 10).cast("int")


def cdc_chunks(files: DataFrame, params: ChunkParams = SMALL, hash: str | None = None, where: Column | None = None) -> DataFrame:
    """Regular content-defined chunking, file by file; a narrow stage. where: a predicate on files."""
    files = files if where is None else files.where(where)
    p = params.with_hash(hash) if hash else params

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield chunk_batch(batch, [cdc_file(c, p) for c in batch.column(len(KEYS)).to_pylist()])

    return project(files).mapInArrow(run, CHUNK_SCHEMA)


def segmented_cdc_chunks(files: DataFrame, params: ChunkParams = SMALL, hash: str | None = None, segment_bytes: int = 64 << 20) -> DataFrame:
    """The same chunks as ``cdc_chunks``, for files larger than a task should hold.

    Segments, each with the window's overlap before it, are searched for candidate boundaries in parallel; then one
    task per file chooses among the candidates, which are far fewer than bytes; then segments are cut into
    pieces and a chunk that spans segments is put together.
    """
    p = params.with_hash(hash) if hash else params
    w = p.effective_window
    d = project(files).withColumn("_n", F.octet_length("content")).where("_n > 0")
    d = d.select("*", F.explode(F.sequence(F.lit(0), F.col("_n") - 1, F.lit(segment_bytes))).alias("_at"))
    back = F.least(F.col("_at"), F.lit(w - 1))
    segments = d.select(*KEYS, "_n", "_at", back.alias("_back"), F.substring("content", F.col("_at") - back + 1, back + segment_bytes).alias("_bytes"))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for at, back, content in zip(*(batch.column(c).to_pylist() for c in ("_at", "_back", "_bytes"))):
                ends = positions(np.frombuffer(content, np.uint8), p)
                found.append((ends[ends > back] + (at - back)).tolist())
            yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in KEYS], batch.column("_n"), pa.array(found, pa.list_(pa.int64()))], [*KEYS, "_n", "found"])

    keys_sql = "dataset string, lineage string, generation int, file_id bigint"
    found = segments.mapInArrow(search, f"{keys_sql}, _n int, found array<bigint>").groupBy(*KEYS).agg(F.max("_n").alias("_n"), F.array_sort(F.flatten(F.collect_list("found"))).alias("found"))

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = [list(choose_boundaries(np.array(f, np.int64), n, p)) for n, f in zip(batch.column("_n").to_pylist(), batch.column("found").to_pylist())]
            repeat = pa.array(np.repeat(np.arange(batch.num_rows), [len(s) for s in spans]), pa.int64())
            flat = [(k, *s) for file in spans for k, s in enumerate(file)]
            cols = list(zip(*flat)) or [()] * 4
            yield pa.RecordBatch.from_arrays([*[batch.column(k).take(repeat) for k in KEYS], *[pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.int32(), pa.string()))]], [*KEYS, "seq", "offset", "length", "cut"])

    chosen = found.mapInArrow(choose, f"{keys_sql}, seq int, offset bigint, length int, cut string")
    # pieces: the part of each chunk inside each segment it touches
    first, last = F.floor(F.col("offset") / segment_bytes), F.floor((F.col("offset") + F.col("length") - 1) / segment_bytes)
    pieces = chosen.withColumn("_at", F.explode(F.transform(F.sequence(first, last), lambda k: (k * segment_bytes).cast("int"))))
    joined = pieces.join(segments, [*KEYS, "_at"])
    lo = F.greatest(F.col("offset"), F.col("_at").cast("bigint"))
    hi = F.least(F.col("offset") + F.col("length"), F.col("_at").cast("bigint") + segment_bytes)
    part = F.substring("_bytes", (lo - F.col("_at") + F.col("_back") + 1).cast("int"), (hi - lo).cast("int"))
    whole = joined.select(*KEYS, "seq", "offset", "length", "cut", F.struct("_at", part.alias("b")).alias("part")).groupBy(*KEYS, "seq", "offset", "length", "cut").agg(F.array_sort(F.collect_list("part")).alias("parts"))
    content = F.aggregate("parts", F.lit(b""), lambda a, x: F.concat(a, x["b"]))
    return whole.withColumn("_bytes", content).select(
        *KEYS, "seq", "offset", "length", F.sha1("_bytes").alias("fp"), last_byte(F.col("_bytes")).alias("last_byte"), "cut", F.lit("roll").alias("mode"), F.lit(-1).alias("slot"),
        F.greatest(F.lit(0), F.col("length") - p.min_size).cast("bigint").alias("rolled"), *[F.lit(0).alias(c) for c in ("offered", "window_tests", "marker_tests", "fp_tests")], F.lit(0).cast("bigint").alias("fp_test_bytes"), F.lit(0).alias("listless"),
    )


def choose_boundaries(found: np.ndarray, n: int, p: ChunkParams) -> Iterator[tuple[int, int, str]]:
    """(offset, length, cut) of the chunks that candidates make."""
    start = 0
    while start < n:
        if n - start <= p.min_size:
            end, cut = n, "eof"
        else:
            last = min(n, start + p.max_size)
            k = int(np.searchsorted(found, start + p.min_size))
            if k < len(found) and found[k] <= last:
                end, cut = int(found[k]), "hash"
            else:
                end, cut = last, "max" if last == start + p.max_size else "eof"
        yield start, end - start, cut
        start = end


def cdc_sql(files: DataFrame, params: ChunkParams) -> DataFrame:
    """The same chunks as ``cdc_chunks`` under Gear in relational operators alone, a row for each byte: to test and to explain, not for bulk.

    Bytes are exploded, the hash doubles its window by ``lag``, and a fold over each file's candidates chooses the boundaries.
    """
    if params.hash != "gear":
        raise ValueError("Gear only")
    p, mask = params, (1 << 32) - 1
    d = project(files).where(F.octet_length("content") > 0)
    n = F.octet_length("content")
    table = F.array(*[F.lit(int(x)) for x in gear_table()])
    at = F.posexplode(F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.conv(F.hex(F.substring("content", i + 1, F.lit(1))), 16, 10).cast("int"))).alias("_i", "_b")
    rows = d.select(*KEYS, at).withColumn("_h", F.get(table, F.col("_b")).cast("bigint"))
    w = Window.partitionBy(*KEYS).orderBy("_i")
    for m in (1, 2, 4, 8, 16):
        rows = rows.withColumn("_h", (F.col("_h") + F.shiftleft(F.coalesce(F.lag("_h", m).over(w), F.lit(0).cast("bigint")), m)).bitwiseAND(F.lit(mask)))
    ends = rows.where((F.shiftright("_h", 32 - p.bits) == 0) & (F.col("_i") + 1 >= p.effective_window)).groupBy(*KEYS).agg(F.array_sort(F.collect_list((F.col("_i") + 1).cast("bigint"))).alias("_c"))
    none = F.array().cast("array<bigint>")
    d = d.join(ends, list(KEYS), "left").select(*KEYS, "content", n.cast("bigint").alias("_n"), F.coalesce("_c", none).alias("_c"))
    cut = lambda end, why: F.struct(end.alias("end"), F.lit(why).alias("cut"))

    def forced(start: Column, upto: Column) -> Column:
        """Cuts at the greatest size from ``start``, before ``upto``."""
        k = F.greatest(F.lit(0), F.ceil((upto - start) / p.max_size) - 1)
        return F.when(k > 0, F.transform(F.sequence(F.lit(1).cast("bigint"), k), lambda j: cut(start + j * p.max_size, "max"))).otherwise(F.array().cast("array<struct<end:bigint,cut:string>>"))

    def take(acc: Column, x: Column) -> Column:
        more = forced(acc["s"], x)
        start = acc["s"] + F.size(more) * p.max_size
        hit = (x - start >= p.min_size) & (F.col("_n") - start > p.min_size)
        return F.struct(F.when(hit, x).otherwise(start).alias("s"), F.concat(acc["cuts"], more, F.when(hit, F.array(cut(x, "hash"))).otherwise(F.slice(more, 1, 0))).alias("cuts"))

    def finish(acc: Column) -> Column:
        more = forced(acc["s"], F.col("_n"))
        start = acc["s"] + F.size(more) * p.max_size
        why = F.when(F.col("_n") - start == p.max_size, "max").otherwise("eof")
        tail = F.when(F.col("_n") > start, F.array(F.struct(F.col("_n").alias("end"), why.alias("cut")))).otherwise(F.slice(more, 1, 0))
        return F.concat(acc["cuts"], more, tail)

    first = F.struct(F.lit(0).cast("bigint").alias("s"), F.array().cast("array<struct<end:bigint,cut:string>>").alias("cuts"))
    d = d.withColumn("_cuts", F.aggregate("_c", first, take, finish))
    before = F.when(F.col("seq") > 0, F.get("_cuts.end", F.col("seq") - 1)).otherwise(0).cast("bigint")
    d = d.select(*KEYS, "content", "_cuts", F.posexplode("_cuts").alias("seq", "_k")).withColumn("offset", before)
    length = (F.col("_k.end") - F.col("offset")).cast("int")
    return d.select(*KEYS, "seq", "offset", length.alias("length"), F.col("_k.cut").alias("cut"), F.sha1(F.substring("content", (F.col("offset") + 1).cast("int"), length)).alias("fp"))


def ideal_chunks(files: DataFrame, boundaries: DataFrame) -> DataFrame:
    """Chunks at boundaries known beforehand (chunks of an earlier run): no rolling at all."""
    spans = boundaries.groupBy(*KEYS).agg(F.array_sort(F.collect_list(F.struct("seq", "offset", "length", "cut"))).alias("spans"))
    d = project(files).join(spans, list(KEYS)).select(*KEYS, "content", F.explode("spans").alias("s"))
    piece = F.substring("content", (F.col("s.offset") + 1).cast("int"), F.col("s.length"))
    return d.select(*KEYS, F.col("s.seq"), F.col("s.offset"), F.col("s.length"), F.sha1(piece).alias("fp"), last_byte(piece).alias("last_byte"), F.col("s.cut"), F.lit("ideal").alias("mode"), F.lit(-1).alias("slot"), F.lit(0).cast("bigint").alias("rolled"), *[F.lit(0).alias(c) for c in ("offered", "window_tests", "marker_tests", "fp_tests")], F.lit(0).cast("bigint").alias("fp_test_bytes"), F.lit(0).alias("listless"))


def with_span(chunks: DataFrame) -> DataFrame:
    """Adds the end offset of each chunk."""
    return chunks.withColumn("end", F.col("offset") + F.col("length"))
