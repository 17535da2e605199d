"""The given tables, and relations of files made from them.

A relation of files has the columns (dataset, lineage, generation, file_id, content, n_bytes): a lineage is a sequence of
files deduplicated one after the other, in order of (generation, file_id).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def as_files(df: DataFrame, dataset: str, lineage: Column, generation: Column, file_id: Column, content: Column) -> DataFrame:
    raw = F.encode(F.coalesce(content, F.lit("")), "UTF-8")
    return df.select(F.lit(dataset).alias("dataset"), lineage.cast("string").alias("lineage"), generation.cast("int").alias("generation"), file_id.cast("bigint").alias("file_id"), raw.alias("content")).withColumn("n_bytes", F.octet_length("content").cast("bigint"))


def assemble(df: DataFrame, by: list[str], order: list[Column], line: Column, sep: str = "\n") -> DataFrame:
    """(by..., text): the lines of each group in order, joined."""
    keyed = df.select(*by, F.struct(*[c.alias(f"k{i}") for i, c in enumerate(order)], line.alias("line")).alias("r"))
    rows = F.array_sort(F.collect_list("r"))
    return keyed.groupBy(*by).agg(F.array_join(F.transform(rows, lambda r: r["line"]), sep).alias("text"))


def asof_files(df: DataFrame, dataset: str, at: Column, cuts: DataFrame, order: list[Column], line: Column, lineage: str = "all") -> DataFrame:
    """Snapshots as of each cut (cut_no, cut_at): every row is in each snapshot from its time on.

    The list of cuts is short and is broadcast; rows are not joined with cuts before their time.
    """
    d = df.withColumn("_at", at).crossJoin(F.broadcast(cuts)).where("_at <= cut_at")
    text = assemble(d, ["cut_no"], order, line)
    return as_files(text, dataset, F.lit(lineage), F.col("cut_no"), F.lit(0), F.col("text"))


def documents_files(spark: SparkSession, sf_dir: str, by: str = "all") -> DataFrame:
    """documents, a file each. by: 'all' in one lineage, 'source' in one for each source. One generation for each 100 ids."""
    d = table(spark, sf_dir, "documents")
    lineage = F.lit("all") if by == "all" else F.col("source")
    return as_files(d, "documents", lineage, F.floor(F.col("doc_id") / 100), F.col("doc_id"), F.col("text"))


def pages_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_files(table(spark, sf_dir, "pages"), "pages", F.lit("all"), F.col("page_id"), F.col("page_id"), F.col("html"))


def transcript_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conversations: the file of a turn holds all turns so far, a line each."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.concat(F.col("text"), F.lit("\n")).alias("line"))
    from pyspark.sql import Window

    w = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, 0)
    d = c.withColumn("text", F.array_join(F.collect_list("line").over(w), ""))
    return as_files(d, "transcripts", F.col("conv_id"), F.col("turn"), F.col("conv_id") * 100 + F.col("turn"), F.col("text"))


def release_files(spark: SparkSession, sf_dir: str, releases: int = 10) -> DataFrame:
    """documents by source; release r holds the source's documents among the first r tenths of ids."""
    d = table(spark, sf_dir, "documents")
    n = d.agg((F.max("doc_id") + 1).alias("n")).first()["n"]
    r = F.explode(F.sequence(F.greatest(F.lit(1), (F.floor(F.col("doc_id") * releases / n) + 1).cast("int")), F.lit(releases)))
    d = d.select("source", "doc_id", "text", r.alias("release"))
    return as_files(assemble(d, ["source", "release"], [F.col("doc_id")], F.col("text")), "releases", F.col("source"), F.col("release"), F.lit(0), F.col("text"))


def volume_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents")
    return as_files(assemble(d, ["source"], [F.col("doc_id")], F.col("text")), "volumes", F.lit("all"), F.lit(0), F.regexp_extract("source", r"(\d+)", 1).cast("bigint"), F.col("text"))


def _order_line() -> Column:
    cents = F.round(F.col("o_totalprice") * 100).cast("bigint")
    return F.concat_ws(",", F.col("o_orderkey").cast("string"), F.col("o_custkey").cast("string"), F.col("o_orderstatus"), cents.cast("string"), F.date_format("o_orderdate", "yyyy-MM-dd"), F.col("o_orderpriority"))


def order_cuts(orders: DataFrame, months: int) -> list[tuple[int, str]]:
    """(cut_no, day): the first day after each ``months`` months."""
    lo, hi = orders.agg(F.min("o_orderdate"), F.max("o_orderdate")).first()
    rows, y, m, k = [], lo.year, 1, 0
    while (y, m) <= (hi.year + 1, 1):
        m += months
        y, m = y + (m - 1) // 12, (m - 1) % 12 + 1
        rows.append((k, f"{y:04d}-{m:02d}-01"))
        k += 1
        if f"{y:04d}-{m:02d}-01" > hi.strftime("%Y-%m-%d"):
            break
    return rows


def order_snapshots(spark: SparkSession, sf_dir: str, months: int = 6, by_date: bool = True) -> DataFrame:
    """orders as CSV, as of the end of every ``months`` months: by date (rows are appended) or by key (rows fall everywhere)."""
    o = table(spark, sf_dir, "orders")
    cuts = spark.createDataFrame(order_cuts(o, months), "cut_no int, cut_at string")
    day = F.date_format("o_orderdate", "yyyy-MM-dd")
    # a row belongs to cuts strictly after its day
    return asof_files(o, "orders_by_date" if by_date else "orders_by_key", F.concat(day, F.lit("~")), cuts, [F.col("o_orderdate"), F.col("o_orderkey")] if by_date else [F.col("o_orderkey")], _order_line())


def order_since(spark: SparkSession, sf_dir: str, months: int = 6) -> tuple[DataFrame, int]:
    """(since, o_orderdate, o_orderkey, line), and the last cut: the lines of ``order_snapshots`` with the first snapshot that each is in."""
    o = table(spark, sf_dir, "orders")
    cuts = order_cuts(o, months)
    day = F.to_date("o_orderdate")
    passed = [(day >= F.lit(cut).cast("date")).cast("int") for _, cut in cuts]
    d = o.withColumn("since", reduce(Column.__add__, passed)).where((F.col("since") < len(cuts)) & F.col("o_orderdate").isNotNull())
    return d.select("since", "o_orderdate", "o_orderkey", _order_line().alias("line")), len(cuts) - 1


def order_lines(spark: SparkSession, sf_dir: str, months: int = 6) -> tuple[DataFrame, int]:
    """(since, content) in order, as one partition, and the last cut: the lines of ``order_since`` by date.

    A snapshot by date is the beginning of the next, so each line is moved once, whatever the number of snapshots.
    """
    d, last = order_since(spark, sf_dir, months)
    return d.repartition(1).sortWithinPartitions("o_orderdate", "o_orderkey", "line").select("since", F.encode("line", "UTF-8").alias("content")), last


def order_digests(spark: SparkSession, sf_dir: str, months: int = 6) -> DataFrame:
    """(generation, n_bytes, content_md5) of ``order_snapshots`` by date, in one pass over the lines: no snapshot is held as a whole.

    An MD5 takes its bytes one after the other, so the pass is one task's; it keeps the digest's state, not the bytes.
    """
    from collections.abc import Iterator
    from hashlib import md5

    import pyarrow as pa

    lines, last = order_lines(spark, sf_dir, months)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        digest, n, due, some = md5(), 0, 0, False
        out = []

        def close(upto: int) -> None:
            nonlocal due
            # snapshots that begin where the first line does are the first ones
            while due < upto:
                if some:
                    out.append((due, n, digest.hexdigest()))
                due += 1

        for batch in batches:
            for since, content in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                close(since)
                if some:
                    content = b"\n" + content
                digest.update(content)
                n, some = n + len(content), True
        close(last + 1)
        cols = list(zip(*out)) or [()] * 3
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.string()))], ["generation", "n_bytes", "content_md5"])

    return lines.mapInArrow(run, "generation int, n_bytes bigint, content_md5 string")


def _event_days(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, Column]:
    e = table(spark, sf_dir, "events").withColumn("day", F.date_format("ts", "yyyyMMdd").cast("int"))
    return e, F.concat_ws(",", F.col("event_id").cast("string"), F.date_format("ts", "yyyy-MM-dd HH:mm:ss"), F.col("user_id").cast("string"), F.col("event_type"), F.round(F.col("value") * 100).cast("bigint").cast("string"))


def event_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as one CSV file for each day: nothing repeats."""
    e, line = _event_days(spark, sf_dir)
    return as_files(assemble(e, ["day"], [F.col("event_id")], line), "events", F.lit("all"), F.col("day"), F.col("day"), F.col("text"))


def event_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lines of ``event_files`` with event_id, which orders them."""
    e, line = _event_days(spark, sf_dir)
    return e.select(F.lit("events").alias("dataset"), F.lit("all").alias("lineage"), F.col("day").alias("generation"), F.col("day").cast("bigint").alias("file_id"), "event_id", F.encode(line, "UTF-8").alias("content"))


def embedding_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    """embeddings as one file of fixed records (float32): records align, so fixed-size chunks do well."""
    from collections.abc import Iterator

    import numpy as np
    import pyarrow as pa

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([np.array(x, "<f4").tobytes() for x in b.column(1).to_pylist()], pa.binary())], ["vec_id", "content"])

    d = table(spark, sf_dir, "embeddings").select("vec_id", "embedding").mapInArrow(pack, "vec_id bigint, content binary")
    return d.select(F.lit("embeddings").alias("dataset"), F.lit("all").alias("lineage"), F.col("vec_id").cast("int").alias("generation"), F.col("vec_id").alias("file_id"), "content", F.octet_length("content").cast("bigint").alias("n_bytes"))


def binary_files(spark: SparkSession, path: str, glob: str = "*") -> DataFrame:
    """Raw files of a folder, ordered by time of change; one lineage for each folder. Files above 2 GB must be split first."""
    b = spark.read.format("binaryFile").option("pathGlobFilter", glob).load(path)
    folder = F.regexp_replace("path", "/[^/]*$", "")
    return b.select(F.lit("binary").alias("dataset"), folder.alias("lineage"), F.unix_timestamp("modificationTime").cast("int").alias("generation"), F.xxhash64("path").alias("file_id"), "content", F.col("length").alias("n_bytes"))


def line_files(spark: SparkSession, path: str, fmt: str = "text", key: str | None = None) -> DataFrame:
    """Rows of text, CSV, JSON or ORC files as files of one line each; ``key`` names the lineage column."""
    reader = spark.read.option("header", "true") if fmt == "csv" else spark.read
    d = reader.format(fmt).load(path)
    line = F.col("value") if fmt == "text" else F.to_json(F.struct(*d.columns))
    return as_files(d, fmt, F.col(key) if key else F.lit("all"), F.lit(0), F.xxhash64(line), line)
