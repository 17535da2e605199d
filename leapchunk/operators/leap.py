"""Leap chunking: jump to a remembered end of the next chunk after a duplicate, else roll.

Where the method has one index that is changed in place, by one process or by several threads under locks, here files are chunked against hints
that stand still while tasks read them:

* ``lineage``: each lineage (a sequence of files written one after the other) is one ordered run of a task over its files, with hints of its own, whatever
  its size: files stream, and hints beyond a number go to files of the task. Only a caller that asks for runs of some size gets a lineage cut.
* ``snapshot`` and ``shared``: rounds, one for each generation. Every file of a round, in whatever task, reads all hints as they stood before it and learns only
  from itself; what all learnt is merged after the round. Hints belong to a lineage in ``snapshot`` and to the whole dataset in ``shared``,
  which is the method's parallel ingestion over one index. The result does not depend on scheduling, and a retried task gives the same rows.

Duplicates are always found over all lineages afterwards (``pool.mark_duplicates``), so hints change cost, never what is stored.
"""

from __future__ import annotations

import hashlib
import mmap
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.kernel import FrozenPool, Layers, Overlay, Pool, SizeList, leap_file
from ..params import ACCEPT, SMALL, ChunkParams, HintParams
from ..sources.chunkstore import opened
from ..sources.scratch import cut_lineage, drop, folder, together
from .chunkers import CHUNK_SCHEMA, KEYS, cdc_chunks, chunk_batch, project
from .pool import successors

#: Expected chunks of a run of files that one task streams. None: a lineage is one run. A cut costs the hints learnt before it, so that no query asks for one.
RUN_CHUNKS: int | None = None
#: Rounds of a snapshot or shared run at most. None: every generation is one. Generations that share a round know nothing of one another, so that no query asks for fewer.
MOST_ROUNDS: int | None = None
#: Bytes of hints that are broadcast at most; beyond, tasks read the same hints from the shared folder. The driver holds about three times as much for a moment.
BROADCAST_BYTES = 160 << 20


def leap_chunks(files: DataFrame, params: ChunkParams = SMALL, hints: HintParams = HintParams(), accept: str = "MT", exec: str = "lineage", need_costs: bool = True, hash: str | None = None, where: Column | None = None) -> DataFrame:
    """Chunks of ``files`` by leap chunking.

    accept: FF (always), RWT (window hash), MT (last byte), FPT (window hash, then fingerprint). With FPT the chunks
    equal regular chunking's, so if costs are not asked for the plan is regular chunking without any ordering. where: a predicate on
    files, which is applied before bytes are read into Python.
    """
    if accept not in ACCEPT:
        raise ValueError(f"accept must be one of {ACCEPT}")
    files = files if where is None else files.where(where)
    p = params.with_hash(hash) if hash else params
    if accept == "FPT" and not need_costs:
        return cdc_chunks(files, p)
    if exec == "lineage":
        return _by_lineage(files, p, hints, accept)
    if exec in ("snapshot", "shared"):
        return chunk_rounds(files, p, hints, accept, ("dataset", "lineage") if exec == "snapshot" else ("dataset",))
    raise ValueError(f"unknown exec {exec}")


def run_size(params: ChunkParams, run_chunks: int | None = None) -> int | None:
    """Bytes of a run of ``run_chunks`` (by default ``RUN_CHUNKS``) expected chunks; None, if a lineage is one run."""
    n = RUN_CHUNKS if run_chunks is None else run_chunks
    return None if n is None else n * params.avg_size


def with_runs(files: DataFrame, run_bytes: int | None, size: Column | None = None) -> DataFrame:
    """Adds _run and _part: consecutive generations of a lineage of about ``run_bytes``, and parts of a generation that is larger by itself. None: each lineage is one run.

    size: the bytes of a generation, an aggregate; by default those of all content. A run knows nothing of those before it, so that only chunking without hints gives the same for any size.
    """
    if run_bytes is None:
        return files.withColumn("_run", F.lit(0).cast("bigint")).withColumn("_part", F.lit(0).cast("bigint"))
    each = F.sum(F.octet_length("content").cast("bigint")) if size is None else size
    size = files.groupBy("dataset", "lineage", "generation").agg(each.alias("b"))
    total = size.groupBy("dataset", "lineage").agg(F.sum("b").alias("b")).agg(F.max("b")).first()[0] or 0
    if total <= run_bytes:
        return files.withColumn("_run", F.lit(0).cast("bigint")).withColumn("_part", F.lit(0).cast("bigint"))
    before = Window.partitionBy("dataset", "lineage").orderBy("generation").rowsBetween(Window.unboundedPreceding, -1)
    size = size.select("dataset", "lineage", "generation", F.floor(F.coalesce(F.sum("b").over(before), F.lit(0)) / run_bytes).alias("_run"), F.greatest(F.lit(1), F.ceil(F.col("b") / run_bytes)).alias("_parts"))
    return files.join(size, ["dataset", "lineage", "generation"]).withColumn("_part", F.pmod(F.xxhash64("file_id"), F.col("_parts"))).drop("_parts")


def _by_lineage(files: DataFrame, p: ChunkParams, hints: HintParams, accept: str, run_chunks: int | None = None) -> DataFrame:
    order = ("dataset", "lineage", "_run", "_part")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, pool = None, None
        for batch in batches:
            rows = []
            for *key, content in zip(*(batch.column(c).to_pylist() for c in (*order, "content"))):
                if key != now:
                    now, pool = key, Pool(hints.max_entries, hints.k)
                rows.append(leap_file(content, pool, p, hints, accept))
                pool.taken()
            yield chunk_batch(batch, rows)

    # sorted rows stream through the task batch by batch; a lineage is never held as a whole
    d = with_runs(project(files), run_size(p, run_chunks))
    return d.repartition(*order).sortWithinPartitions(*order, "generation", "file_id").mapInArrow(run, CHUNK_SCHEMA)


HINT_ROWS = "dataset string, lineage string, fp string, uses array<struct<generation:int,file_id:bigint,seq:int,size:int,last:int>>"


def learnt(chunks: DataFrame, min_size: int, scope: tuple[str, ...] = ("dataset", "lineage")) -> DataFrame:
    """(scope..., fp, uses): every stored fingerprint of the scope with the last use of each follower's size."""
    s = successors(chunks, scope).where(F.col("size") >= min_size)
    recent = s.groupBy(*scope, "fp", "size").agg(F.max(F.struct("generation", "file_id", "seq", F.col("next_last").alias("last"))).alias("at"))
    uses = recent.groupBy(*scope, "fp").agg(F.collect_list(F.struct("at.generation", "at.file_id", "at.seq", "size", "at.last")).alias("uses"))
    return chunks.select(*scope, "fp").distinct().join(uses, [*scope, "fp"], "left")


def merge_hints(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """Newest ``k`` sizes of each fingerprint out of two sets of uses."""
    both = a.unionByName(b).groupBy("dataset", "lineage", "fp").agg(F.flatten(F.collect_list(F.coalesce("uses", F.array().cast("array<struct<generation:int,file_id:bigint,seq:int,size:int,last:int>>")))).alias("all"))
    newest = F.reverse(F.array_sort("all"))
    kept = F.aggregate(newest, F.slice("all", 1, 0), lambda acc, x: F.when((F.size(acc) >= k) | F.exists(acc, lambda y: y["size"] == x["size"]), acc).otherwise(F.array_append(acc, x)))
    return both.select("dataset", "lineage", "fp", kept.alias("uses"))


def leap_round(files: DataFrame, pool: DataFrame, p: ChunkParams, hints: HintParams, accept: str) -> DataFrame:
    """One round: files against a frozen pool (dataset, lineage, fp, uses)."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        frozen = {bytes.fromhex(fp): SizeList([(u["size"], u["last"]) for u in (uses or [])][: hints.k]) for fp, uses in zip(right["fp"].to_pylist(), right["uses"].to_pylist())}
        order = sorted(range(left.num_rows), key=lambda k: (left["generation"][k].as_py(), left["file_id"][k].as_py()))
        batches = left.take(pa.array(order, pa.int64())).combine_chunks().to_batches(max_chunksize=256)
        out = [chunk_batch(b, [leap_file(c, Overlay(frozen), p, hints, accept) for c in b.column(len(KEYS)).to_pylist()]) for b in batches]
        return pa.Table.from_batches(out or [chunk_batch(pa.RecordBatch.from_pylist([], left.schema), [])])

    # only the pools of lineages that have files in this round are moved
    present = pool.join(files.select("dataset", "lineage").distinct(), ["dataset", "lineage"], "left_semi")
    return project(files).groupBy("dataset", "lineage").cogroup(present.groupBy("dataset", "lineage")).applyInArrow(run, CHUNK_SCHEMA)


def round_bounds(files: DataFrame, most: int | None) -> list[int]:
    """Last generation of each round: every generation is one, or ``most`` of them share out the files."""
    each = files.select("generation").distinct().orderBy("generation")
    few = [r[0] for r in (each if most is None else each.limit(most + 1)).collect()]
    if most is None or len(few) <= most:
        return few
    cuts = files.agg(F.percentile_approx("generation", [k / most for k in range(1, most)], 10_000), F.max("generation")).first()
    return sorted({*cuts[0], cuts[1]})


def hint_table(chunks: DataFrame, p: ChunkParams, k: int, scope: tuple[str, ...]) -> DataFrame:
    """(scope..., hi, lo, sizes, lasts): what a frozen pool holds, the newest ``k`` sizes of each fingerprint in order."""
    newest = F.slice(F.reverse(F.array_sort(F.coalesce("uses", F.array().cast("array<struct<generation:int,file_id:bigint,seq:int,size:int,last:int>>")))), 1, k)
    # 16 of the 20 digest bytes as two numbers
    half = lambda at: F.conv(F.substring("fp", at, 16), 16, -10).cast("bigint")
    return learnt(chunks, p.min_size, scope).select(*scope, half(1).alias("hi"), half(17).alias("lo"), F.transform(newest, lambda u: u["size"]).alias("sizes"), F.transform(newest, lambda u: u["last"]).alias("lasts"))


def frozen_pool(rows: pa.Table, k: int) -> FrozenPool:
    def wide(name: str, kind) -> np.ndarray:
        out, column = np.zeros((rows.num_rows, k), kind), rows[name].combine_chunks()
        values, n = column.flatten().to_numpy(zero_copy_only=False), column.value_lengths().to_numpy(zero_copy_only=False)
        row = np.repeat(np.arange(len(n)), n)
        out[row, np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)] = values
        return out

    return FrozenPool(rows["hi"].to_numpy(), rows["lo"].to_numpy(), wide("sizes", np.int32), wide("lasts", np.uint8))


def places(rows: pa.Table | pa.RecordBatch, scope: tuple[str, ...]) -> dict[tuple, np.ndarray]:
    """Where the rows of each scope are, without an object for each row."""
    code, names = np.zeros(rows.num_rows, np.int64), [()]
    for c in scope:
        column = rows[c].combine_chunks() if isinstance(rows, pa.Table) else rows[c]
        d = column.dictionary_encode(null_encoding="encode")
        values = d.dictionary.to_pylist()
        mixed = code * len(values) + d.indices.to_numpy(zero_copy_only=False)
        kinds, code = np.unique(mixed, return_inverse=True)
        names = [(*names[k // len(values)], values[k % len(values)]) for k in kinds.tolist()]
    order = np.argsort(code, kind="stable")
    ends = np.cumsum(np.bincount(code, minlength=len(names)))
    return {name: order[end - n : end] for name, end, n in zip(names, ends, np.bincount(code, minlength=len(names)))} if len(code) else {}


def split_pools(rows: pa.Table, scope: tuple[str, ...], k: int) -> dict[tuple, FrozenPool]:
    """A frozen pool for each scope among the rows."""
    return {key: frozen_pool(rows.take(pa.array(at)), k) for key, at in places(rows, scope).items()}


ARRAYS = (("hi", np.int64), ("lo", np.int64), ("sizes", np.int32), ("lasts", np.uint8))


def packed_hints(table: DataFrame, scope: tuple[str, ...], k: int) -> DataFrame:
    """(scope..., hi, lo, sizes, lasts): a hint table with the hints of a batch and scope in one row, as the bytes of their arrays."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = pa.Table.from_batches([batch])
            made = [(key, frozen_pool(rows.take(pa.array(at)), k)) for key, at in places(rows, scope).items()]
            keys = [pa.array([key[i] for key, _ in made], pa.string()) for i in range(len(scope))]
            yield pa.RecordBatch.from_arrays([*keys, *[pa.array([getattr(p, name).tobytes() for _, p in made], pa.binary()) for name, _ in ARRAYS]], [*scope, *[name for name, _ in ARRAYS]])

    return table.select(*scope, "hi", "lo", "sizes", "lasts").mapInArrow(pack, ", ".join([*[f"{c} string" for c in scope], *[f"{name} binary" for name, _ in ARRAYS]]))


def unpacked(rows: pa.Table, scope: tuple[str, ...], k: int) -> dict[tuple, FrozenPool]:
    """The frozen pool of each scope, from packed rows: no object for a hint, and no array held more than twice."""
    parts = {key: {name: np.concatenate([np.frombuffer(rows[name][i].as_buffer(), kind) for i in at.tolist()]) for name, kind in ARRAYS} for key, at in places(rows, scope).items()}
    del rows
    out = {}
    for key in list(parts):
        arrays = parts.pop(key)
        order = np.lexsort((arrays["lo"], arrays["hi"]))
        for name in arrays:
            arrays[name] = (arrays[name].reshape(-1, k) if name in ("sizes", "lasts") else arrays[name])[order]
        out[key] = FrozenPool(**arrays, ordered=True)
    return out


def mixed(scope: tuple) -> tuple[int, int]:
    """Two numbers that a scope's digests are mixed with, so that hints of all scopes lie in one order. See ``_mix``."""
    d = hashlib.md5("\0".join("-" if v is None else f"={v}" for v in scope).encode()).digest()
    return int.from_bytes(d[:8], "big", signed=True), int.from_bytes(d[8:], "big", signed=True)


def _mix(scope: tuple[str, ...], first: int) -> Column:
    name = F.md5(F.concat_ws("\0", *[F.coalesce(F.concat(F.lit("="), F.col(c)), F.lit("-")) for c in scope]))
    return F.conv(F.substring(name, first, 16), 16, -10).cast("bigint")


@lru_cache(maxsize=512)
def _bucket(path: str, n: int, k: int) -> FrozenPool:
    """The hints of a file in the shared folder: mapped, so that they take no memory of their own; a copy of it, where the folder is not of a local file system."""
    at, name = opened(path)
    if isinstance(at, fs.LocalFileSystem):
        with open(name, "rb") as f:
            data = mmap.mmap(f.fileno(), 0, prot=mmap.PROT_READ)
    else:
        with tempfile.TemporaryFile() as f, at.open_input_stream(name) as given:
            shutil.copyfileobj(given, f)
            f.flush()
            data = mmap.mmap(f.fileno(), 0, prot=mmap.PROT_READ)
    arrays, start = [], 0
    for (_, kind), width in zip(ARRAYS, (1, 1, k, k)):
        a = np.frombuffer(data, kind, n * width, start)
        arrays.append(a.reshape(n, k) if len(arrays) > 1 else a)
        start += a.nbytes
    return FrozenPool(*arrays, ordered=True)


class InFiles:
    """The hints of one scope in files of the shared folder, a range of mixed digests each."""

    def __init__(self, files: dict[int, tuple[str, int]], bits: int, scope: tuple, k: int):
        self.files, self.bits, self.k, (self.first, self.second) = files, bits, k, mixed(scope)

    def _of(self, fp: bytes) -> tuple[FrozenPool | None, bytes]:
        hi = int.from_bytes(fp[:8], "big", signed=True) ^ self.first
        got = self.files.get(hi >> 64 - self.bits if self.bits else 0)
        lo = int.from_bytes(fp[8:16], "big", signed=True) ^ self.second
        return got and _bucket(*got, self.k), hi.to_bytes(8, "big", signed=True) + lo.to_bytes(8, "big", signed=True)

    def __contains__(self, fp: bytes) -> bool:
        pool, own = self._of(fp)
        return pool is not None and own in pool

    def __getitem__(self, fp: bytes) -> SizeList:
        pool, own = self._of(fp)
        if pool is None:
            raise KeyError(fp)
        return pool[own]


#: Bytes of a file of hints, and bits of their number at most.
FILE_BYTES, MOST_BITS = 8 << 20, 6


def hint_files(table: DataFrame, size: int, scope: tuple[str, ...], k: int, path: str) -> tuple[dict[int, tuple[str, int]], int]:
    """Writes a hint table of about ``size`` bytes to files under ``path``: (path and number of hints by range, bits of ranges). The driver gets their names only."""
    bits = min(MOST_BITS, max(0, (-(-size // FILE_BYTES) - 1).bit_length()))
    hi, lo = (F.col(c).bitwiseXOR(_mix(scope, at)).alias(c) for c, at in (("hi", 1), ("lo", 17)))

    def write(rows: pa.Table) -> pa.Table:
        pool = frozen_pool(rows, k)
        # a name of its own, so that a task that is lost or repeated leaves nothing that is read
        name = f"{path}/{uuid.uuid4().hex}"
        at, root = opened(name)
        at.create_dir(root.rsplit("/", 1)[0], recursive=True)
        with at.open_output_stream(root) as out:
            for a, _ in ARRAYS:
                out.write(np.ascontiguousarray(getattr(pool, a)).tobytes())
        return pa.table({"range": pa.array([rows["range"][0].as_py()], pa.int64()), "name": pa.array([name]), "n": pa.array([len(pool)], pa.int64())})

    d = table.select(hi, lo, "sizes", "lasts").withColumn("range", F.shiftright("hi", 64 - bits) if bits else F.lit(0).cast("bigint"))
    return {r["range"]: (r["name"], r["n"]) for r in d.groupBy("range").applyInArrow(write, "range bigint, name string, n bigint").collect()}, bits


class Learnt:
    """The hints of consecutive rounds, which all tasks read: a broadcast, or beyond a number of bytes files in the shared folder. Both hold the same."""

    def __init__(self, rounds: list[DataFrame], n: int, p: ChunkParams, k: int, scope: tuple[str, ...], room: int):
        self.rounds, self.n, self.k, self.spark = rounds, n, k, rounds[0].sparkSession
        table, size = hint_table(together(rounds), p, k, scope), n * hint_bytes(k)
        self.sent = self.path = None
        if size <= room:
            self.held, self.sent = size, self.spark.sparkContext.broadcast(unpacked(packed_hints(table, scope, k).toArrow(), scope, k))
        else:
            self.held, self.path = 0, folder(self.spark)
            self.files, self.bits = hint_files(table, size, scope, k, self.path)

    def reader(self) -> Callable[[tuple], object]:
        """Gives the pool of a scope in a task, or None."""
        if self.sent is not None:
            return lambda key, sent=self.sent: sent.value.get(key)
        return lambda key, files=self.files, bits=self.bits, k=self.k: InFiles(files, bits, key, k)

    def drop(self) -> None:
        if self.sent is not None:
            self.sent.destroy()
        else:
            drop(self.spark, self.path)


def hint_bytes(k: int) -> int:
    return 16 + 5 * k


def chunk_rounds(files: DataFrame, p: ChunkParams, hints: HintParams = HintParams(), accept: str = "MT", scope: tuple[str, ...] = ("dataset",), most_rounds: int | None = MOST_ROUNDS, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Rounds of files against the hints of all rounds before, which all tasks share: a round for each generation, or ``most_rounds`` of them, if a caller asks for fewer.

    Files are written once, by round, so that each round reads only its own; it is a narrow stage, whatever the lineages. Each round's hints are learnt once it is
    written, and again together with those of rounds before when they have become as many, so that a task looks in few places. Hints of up to ``broadcast_bytes`` (an
    upper bound is known) are broadcast, others lie in files in the shared folder. Every task reads all of them in either case, so that rows do not depend on the size.
    """
    spark, k = files.sparkSession, hints.k
    bounds = round_bounds(files, most_rounds)
    if not bounds:
        return spark.createDataFrame([], CHUNK_SCHEMA)
    known = [b for b in bounds if b is not None] or [0]
    # files without a generation come first
    number = F.coalesce("generation", F.lit(known[0]))
    if most_rounds is not None:
        number = F.element_at(F.array(*map(F.lit, known)), F.size(F.filter(F.array(*map(F.lit, known)), lambda b: b < number)) + 1)
    staged = cut_lineage(project(files).withColumn("_round", number), "_round")
    layers: list[Learnt] = []
    done: list[DataFrame] = []
    for last in known:
        readers = [x.reader() for x in reversed(layers)]

        def run(batches: Iterator[pa.RecordBatch], readers=readers) -> Iterator[pa.RecordBatch]:
            pools: dict[tuple, Layers] = {}
            for batch in batches:
                rows = []
                for *key, content in zip(*(batch.column(c).to_pylist() for c in (*scope, "content"))):
                    key = tuple(key)
                    if key not in pools:
                        pools[key] = Layers([pool for r in readers if (pool := r(key)) is not None], k)
                    rows.append(leap_file(content, Overlay(pools[key]), p, hints, accept))
                yield chunk_batch(batch, rows)

        out = cut_lineage(staged.where(F.col("_round") == last).drop("_round").mapInArrow(run, CHUNK_SCHEMA))
        done.append(out)
        if last == known[-1]:
            break
        n, rounds, joined = out.count(), [out], []
        if not n:
            continue
        while layers and layers[-1].n <= n:
            joined.append(layers.pop())
            n, rounds = n + joined[-1].n, [*joined[-1].rounds, *rounds]
        layers.append(Learnt(rounds, n, p, k, scope, broadcast_bytes - sum(x.held for x in layers)))
        for x in joined:
            x.drop()
    made = together(done)
    for x in layers:
        x.drop()
    return made


def static_leap_chunks(files: DataFrame, pool: DataFrame, params: ChunkParams = SMALL, hints: HintParams = HintParams(), accept: str = "MT") -> DataFrame:
    """Files against hints learnt elsewhere, e.g. from an earlier generation."""
    return leap_round(files, pool, params, hints, accept)
