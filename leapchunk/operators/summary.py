"""Chunking by several methods and its sums in one pass, for files that are made where they are chunked.

A chain of versions takes many times the bytes that it is made from. So neither its files nor their chunks are written or shuffled: a task makes the files
of a run (consecutive files of a lineage that share hints) from what they are made of, chunks them by every method in turn, with one method's hints in memory at
a time, and returns the costs and each distinct chunk once, with the methods that cut it. What is left to combine over tasks are distinct chunks: they
go by ranges of their digests, packed, some 24 bytes each (``functions.distinct``).

Where it is known what a file keeps of the one before, all methods go through the files together and chunk only what has changed (``functions.versions``).
Chains of one base share most chunks, so that a task returns a chunk once for all chains of its base.
"""

from __future__ import annotations

import hashlib
import mmap
import tempfile
import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, replace
from functools import reduce
from itertools import islice

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.distinct import Distinct, totals
from ..functions.kernel import Overlay, Place, Pool, cdc_rows, fixed_rows, leap_rows
from ..functions.versions import SHORT, Chunks, Kept, chunk_versions, fits
from ..params import ChunkParams, HintParams
from ..sources.scratch import cut_lineage
from .chunkers import KEYS
from .leap import RUN_CHUNKS, run_size, with_runs
from .measures import SUMMED

@dataclass
class Files:
    """The files of a run in order, given anew at each call, as bytes or in pieces; keys: (generation, file_id) of each.

    kept: what each file keeps of the one before, if that is known. base: the first file, where the next runs begin with the same object.
    grown: of files that are beginnings of one another, all bytes of the lineage, the ends of each of its runs, and which run this is.
    """

    make: Callable[[], Iterable]
    lineage: str | None
    keys: list[tuple]
    kept: list[Kept] | None = None
    base: bytes | None = None
    grown: tuple[memoryview, list[list[int]], int] | None = None

    def __call__(self) -> Iterable:
        return self.make()


#: dataset, and the files of a run.
Run = tuple[str, Files]
#: Chunks that are tallied at once, and rows of a result batch.
TALLY, BATCH = 1 << 13, 1 << 10
#: Bits for methods of a chunk in memory, and of a row's chunk for methods by datasets.
BITS, MASK_BITS = 8, 62
#: Bytes of files that all methods go through together, which takes about eight times as much memory. Larger files are chunked by one method at a time, each from its start.
TOGETHER = 64 << 20
#: Expected chunks of a run of files that are only rolled: without hints, chunks are the same however lineages are cut.
REGULAR_CHUNKS = 1 << 20
#: Distinct chunks that a task holds before it sends them.
HELD = 1 << 20
SCHEMA = "bucket int, dataset string, chunks binary, method string, record array<bigint>, seconds double"
TOTALS = "dataset string, methods bigint, stored_bytes bigint, unique_chunks bigint, method string, record array<bigint>, seconds double"


@dataclass(frozen=True)
class Feed:
    """rows: what runs are made of, dealt and ordered; runs: makes them from the batches of a task, given the bytes that a run may take. names: the datasets, if they share most chunks.

    apart: runs are few and long, so that methods, of which none knows the others, have tasks of their own over the same rows.
    """

    rows: DataFrame
    runs: Callable[[Iterator[pa.RecordBatch], int | None], Iterator[Run]]
    names: tuple[str, ...] = ()
    apart: bool = False


def tasks(spark: SparkSession) -> int:
    """Tasks that runs are dealt to. They work long on few bytes, so that partitions must not be joined by their bytes."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)


class Spool:
    """Bytes of a run, kept in an unnamed file of the task and mapped, so that they take no memory of their own."""

    def __init__(self):
        self.file, self.size = tempfile.TemporaryFile(), 0

    def add(self, content: bytes) -> None:
        self.file.write(content)
        self.size += len(content)

    def view(self) -> memoryview:
        if not self.size:
            return memoryview(b"")
        self.file.flush()
        return memoryview(mmap.mmap(self.file.fileno(), self.size, prot=mmap.PROT_READ))


class Tally:
    """The cost record of one method over a run (see ``measures.to_costs``).

    cut: the distinct chunks of the run by all methods, each with its length and, in the low ``BITS`` bits, the methods that cut it. One number for a
    chunk, equal ones shared, and no second dictionary beside it: a run of large files has millions. Or ``Distinct``, which keeps no object for a chunk. None: told of elsewhere.
    """

    def __init__(self, k: int, cut: dict[bytes, int] | Distinct | None, bit: int):
        self.sums, self.hits, self.tries, self.seconds = dict.fromkeys(SUMMED, 0), [0] * k, [0] * k, 0.0
        self.cut, self.bit, self.numbers = cut, bit, {}

    def copy(self) -> Tally:
        """One that goes on by itself, with the same chunks."""
        out = Tally(0, self.cut, self.bit)
        out.sums, out.hits, out.tries, out.seconds = self.sums.copy(), self.hits[:], self.tries[:], self.seconds
        return out

    def add(self, rows: list[tuple]) -> None:
        _, _, length, fp, _, _, _, slot, rolled, offered, windows, markers, prints, print_bytes, listless = zip(*rows)
        cut, own, numbers = self.cut, 1 << self.bit, self.numbers
        if isinstance(cut, Distinct):
            cut.add(fp, length, own)
        for f, n in zip(fp, length) if isinstance(cut, dict) else ():
            x = cut.get(f)
            if x is None:
                x = n << BITS | own
            elif x & own:
                continue
            else:
                x |= own
            cut[f] = numbers.setdefault(x, x)
        s = self.sums
        for name, column in (("n_bytes", length), ("bytes_rolled", rolled), ("window_tests", windows), ("marker_tests", markers), ("fp_tests", prints), ("fp_test_bytes", print_bytes), ("offered", offered), ("list_misses", listless)):
            s[name] += sum(column)
        s["chunks"] += len(rows)
        if not any(offered):
            return
        for at, n, w, b in zip(slot, offered, windows, print_bytes):
            if at >= 0:
                s["jumps"] += 1
                if at < len(self.hits):
                    self.hits[at] += 1
            elif n:
                s["fallbacks"] += 1
                s["wasted_window_tests"] += w
                s["wasted_fp_bytes"] += b
            for j in range(min(at + 1 if at >= 0 else n, len(self.tries))):
                self.tries[j] += 1


def meant(method: str, params: ChunkParams, hints: HintParams) -> tuple[str, ChunkParams, HintParams]:
    """(``regular``, ``fixed`` or the acceptance test, parameters, hints) of a method by its name."""
    name, _, least = method.partition("@")
    accept, _, k = name.partition("/")
    return accept, replace(params, min_size=int(least)) if least else params, replace(hints, k=int(k)) if k else hints


def summarise(feeds: Feed | list[Feed], methods: tuple[str, ...], params: ChunkParams, hints: HintParams, slots: int = 4, timed: bool = False) -> tuple[DataFrame, DataFrame]:
    """(costs, stored). costs: a cost record (with method and seconds) of each method on each dataset; stored: (dataset, method, stored_bytes, unique_chunks).

    methods: ``regular``, ``fixed``, or acceptance tests, which may name a length of lists (``RWT/4``); each may name a least chunk size (``RWT@64``). timed: seconds are those of a file's chunking less those of the SHA-1 of its chunks, which every method needs.
    """
    run_bytes = run_size(params, RUN_CHUNKS)
    feeds = feeds if isinstance(feeds, list) else [feeds]
    means = {m: meant(m, params, hints) for m in methods}
    quick = not timed and fits([m.partition("@")[0] for m in methods], hints)
    # methods of one least size, which go through versions together
    sizes = {p.min_size: p for _, p, _ in means.values()}
    # datasets that one row of a chunk tells of
    together = MASK_BITS // len(methods)

    def chunked(bit: int, method: str, files: Iterable, cut: dict[bytes, int] | Distinct) -> Iterator[Tally | None]:
        """None after each block of chunks, and the tally at the end. Of chunks for ``Distinct`` the method's first ones are told of, as a run of any size may be sent in parts."""
        accept, p, own = means[method]
        once = isinstance(cut, Distinct)
        t, pool = Tally(slots, None if once else cut, bit), Pool(own.max_entries, own.k)
        learns = own.learn and accept not in ("regular", "fixed")
        seen = None if learns or not once else Pool(own.max_entries, 1)
        for content in files:
            if timed and not isinstance(content, (bytes, memoryview)):
                content = b"".join(content)
            if accept == "regular":
                rows = cdc_rows(content, p, show=bytes)
            elif accept == "fixed":
                rows = fixed_rows(content, p.avg_size, show=bytes)
            else:
                rows = leap_rows(content, pool, p, own, accept, show=bytes)
            if timed:
                began = time.perf_counter()
                rows = list(rows)
                took = time.perf_counter() - began
                again = time.perf_counter()
                for r in rows:
                    hashlib.sha1(content[r[1] : r[1] + r[2]]).hexdigest()
                t.seconds += max(0.0, took - (time.perf_counter() - again))
                rows = iter(rows)
            while block := list(islice(rows, TALLY)):
                t.add(block)
                if seen is not None:
                    for r in block:
                        seen.see(r[3])
                fresh = (pool if seen is None else seen).taken()
                if once and fresh:
                    some = [r for r in block if r[3] in fresh]
                    cut.add([r[3] for r in some], [r[2] for r in some], 1 << bit)
                yield None
        yield t

    def grown(bit: int, method: str, view: memoryview, runs: list[list[int]], cut: Distinct) -> Iterator[Tally]:
        """Of each run, whose files are beginnings of ``view``. First files learn from none before them, so that they are one file up to where the shorter one ends: it is chunked once for all."""
        accept, p, own = means[method]
        so_far, pool, place = Tally(slots, cut, bit), {}, Place()

        def add(t: Tally, content: memoryview, pool: dict | Overlay, place: Place | None = None, limit: int | None = None) -> None:
            if accept == "regular":
                rows = cdc_rows(content, p, bytes, place, limit)
            elif accept == "fixed":
                rows = fixed_rows(content, p.avg_size, show=bytes)
            else:
                rows = leap_rows(content, pool, p, own, accept, bytes, place, limit)
            while block := list(islice(rows, TALLY)):
                t.add(block)

        for ends in runs:
            if accept == "fixed":
                t, later, its = Tally(slots, cut, bit), ends, pool
            else:
                # a chunk that starts so far from a file's end can not tell that it ends
                add(so_far, view, pool, place, max(place.start, ends[0] - p.max_size + 1))
                t, later, its = so_far.copy(), ends[1:], Overlay(pool) if len(pool) + p.max_size < own.max_entries else dict(pool)
                add(t, view[: ends[0]], its, place.copy(), ends[0])
                if later and isinstance(its, Overlay):
                    its = pool | its.own
            for n in later:
                add(t, view[:n], its)
            yield t

    def run(batches: Iterator[pa.RecordBatch], runs: Callable, names: tuple[str, ...], label: str, which: range) -> Iterator[pa.RecordBatch]:
        # runs may be short and many, so that their rows go out together
        costs: list[tuple] = []
        held: dict[str | None, Distinct] = {}
        base, chunks, begun = None, None, []
        place = {n: k for k, n in enumerate(names)}
        width = together * len(methods)

        def of(dataset: str | None) -> Distinct:
            return held.setdefault(dataset, Distinct())

        def told(rows: Iterable[tuple[bytes, int, int]], dataset: str | None) -> None:
            """Rows of (fp, length, mask); in a feed of named datasets, a mask has the methods of each in turn."""
            while block := list(islice(rows, TALLY)):
                fps, lengths, masks = zip(*block)
                if not names:
                    of(dataset).add(fps, lengths, list(masks))
                for k in range(-(-len(names) // together)):
                    own = [x >> k * width & (1 << width) - 1 for x in masks]
                    some = [j for j, x in enumerate(own) if x]
                    if some:
                        of(f"{label}{k}").add([fps[j] for j in some], [lengths[j] for j in some], [own[j] for j in some])

        def full() -> bool:
            return sum(map(len, held.values())) >= HELD

        def sent() -> Iterator[pa.RecordBatch]:
            """All that is held, which then is held no more."""
            rows = []
            for dataset, own in held.items():
                for bucket, data in own.packed(buckets):
                    rows.append((bucket, dataset, data))
                    if len(rows) == BATCH:
                        yield batch(*zip(*rows), {})
                        rows = []
            if rows:
                yield batch(*zip(*rows), {})

        part, so_far = TaskContext.get().partitionId(), 0

        def records() -> pa.RecordBatch:
            nonlocal so_far
            by, method, sums, hits, tries, seconds = zip(*costs)
            costs.clear()
            to = [(part + so_far + k) % buckets for k in range(len(by))]
            so_far += len(by)
            return batch(to, by, [None] * len(by), {"method": method, "record": [[*[x[c] for c in SUMMED], *h, *t] for x, h, t in zip(sums, hits, tries)], "seconds": seconds})

        for dataset, files in runs(batches, run_bytes):
            shift = place.get(dataset, 0) * len(methods)
            if files.grown is not None and len(files.grown[1]) > 1 and not timed and not names and max(map(max, files.grown[1])) > TOGETHER:
                view, ends, k = files.grown
                for bit, method in enumerate(methods if k == 0 else ()):
                    for t in grown(bit, method, view, ends, of(dataset)):
                        costs.append((dataset, method, t.sums, t.hits, t.tries, t.seconds))
                        if full():
                            yield from sent()
                del files, view
                continue
            made = list(files()) if quick and files.kept is not None else None
            if made is not None and max(map(len, made), default=0) <= TOGETHER and sum(map(len, made)) // min(sizes) < hints.max_entries:
                if files.base is None or files.base is not base:
                    if chunks:
                        told(chunks.rows(), last)
                    base, chunks, begun, last = files.base, Chunks(max(map(len, made), default=0) > SHORT), {n: [] for n in sizes}, dataset
                found = []
                for n, p in sizes.items():
                    bits = {m: 1 << shift + k for k, m in enumerate(methods) if means[m][1].min_size == n}
                    tracks = chunk_versions(zip(made, files.kept), {m.partition("@")[0]: x for m, x in bits.items()}, chunks, p, hints, None if base is None else begun[n], found)
                    costs += [(dataset, m, *t.record(slots), 0.0) for m, t in zip(bits, tracks)]
                del files, made, found
            elif not names:
                del made
                for bit in which:
                    for t in chunked(bit, methods[bit], files(), of(dataset)):
                        if t is not None:
                            costs.append((dataset, methods[bit], t.sums, t.hits, t.tries, t.seconds))
                        if full():
                            yield from sent()
                del files
            else:
                del made
                for k in range(0, len(methods), BITS):
                    cut: dict[bytes, int] = {}
                    for bit, method in enumerate(methods[k : k + BITS]):
                        *_, t = chunked(bit, method, files(), cut)
                        costs.append((dataset, method, t.sums, t.hits, t.tries, t.seconds))
                    told(((fp, x >> BITS, (x & (1 << BITS) - 1) << shift + k) for fp, x in cut.items()), dataset)
                # what a run is made of goes before the next run is made
                del files
            if full():
                yield from sent()
            if len(costs) >= TALLY:
                yield records()
        if chunks:
            told(chunks.rows(), last)
        yield from sent()
        if costs:
            yield records()

    def batch(bucket: list, dataset: list, chunks: list, costs: dict) -> pa.RecordBatch:
        n = len(dataset)
        types = {"method": pa.string(), "record": pa.list_(pa.int64()), "seconds": pa.float64()}
        given = [pa.array(costs[c], t) if c in costs else pa.nulls(n, t) for c, t in types.items()]
        return pa.RecordBatch.from_arrays([pa.array(bucket, pa.int32()), pa.array(dataset, pa.string()), pa.array(chunks, pa.binary()), *given], ["bucket", "dataset", "chunks", *types])

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Of each bucket and dataset, which come together, the chunks of each mask; cost records as they are."""
        now, parts = None, []
        kinds = (pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.int64()), pa.float64())
        names = [c.split()[0] for c in TOTALS.split(", ")]

        def rows() -> pa.RecordBatch:
            columns = list(zip(*totals(parts)))
            n = len(columns[0])
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip([[now[1]] * n, *columns, *[[None] * n] * 3], kinds)], names)

        for b in batches:
            own = b.filter(b.column(3).is_valid())
            if own.num_rows:
                none = [pa.nulls(own.num_rows, pa.int64())] * 3
                yield pa.RecordBatch.from_arrays([own.column(1).cast(pa.string()), *none, own.column(3).cast(pa.string()), own.column(4).cast(kinds[5]), own.column(5)], names)
            packed = b.filter(b.column(2).is_valid())
            for key, data in zip(zip(packed.column(0).to_pylist(), packed.column(1).to_pylist()), packed.column(2)):
                if key != now and parts:
                    yield rows()
                    parts = []
                now = key
                parts.append(data.as_py())
        if parts:
            yield rows()

    labels = [f"\0{k}/" for k in range(len(feeds))]
    spark = feeds[0].rows.sparkSession
    # several ranges of digests to a task, so that tasks get about as many
    to = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    buckets = 4 * to
    every = range(len(methods))
    parts = [f.rows.mapInArrow(lambda batches, runs=f.runs, names=f.names, label=label, which=which: run(batches, runs, names, label, which), SCHEMA) for f, label in zip(feeds, labels) for which in ([every[k : k + 1] for k in every] if f.apart else [every])]
    # chunks and cost records go through one shuffle, and chunks are written nowhere else
    each = reduce(DataFrame.unionByName, parts).repartition(to, "bucket").sortWithinPartitions("bucket", "dataset").mapInArrow(counted, TOTALS)
    sums = [F.sum(F.get("record", F.lit(k))).alias(f"r{k}") for k in range(len(SUMMED) + 2 * slots)]
    # there are few masks, so that each is taken apart once
    d = cut_lineage(each.groupBy("dataset", "method", "methods").agg(F.sum("stored_bytes").alias("stored_bytes"), F.sum("unique_chunks").alias("unique_chunks"), *sums, F.sum("seconds").alias("seconds")))
    lists = [F.array(*[f"r{len(SUMMED) + at + k}" for k in range(slots)]).alias(c) for c, at in (("hits", 0), ("tries", slots))]
    costs = d.where("method IS NOT NULL").select("dataset", "method", *[F.col(f"r{k}").alias(c) for k, c in enumerate(SUMMED)], *lists, "seconds")
    masks = d.where("method IS NULL").select("dataset", "methods", "stored_bytes", "unique_chunks")
    bits = masks.select("*", F.explode(F.filter(F.sequence(F.lit(0), F.lit(MASK_BITS - 1)), lambda b: F.call_function("getbit", F.col("methods"), b) == 1)).alias("bit"))
    dataset, method = F.col("dataset"), F.element_at(F.array(*map(F.lit, methods)), F.col("bit") % len(methods) + 1)
    named = {f"{label}{k}": f.names[k * together : (k + 1) * together] for f, label in zip(feeds, labels) for k in range(-(-len(f.names) // together))}
    if named:
        own = F.create_map(*[x for n, v in named.items() for x in (F.lit(n), F.array(*map(F.lit, v)))])
        dataset = F.coalesce(F.try_element_at(F.try_element_at(own, dataset), F.floor(F.col("bit") / len(methods)).cast("int") + 1), dataset)
    stored = bits.groupBy(dataset.alias("dataset"), method.alias("method")).agg(F.sum("stored_bytes").alias("stored_bytes"), F.sum("unique_chunks").alias("unique_chunks"))
    return costs, stored


def regular_chunks(feeds: list[Feed], params: ChunkParams) -> DataFrame:
    """(keys, seq, fp, length) of regular chunking, for feeds; fp is binary. Rows go out as a file is cut, so that no file's chunks are held."""

    def run(batches: Iterator[pa.RecordBatch], runs: Callable) -> Iterator[pa.RecordBatch]:
        def batch(some: list[tuple]) -> pa.RecordBatch:
            kinds = (pa.string(), pa.string(), pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.int32())
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*some), kinds)], [*KEYS, "seq", "fp", "length"])

        some: list[tuple] = []
        # no method keeps hints here, so that runs may be cut anywhere
        for dataset, files in runs(batches, run_size(params, REGULAR_CHUNKS)):
            for (generation, file_id), content in zip(files.keys, files()):
                for seq, _, length, fp, *_ in cdc_rows(content, params, show=bytes):
                    some.append((dataset, files.lineage, generation, file_id, seq, fp, length))
                    if len(some) >= TALLY:
                        yield batch(some)
                        some = []
            del files
        if some:
            yield batch(some)

    schema = "dataset string, lineage string, generation int, file_id bigint, seq int, fp binary, length int"
    return reduce(DataFrame.unionByName, [f.rows.mapInArrow(lambda batches, runs=f.runs: run(batches, runs), schema) for f in feeds])


def feed_of(files: DataFrame, params: ChunkParams, run_chunks: int | None = None) -> Feed:
    """Any relation of files: rows are sorted by lineage, and the files of a run are spooled."""
    return line_feed(files, [], params, run_chunks)


def line_feed(lines: DataFrame, order: list[str], params: ChunkParams, run_chunks: int | None = None) -> Feed:
    """Files that are given by their lines: rows of one file are joined by line feeds, in the order of ``order`` and of the line.

    lines: the columns of files, and those of ``order``; without any, a row is a file, else a generation is one. Lines are moved and joined one by one, so that no row or group of rows is a file.
    """
    keys = ("dataset", "lineage", "_run", "_part")
    d = lines.select(*KEYS, *order, F.coalesce("content", F.lit(b"")).alias("content"))
    joined = F.sum(F.octet_length("content").cast("bigint") + 1) - 1 if order else None
    rows = with_runs(d, run_size(params, RUN_CHUNKS if run_chunks is None else run_chunks), joined).repartition(tasks(lines.sparkSession), *keys).sortWithinPartitions(*keys, "generation", "file_id", *order, *(["content"] if order else []))
    rows = rows.select(*keys, "generation", "file_id", "content")

    def runs(batches: Iterator[pa.RecordBatch], _: int | None) -> Iterator[Run]:
        now, spool, sizes, names = None, None, [], []

        def made() -> Run:
            view, ends = spool.view(), sizes
            return now[0], Files(lambda: pieces(view, ends), now[1], names)

        for batch in batches:
            for *key, generation, file_id, content in zip(*(batch.column(c).to_pylist() for c in range(7))):
                if key != now:
                    if now is not None:
                        yield made()
                    now, spool, sizes, names = key, Spool(), [], []
                if order and names and names[-1] == (generation, file_id):
                    content = b"\n" + content
                    sizes[-1] += len(content)
                else:
                    sizes.append(len(content))
                    names.append((generation, file_id))
                spool.add(content)
        if now is not None:
            yield made()

    return Feed(rows, runs)


def pieces(view: memoryview, sizes: list[int]) -> Iterator[memoryview]:
    at = 0
    for n in sizes:
        yield view[at : at + n]
        at += n


def growing_runs(dataset: str, view: memoryview, ends: list[int], run_bytes: int | None, lineage: str | None = None, first: int = 0) -> Iterator[Run]:
    """Runs of a lineage whose files are the first bytes of ``view``, each up to one of ``ends``: cut as ``leap.with_runs`` cuts. Generations count from ``first``."""
    cut = cut_runs(ends, run_bytes)
    runs = [[ends[k] for k in at] for at in cut]
    for place, at in enumerate(cut):
        kept = [[], *[[(0, 0, ends[k])] for k in at[:-1]]]
        yield dataset, Files(lambda at=at: (view[: ends[k]] for k in at), lineage, [(first + k, 0) for k in at], kept, grown=(view, runs, place))


def cut_runs(sizes: list[int], run_bytes: int | None) -> list[list[int]]:
    """Places of the files of each run of a lineage."""
    if run_bytes is None:
        return [list(range(len(sizes)))] if sizes else []
    groups: dict[tuple[int, int], list[int]] = {}
    before = 0
    for k, n in enumerate(sizes):
        # a file larger than a run stands alone
        groups.setdefault((before // run_bytes, k + 1 if n > run_bytes else 0), []).append(k)
        before += n
    return list(groups.values())
