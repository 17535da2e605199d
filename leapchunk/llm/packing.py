"""Operator 4: best-fit packing, certified by lower bounds, with repacking between partitions.

Documents become pieces of at most ``capacity`` tokens; only longer documents are cut. Every
partition packs its pieces by best-fit decreasing, and lower bounds from dual feasible functions tell whether fewer bins could do. A partition whose
number of bins equals its bound is certified and done, but for bins that are far from full; one with a gap keeps its full bins
and gives up all others. What was given up is dealt anew over fewer partitions and packed again. Rounds go on until one partition
holds all that is open, or the open pieces as a whole meet their bound, or a round closes less than half of their gap.

Nulls and empty texts give one piece with the end id alone. Repeated rows are packed each for itself.
An empty table gives no pieces. Columns beside the two named are not read.
"""

from __future__ import annotations

import gc
import re
import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ENTRY_BYTES, Scratch, places_of_none

#: Pieces of a partition in each round.
PER_PARTITION = 4_000
#: Bins with at least this share filled have no gap.
FULL_ENOUGH = 0.999
#: The same in a partition whose number of bins is certified.
CERTIFIED_ENOUGH = 0.97
#: Words of more characters are not kept in the cache.
LONGEST = 64
#: Latin letters, then ASCII marks but for "<" (which begins special strings): one piece each, whatever stands around.
FORM = re.compile(r"([A-Za-z\xc0-\xd6\xd8-\xf6\xf8-\xff]+)([!-/:;=-@\[-`{-~]*)").fullmatch


class ChunkTokenizer:
    """The library's ids as little-endian bytes; each distinct run of non-space bytes is encoded once a cache's life.

    For BPE tokenizers that drop ASCII white space, never reach over it, and mark the last token of each of
    their pieces by a word end. Latin letters are encoded many words at a time, as one text: the ends
    tell where each word's ids stop. Other words are encoded one by one.
    """

    def __init__(self, path: str, cache_bytes: int = 320_000_000, word_end: str = "</w>"):
        from tokenizers import Tokenizer

        self.tok, self.cache, self.stems = Tokenizer.from_file(path), {}, {}
        self.cache_bytes, self.held = cache_bytes, 0
        one = lambda x: self.tok.encode(x, add_special_tokens=False).ids
        if one("a \n b") != one("a") + one("b"):
            raise ValueError("this tokenizer keeps white space; encode whole texts instead")
        vocabulary = self.tok.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for v, i in vocabulary.items() if v.endswith(word_end)]] = True

    def _encode_alone(self, words: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.tok.encode_batch_fast(words, add_special_tokens=False)]

    def encode_words(self, words: list[str], together: int = 200) -> list[bytes]:
        """Ids of each word. A Latin word is its letters in lower case and a run of marks; either is coded once."""
        forms = list(map(FORM, words))
        odd = [w for w, m in zip(words, forms) if m is None]
        alone = iter(self._encode_alone(odd))
        pairs = [(m[1].lower(), m[2]) if m else None for m in forms]
        known = self.stems
        new = [*{s for p in pairs if p for s in p if s not in known and s}]
        self._encode_stems(new, together)
        self.held += sum(map(len, new)) + ENTRY_BYTES * len(new)
        known[""] = b""
        return [next(alone) if p is None else known[p[0]] + known[p[1]] for p in pairs]

    def _encode_stems(self, stems: list[str], together: int) -> None:
        groups = [stems[i : i + together] for i in range(0, len(stems), together)]
        for group, e in zip(groups, self.tok.encode_batch_fast([" ".join(g) for g in groups], add_special_tokens=False)):
            ids = np.array(e.ids, "<u4")
            last = np.flatnonzero(self.ends[ids])
            if len(group) != len(last):
                self.stems.update(zip(group, self._encode_alone(group)))
                continue
            raw, start = ids.tobytes(), 0
            for w, stop in zip(group, ((last + 1) * 4).tolist()):
                self.stems[w], start = raw[start:stop], stop

    def encode_batch(self, texts: list[str]) -> list[bytes]:
        # nothing here makes cycles, and searching the large caches for them takes a tenth of the time
        collecting = gc.isenabled()
        gc.disable()
        try:
            return self._encode_batch(texts)
        finally:
            if collecting:
                gc.enable()

    def _encode_batch(self, texts: list[str], step: int = 512) -> list[bytes]:
        out = []
        for s in range(0, len(texts), step):
            split = [t.encode().split() for t in texts[s : s + step]]
            if self.held > self.cache_bytes:
                self.cache.clear()
                self.stems.clear()
                self.held = 0
            cache = self.cache
            got = [list(map(cache.get, ws)) for ws in split]
            gaps = [places_of_none(ids) for ids in got]
            new = list({ws[k] for ws, at in zip(split, gaps) for k in at})
            short = dict(zip(new, self.encode_words([w.decode() for w in new])))
            for ws, ids, at in zip(split, got, gaps):
                for k in at:
                    ids[k] = short[ws[k]]
                out.append(b"".join(ids))
            for w in [w for w in short if len(w) > LONGEST]:
                del short[w]
            cache.update(short)
            self.held += sum(map(len, short)) + ENTRY_BYTES * len(short)
        return out


@cache
def tokenizer(path: str, cache_bytes: int = 320_000_000) -> ChunkTokenizer:
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return ChunkTokenizer(path, cache_bytes)


def pieces_of(docs: DataFrame, path: str, capacity: int = 4096, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, cache_bytes: int = 320_000_000) -> DataFrame:
    """(id, piece, start, length, ids_crc32[, ids]) of every document, end id included; a narrow stage."""
    schema = f"{id_col} {dict(docs.dtypes)[id_col]}, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t, end, step = tokenizer(path, cache_bytes), np.array([end_id], "<u4").tobytes(), 4 * capacity
        for batch in batches:
            rows: list[tuple] = []
            for key, ids in zip(batch.column(0).to_pylist(), t.encode_batch([x or "" for x in batch.column(1).to_pylist()])):
                ids += end
                for k, s in enumerate(range(0, len(ids), step)):
                    part = ids[s : s + step]
                    rows.append((key, k, s // 4, len(part) // 4, zlib.crc32(part), *([np.frombuffer(part, "<u4").tolist()] * with_ids)))
            kinds = [batch.schema.field(0).type, pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]
            cols = list(zip(*rows)) or [()] * (5 + with_ids)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], [id_col, "piece", "start", "length", "ids_crc32", *(["ids"] * with_ids)])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def best_fit_decreasing(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Bin and offset of each piece, and the number of bins.

    The room left in open bins is a bit set in one integer, so that the tightest bin that
    fits is a shift and the lowest bit away.
    """
    order = np.argsort(-lengths, kind="stable")
    bins, offsets = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    rooms: list[list[int]] = [[] for _ in range(capacity + 1)]
    open_rooms, n = 0, 0
    for k in order.tolist():
        size = int(lengths[k])
        fit = open_rooms >> size
        if fit:
            room = size + (fit & -fit).bit_length() - 1
            b = rooms[room].pop()
            if not rooms[room]:
                open_rooms &= ~(1 << room)
        else:
            b, room, n = n, capacity, n + 1
        bins[k], offsets[k] = b, capacity - room
        if left := room - size:
            rooms[left].append(b)
            open_rooms |= 1 << left
    return bins, offsets, n


def lower_bound(lengths: np.ndarray, capacity: int, most_k: int = 20) -> int:
    """Least number of bins that any packing needs, by three families of dual feasible functions.

    The sum of sizes; rounding down to multiples of 1/k after stretching by k+1; and, for each
    threshold, counting sizes above capacity minus threshold as whole bins and dropping sizes below it.
    """
    return bound_of_counts(np.bincount(lengths, minlength=capacity + 1), capacity, most_k)


def bound_of_counts(count: np.ndarray, capacity: int, most_k: int = 20) -> int:
    """The same from the number of pieces of each length."""
    count, size = count.astype(np.int64), np.arange(capacity + 1)
    if not count.any():
        return 0
    best = -(-int(count @ size) // capacity)
    for k in range(1, most_k + 1):
        scaled = (k + 1) * size
        # value times k * capacity, so that all stays whole
        value = np.where(scaled % capacity == 0, k * size, scaled // capacity * capacity)
        best = max(best, -(-int(count @ value) // (k * capacity)))
    tail, weight = np.cumsum(count[::-1])[::-1], np.cumsum(count * size)
    for eps in np.flatnonzero(count[: capacity // 2 + 1]):
        whole = tail[capacity - eps + 1] if eps else 0
        middle = weight[capacity - eps] - (weight[eps - 1] if eps else 0)
        best = max(best, int(whole) + -(-int(middle) // capacity))
    return best


def _fitter(k: int, last: bool, capacity: int):
    """What packs one partition in round k and says which of its bins are closed."""

    def fit(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        lengths = rows["length"].to_numpy()
        bins, offsets, used = best_fit_decreasing(lengths, capacity)
        fill, bound = np.bincount(bins, weights=lengths), lower_bound(lengths, capacity)
        closed = fill >= (CERTIFIED_ENOUGH if used == bound else FULL_ENOUGH) * capacity
        rows = rows.drop(columns="_part")
        rows["sequence_id"] = (k << 57) + (int(key[0]) << 24) + bins
        rows["offset"], rows["round"], rows["bins"], rows["bound"] = offsets, k, used, bound
        rows["closed"] = last | closed[bins]
        return rows

    return fit


def _open_state(pieces: DataFrame, capacity: int) -> tuple[int, int]:
    """(number of pieces, lower bound of their bins): from a count for each length, of which there are ``capacity`` at most."""
    count = np.zeros(capacity + 1, np.int64)
    for r in pieces.groupBy("length").count().collect():
        count[r["length"]] = r["count"]
    return int(count.sum()), bound_of_counts(count, capacity)


def pack(pieces: DataFrame, capacity: int = 4096, per_partition: int = PER_PARTITION) -> DataFrame:
    """Adds sequence_id and offset to pieces, which need a ``length`` of 1 to ``capacity``.

    Also adds ``round`` (the exchange after which the piece's bin was closed), ``bins`` and ``bound``
    (of its partition then), so that each bin count can be audited.
    """
    scratch, names = Scratch(pieces.sparkSession, "packing"), pieces.columns
    schema = pieces.schema.simpleString()[7:-1] + ", sequence_id bigint, offset bigint, round int, bins bigint, bound bigint, closed boolean"
    todo, done = scratch.keep(pieces), None
    n, bound = _open_state(todo, capacity)
    gap, before, k = None, None, 0
    while True:
        parts = max(1, -(-n // per_partition))
        # rows are numbered by their place in the written table: no column, however often a value repeats, decides where they go
        number = F.monotonically_increasing_id()
        dealt = todo.select(*names, number.alias("_at")).select(*names, F.pmod(F.xxhash64("_at", F.lit(k)), F.lit(parts)).alias("_part"))
        packed = scratch.keep(dealt.groupBy("_part").applyInPandas(_fitter(k, parts == 1, capacity), schema))
        used = packed.agg(F.count_distinct("sequence_id")).first()[0]
        was, gap = gap, used - bound
        if before is not None and gap > was:
            # the exchange did not help: what it dealt anew stays as it was before
            return done.unionByName(before.drop("closed"))
        closed = packed.where("closed").drop("closed")
        left = packed.where("not closed")
        if parts == 1 or gap <= 0 or (was is not None and gap > 0.5 * was):
            rest = packed.drop("closed")
            return rest if done is None else done.unionByName(rest)
        done = closed if done is None else done.unionByName(closed)
        todo, before, k = scratch.keep(left.select(*names)), left, k + 1
        n, bound = _open_state(todo, capacity)
        if not n:
            return done
        gap = left.agg(F.count_distinct("sequence_id")).first()[0] - bound


def bin_report(packed: DataFrame, capacity: int = 4096) -> DataFrame:
    """One row: bins used, tokens, the bound from the sum of sizes, and the share of room left empty."""
    bins = packed.groupBy("sequence_id").agg(F.sum("length").alias("fill"))
    return bins.agg(F.count("*").alias("bins"), F.sum("fill").alias("tokens"), F.ceil(F.sum("fill") / capacity).alias("bound"), (1 - F.sum("fill") / (F.count("*") * capacity)).alias("waste"))
