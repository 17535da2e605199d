"""Operator 8: removal of repeated passages with suffix automata of reference shards.

A passage is repeated if a window of ``window`` words in it also starts anywhere else. Every window holds
``window - gram + 1`` grams of ``gram`` words; the one with the least hash (the leftmost of equals) is the window's
anchor. Equal windows have equal anchors, so only windows whose anchor occurs twice can repeat. Consecutive windows with one
anchor form a segment, of less than twice ``window`` words.

1. A narrow pass emits the anchor hashes, about one for each ``(window - gram) / 2`` words; those that occur
   twice are kept and sent to their documents.
2. A second pass emits the segments of repeated anchors. Equal segments are summed to one row with a count first.
   Segments of one anchor form a reference: if all its segments were met twice they need no further
   look; else they go, by anchor, to a shard.
3. A shard's references are built into a suffix automaton over words, with the number of places of each state. The
   segments are streamed through it for matching statistics: where the longest match is ``window`` words or
   more, the state of the last ``window`` words tells how often they occur.
4. Each document gets its repeated windows and drops the words they cover: maximal spans of at least ``window`` words.

The reference is the corpus itself, which grows, so an automaton goes only to the task that holds its anchors and is not
broadcast to all. An automaton of an anchor with more than ``MOST_SEGMENTS`` distinct segments (the edges of a very common
passage) would be large: its task counts the digests of the windows in an array instead. An anchor whose distinct segments may
hold more than ``MOST_IN_TASK`` words would overfill the task: its windows are dealt out by their text and counted by
aggregation. All three give the same answer. Which windows of a segment repeat is a bit mask of any length, null where all do.

Null and empty texts have no words. Texts shorter than the window lose nothing. Repeated rows are repeated
passages, also of one id. Whole texts are read. Only id and text are read; ``strip_repeats`` returns all columns.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Memo, Scratch

WINDOW = 35
GRAM = 8
MOST_SEGMENTS = 500
#: Words of one anchor's distinct segments that one task takes.
MOST_IN_TASK = 2_000_000
#: Words of references in one automaton.
SHARD_WORDS = 20_000


class Anchors:
    """Words and window anchors of texts."""

    def __init__(self, window: int = WINDOW, gram: int = GRAM):
        self.window, self.gram = window, min(gram, max(1, window // 2))
        self.word_hash = Memo(lambda w: xxhash.xxh64_intdigest(w, 7))
        self.weights = [np.uint64(0x9E3779B97F4A7C15 * (2 * k + 3) & ((1 << 64) - 1) | 1) for k in range(self.gram)]

    def words(self, text: str | None) -> list[bytes]:
        return (text or "").encode().split()

    def segments(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(anchor hash, first window, number of windows) of each run of windows with one anchor."""
        n = len(words) - self.window + 1
        if n <= 0:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        w = np.fromiter(map(self.word_hash.__getitem__, words), np.uint64, len(words))
        m = len(words) - self.gram + 1
        g = np.zeros(m, np.uint64)
        for k, c in enumerate(self.weights):
            g += w[k : k + m] * c
        g ^= g >> np.uint64(29)
        g *= np.uint64(0xBF58476D1CE4E5B9)
        g ^= g >> np.uint64(32)
        inside = self.window - self.gram + 1
        at = np.arange(n) + np.lib.stride_tricks.sliding_window_view(g, inside).argmin(1)
        first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
        return g[at[first]].view(np.int64), first, np.diff(np.append(first, n))


class SuffixAutomaton:
    """Suffix automaton of several sequences of words, with the number of places at which each state's strings end."""

    def __init__(self):
        self.next: list[dict] = [{}]
        self.link, self.length, self.places = [-1], [0], [0]

    def add(self, words: list, times: int = 1) -> None:
        last = 0
        for w in words:
            last = self._extend(last, w)
            self.places[last] += times

    def _clone(self, p: int, q: int, w) -> int:
        c = len(self.next)
        self.next.append(self.next[q].copy())
        self.link.append(self.link[q])
        self.length.append(self.length[p] + 1)
        self.places.append(0)
        self.link[q] = c
        while p >= 0 and self.next[p].get(w) == q:
            self.next[p][w] = c
            p = self.link[p]
        return c

    def _extend(self, last: int, w) -> int:
        q = self.next[last].get(w)
        if q is not None:
            return q if self.length[q] == self.length[last] + 1 else self._clone(last, q, w)
        cur = len(self.next)
        self.next.append({})
        self.link.append(0)
        self.length.append(self.length[last] + 1)
        self.places.append(0)
        p = last
        while p >= 0 and w not in self.next[p]:
            self.next[p][w] = cur
            p = self.link[p]
        if p >= 0:
            q = self.next[p][w]
            self.link[cur] = q if self.length[q] == self.length[p] + 1 else self._clone(p, q, w)
        return cur

    def finish(self) -> None:
        """Adds each state's places to its suffixes'."""
        for s in sorted(range(1, len(self.next)), key=self.length.__getitem__, reverse=True):
            if self.link[s] > 0:
                self.places[self.link[s]] += self.places[s]

    def repeated(self, words: list, window: int) -> list[int]:
        """First words of the windows of ``words`` that occur at two places or more."""
        state = matched = 0
        out = []
        for k, w in enumerate(words):
            while state and w not in self.next[state]:
                state = self.link[state]
                matched = self.length[state]
            if w in self.next[state]:
                state, matched = self.next[state][w], matched + 1
            # the state whose strings include the last ``window`` words
            while state and self.length[self.link[state]] >= window:
                state = self.link[state]
                matched = self.length[state]
            if matched >= window and self.places[state] > 1:
                out.append(k - window + 1)
        return out


def mask_of(starts: list[int]) -> bytes:
    """Bit k, lowest first, tells of window k; none set is empty."""
    bits = 0
    for s in starts:
        bits |= 1 << s
    return bits.to_bytes((bits.bit_length() + 7) // 8, "little")


def counted_windows(segments: list[tuple], window: int) -> list[bytes]:
    """Masks as the automaton gives them, by counting 64-bit digests of windows; for many segments of one anchor."""
    digests = [[xxhash.xxh3_64_intdigest(b" ".join(body[s : s + window])) for s in range(len(body) - window + 1)] for _, _, _, body in segments]
    size = [len(d) for d in digests]
    flat = np.array([x for d in digests for x in d], np.uint64)
    _, which = np.unique(flat, return_inverse=True)
    times = np.bincount(which, weights=np.repeat([x[2] for x in segments], size))
    often, ends = (times[which] > 1).tolist(), np.cumsum(size).tolist()
    return [mask_of([s for s, o in enumerate(often[e - k : e]) if o]) for e, k in zip(ends, size)]


def repeated_windows(docs: DataFrame, scratch: Scratch, window: int = WINDOW, gram: int = GRAM, most_segments: int = MOST_SEGMENTS, most_in_task: int = MOST_IN_TASK) -> DataFrame:
    """(row, starts, masks): of each row that holds repeated windows, segments' first windows and bit masks of those repeated.

    docs: (row, text), with a row number that is the same in every pass.
    """

    def anchors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = Anchors(window, gram)
        for batch in batches:
            rows, hashes, times = [], [], []
            for row, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                h, n = np.unique(a.segments(a.words(text))[0], return_counts=True)
                hashes.append(h)
                rows.append(np.full(len(h), row, np.int64))
                times.append(n)
            cols = [np.concatenate([np.zeros(0, np.int64), *c]) for c in (rows, hashes, times)]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["row", "anchor", "n"])

    met = scratch.keep(docs.mapInArrow(anchors, "row bigint, anchor bigint, n bigint"))
    # kept as a table, so that the join can split a partition with a very frequent anchor
    twice = scratch.keep(met.groupBy("anchor").agg(F.sum("n").alias("n")).where("n > 1").select("anchor"))
    wanted = met.join(twice, "anchor").groupBy("row").agg(F.collect_set("anchor").alias("anchors"))
    # collect_set is bounded by the row's own text

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = Anchors(window, gram)
        for batch in batches:
            out: tuple[list, list, list, list, list] = ([], [], [], [], [])
            for row, text, wanted_here in zip(*(batch.column(k).to_pylist() for k in range(3))):
                words, inside = a.words(text), set(wanted_here)
                for h, s, n in zip(*(x.tolist() for x in a.segments(words))):
                    if h in inside:
                        body = b" ".join(words[s : s + n + window - 1])
                        for col, v in zip(out, (row, s, h, hashlib.md5(body).digest(), body)):
                            col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()))], ["row", "start", "anchor", "digest", "body"])

    places = scratch.keep(docs.join(wanted, "row").select("row", "text", "anchors").mapInArrow(cut, "row bigint, start bigint, anchor bigint, digest binary, body binary"))
    scratch.drop(met)
    scratch.drop(twice)
    kept = scratch.keep(places.groupBy("anchor", "digest").agg(F.count("*").alias("n"), F.any_value("body").alias("body")))
    sizes = kept.groupBy("anchor").agg(F.count("*").alias("distinct"), F.min("n").alias("least"))
    segments = kept.join(sizes, "anchor")
    # all segments of the anchor were met twice or more as a whole: every window repeats
    plain = segments.where("least > 1").select("anchor", "digest", F.lit(None).cast("binary").alias("mask"))
    looked = segments.where("least = 1")

    def match(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        words = 0

        def flush() -> pa.RecordBatch:
            if len(held) > most_segments and held[0][0] == held[-1][0]:
                masks = counted_windows(held, window)
            else:
                automaton = SuffixAutomaton()
                for _, _, n, body in held:
                    automaton.add(body, n)
                automaton.finish()
                masks = [None if n > 1 else mask_of(automaton.repeated(body, window)) for _, _, n, body in held]
            return pa.RecordBatch.from_arrays([pa.array([x[0] for x in held], pa.int64()), pa.array([x[1] for x in held], pa.binary()), pa.array(masks, pa.binary())], ["anchor", "digest", "mask"])

        for batch in batches:
            for anchor, digest, n, body, large in zip(*(batch.column(k).to_pylist() for k in range(5))):
                # rows come sorted by size and anchor; an automaton holds whole anchors, a large anchor stands alone
                if held and held[-1][0] != anchor and (words >= SHARD_WORDS or large > most_segments):
                    yield flush()
                    held, words = [], 0
                held.append((anchor, digest, n, body.split()))
                words += len(held[-1][3])
        if held:
            yield flush()

    most = most_in_task // (2 * window)
    few = looked.where(F.col("distinct") <= most).select("anchor", "digest", "n", "body", "distinct")
    few = few.repartition("anchor").sortWithinPartitions("distinct", "anchor")
    by_automaton = few.mapInArrow(match, "anchor bigint, digest binary, mask binary")

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: tuple[list, list, list, list, list] = ([], [], [], [], [])
            for anchor, digest, n, body in zip(*(batch.column(k).to_pylist() for k in range(4))):
                words = body.split()
                for s in range(len(words) - window + 1):
                    for col, v in zip(out, (anchor, digest, n, s, hashlib.md5(b" ".join(words[s : s + window])).digest())):
                        col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, (pa.int64(), pa.binary(), pa.int64(), pa.int32(), pa.binary()))], ["anchor", "digest", "n", "s", "content"])

    many = looked.where(F.col("distinct") > most).select("anchor", "digest", "n", "body").mapInArrow(windows, "anchor bigint, digest binary, n bigint, s int, content binary")
    often = many.groupBy("content").agg(F.sum("n").alias("times")).where("times > 1")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(map(mask_of, batch.column(2).to_pylist()), pa.binary())], ["anchor", "digest", "mask"])

    # a segment has fewer windows than ``window``
    by_content = many.join(often, "content").groupBy("anchor", "digest").agg(F.collect_set("s").alias("starts")).mapInArrow(pack, "anchor bigint, digest binary, mask binary")
    masks = scratch.keep(plain.unionByName(by_automaton).unionByName(by_content).where("mask IS NULL OR octet_length(mask) > 0"))
    scratch.drop(kept)
    found = places.select("row", "start", "anchor", "digest").join(masks, ["anchor", "digest"])
    return found.groupBy("row").agg(F.collect_list(F.struct("start", "mask")).alias("marks"))


def covered(n_words: int, marks: list[tuple[int, bytes | None]], anchors: Anchors, words: list[bytes]) -> np.ndarray:
    """Which words repeated windows cover. marks: (first window of a segment, mask)."""
    n = max(0, n_words - anchors.window + 1)
    if not marks or not n:
        return np.zeros(n_words, bool)
    _, first, runs = anchors.segments(words)
    length = dict(zip(first.tolist(), runs.tolist()))
    steps = np.zeros(n_words + 1, np.int64)
    for start, mask in marks:
        if mask is None:
            # consecutive windows cover one span
            steps[start] += 1
            steps[start + length.get(start, 0) + anchors.window - 1] -= 1
            continue
        bits = int.from_bytes(mask, "little")
        for s in range(length.get(start, 0)):
            if bits >> s & 1:
                steps[start + s] += 1
                steps[start + s + anchors.window] -= 1
    return np.cumsum(steps[:-1]) > 0


WORD = re.compile(rb"[^\x20\x09-\x0D]+")


def _numbered(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows of one id are told apart by their text, so that every pass names a row alike."""
    return docs.select(F.xxhash64(id_col, text_col).alias("row"), F.col(text_col).alias("text"))


def _apply(docs: DataFrame, window: int, gram: int, id_col: str, text_col: str, columns: list, finish, fields: list[tuple[str, str, pa.DataType]]) -> DataFrame:
    """Joins each document with its repeated windows; ``finish(text, words, covered)`` gives the added fields."""
    scratch = Scratch(docs.sparkSession, "substrings")
    marks = repeated_windows(_numbered(docs, id_col, text_col), scratch, window, gram)
    given = docs.select(F.xxhash64(id_col, text_col).alias("row"), F.struct(*columns).alias("given"), F.col(text_col).alias("text"))
    joined = given.join(marks, "row", "left").select("given", "text", "marks")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = Anchors(window, gram)
        for batch in batches:
            out: tuple[list, ...] = tuple([] for _ in fields)
            for text, found in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                words = a.words(text)
                gone = covered(len(words), [(m["start"], m["mask"]) for m in found or []], a, words)
                for col, v in zip(out, finish(text, words, gone)):
                    col.append(v)
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, k) for c, (_, _, k) in zip(out, fields)]], ["given", *[f[0] for f in fields]])

    schema = f"given {joined.schema['given'].dataType.simpleString()}, " + ", ".join(f"{n} {t}" for n, t, _ in fields)
    return joined.mapInArrow(run, schema)


def removal_digests(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_words, n_removed, kept_sha256) of every row."""

    def finish(text: str | None, words: list[bytes], gone: np.ndarray) -> tuple:
        kept = [w for w, g in zip(words, gone.tolist()) if not g]
        return len(words), len(words) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()

    fields = [("n_words", "bigint", pa.int64()), ("n_removed", "bigint", pa.int64()), ("kept_sha256", "string", pa.string())]
    return _apply(docs, window, gram, id_col, text_col, [F.col(id_col)], finish, fields).select(f"given.{id_col}", "n_words", "n_removed", "kept_sha256")


def strip_repeats(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, id_col: str = "doc_id", text_col: str = "text", chars_col: str = "n_chars") -> DataFrame:
    """``docs`` without the words that repeated windows cover, with the white space between other words as it was.

    Texts that lose nothing are returned unchanged. The column ``chars_col``, if there, is set to the new length.
    """

    def finish(text: str | None, words: list[bytes], gone: np.ndarray) -> tuple:
        if not gone.any():
            return (text,)
        raw, parts, upto, cut = text.encode(), [], 0, False
        for m, g in zip(WORD.finditer(raw), gone.tolist()):
            if not g:
                # after a removed span the white space before the next word stands for both sides'
                parts.append(raw[upto : m.end()] if not cut else (raw[upto : m.start()] if parts else b"") + m[0])
                upto, cut = m.end(), False
            else:
                upto, cut = m.end(), True
        return (b"".join(parts).decode(),)

    out = _apply(docs, window, gram, id_col, text_col, [F.col(c) for c in docs.columns], finish, [("stripped", "string", pa.string())])
    new = {text_col: F.col("stripped").alias(text_col), chars_col: F.when(F.col("stripped").eqNullSafe(F.col(f"given.{text_col}")), F.col(f"given.{chars_col}") if chars_col in docs.columns else F.lit(0)).otherwise(F.length("stripped")).alias(chars_col)}
    return out.select(*[new[c] if c in new else F.col(f"given.`{c}`").alias(c) for c in docs.columns])


ORACLE_SQL = rf"""
WITH w AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
n AS (SELECT row_number() OVER () AS r, * FROM w),
g AS (SELECT r, i, md5(array_to_string(ws[i : i + {WINDOW - 1}], ' ')) AS h FROM n, unnest(range(1, len(ws) - {WINDOW - 2})) AS t(i)),
d AS (SELECT r, i FROM g QUALIFY count(*) OVER (PARTITION BY h) > 1),
c AS (SELECT DISTINCT r, i + k AS p FROM d, range(0, {WINDOW}) AS q(k)),
l AS (SELECT r, list(p) AS ps FROM c GROUP BY r),
k AS (SELECT doc_id, ws, coalesce(ps, []) AS ps, list_filter(ws, lambda x, i: NOT list_contains(coalesce(ps, []), i)) AS kept FROM n LEFT JOIN l USING (r))
SELECT doc_id, len(ws) AS n_words, len(ws) - len(kept) AS n_removed, sha256(array_to_string(kept, ' ')) AS kept_sha256 FROM k
"""
