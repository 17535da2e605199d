"""Operator 3: byte-level BPE encoding and decoding with segment trees.

A piece of text (one match of the split pattern) is a row of bytes. A segment tree over its byte
positions holds, at each leaf, the rank of the token made of the live token that starts there
and its right neighbour; each inner node holds the least rank below it, so that the root knows the
leftmost best merge. A merge joins two live neighbours and updates two or three leaves, each in
logarithmic time.

Many short pieces are merged at once: the trees of all pieces of a length class are the rows of one
array and every step does one merge in each row. Long pieces get a tree of their own. Each
distinct chunk (a word with its space) of up to 64 characters is encoded once a cache's life; the cache is bounded by bytes.

Nulls are empty texts: 0 tokens and the digests of nothing. Any text is encoded whole; there are no
special tokens, whatever strings the text holds.
"""

from __future__ import annotations

import base64
import gc
import hashlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import ENTRY_BYTES, places_of_none

#: Above every rank.
NONE = np.int64(1 << 40)
#: Pieces of more bytes than this are merged one by one.
BATCHED = 64
#: Chunks of more characters are not kept in the cache.
LONGEST = 64


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class SegmentTreeBpe:
    def __init__(self, ranks: dict[bytes, int], pattern: str, cache_bytes: int = 200_000_000):
        self.ranks, self.pattern = ranks, regex.compile(pattern)
        self.tokens = {i: b for b, i in ranks.items()}
        self.byte_ids = np.array([ranks[bytes([i])] for i in range(256)], np.int64)
        pairs = {}
        for token, rank in ranks.items():
            for cut in range(1, len(token)):
                a, b = ranks.get(token[:cut]), ranks.get(token[cut:])
                if a is not None and b is not None:
                    pairs[a << 20 | b] = rank
        self.pairs = pairs
        self.keys = np.fromiter(sorted(pairs), np.int64, len(pairs))
        self.values = np.array([pairs[int(k)] for k in self.keys], np.int64)
        self.cache: dict[str, tuple[str, int, bytes]] = {}
        self.cache_bytes, self.held = cache_bytes, 0
        self.parts = regex.compile(r"(?<=\S)(?= )")

    # -- merging -------------------------------------------------------------------------------

    def _rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of the token that two tokens make; NONE where they make none or one is missing (-1)."""
        key = left << 20 | right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where((self.keys[at] == key) & (left >= 0) & (right >= 0), self.values[at], NONE)

    def merge_rows(self, pieces: list[bytes], width: int) -> list[list[int]]:
        """Token ids of pieces of at most ``width`` bytes (a power of two), merged row by row at once."""
        n, rows = len(pieces), np.arange(len(pieces))
        raw = np.frombuffer(b"".join(p.ljust(width, b"\0") for p in pieces), np.uint8).reshape(n, width)
        length = np.array([len(p) for p in pieces])
        # one column more, at the right end and so also at index -1, stands for "no token"
        ids = np.full((n, width + 1), -1, np.int64)
        ids[:, :width] = np.where(np.arange(width) < length[:, None], self.byte_ids[raw], -1)
        after = np.tile(np.minimum(np.arange(1, width + 2), width), (n, 1))
        before = np.tile(np.arange(-1, width), (n, 1))
        before[:, 0] = width
        tree = np.full((n, 2 * width), NONE, np.int64)
        # leaf value: rank * width + position, so that the least value is the leftmost of the least ranks
        place = np.arange(width)
        first = self._rank(ids[:, :width], ids[:, 1:])
        tree[:, width:] = np.where(first < NONE, first * width + place, NONE)
        for node in range(width - 1, 0, -1):
            np.minimum(tree[:, 2 * node], tree[:, 2 * node + 1], out=tree[:, node])
        live = rows[tree[:, 1] < NONE]
        while len(live):
            best = tree[live, 1]
            at, rank = best % width, best // width
            gone = after[live, at]
            ids[live, at], ids[live, gone] = rank, -1
            right, left = after[live, gone], before[live, at]
            after[live, at], before[live, right] = right, at
            for leaf, a, b in ((at, at, right), (gone, gone, gone), (left, left, at)):
                if leaf is gone:
                    value, mine, node = NONE, live, leaf + width
                else:
                    on = np.flatnonzero(leaf < width)
                    mine, leaf, a, b = live[on], leaf[on], a[on], b[on]
                    r = self._rank(ids[mine, a], ids[mine, b])
                    value, node = np.where(r < NONE, r * width + leaf, NONE), leaf + width
                tree[mine, node] = value
                up = node >> 1
                while len(up) and up[0]:
                    tree[mine, up] = np.minimum(tree[mine, 2 * up], tree[mine, 2 * up + 1])
                    up = up >> 1
            live = live[tree[live, 1] < NONE]
        kept = ids[:, :width]
        flat, counts = kept[kept >= 0].tolist(), (kept >= 0).sum(1)
        ends = np.cumsum(counts).tolist()
        return [flat[e - c : e] for e, c in zip(ends, counts.tolist())]

    def merge_one(self, piece: bytes) -> list[int]:
        """Token ids of one piece of any length, with one segment tree."""
        n = len(piece)
        width = 1 << max(1, (n - 1).bit_length())
        none, get = int(NONE), self.pairs.get
        ids = self.byte_ids[np.frombuffer(piece, np.uint8)].tolist()
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        # a leaf's value is rank * width + position
        tree = [none] * (2 * width)
        for i in range(n - 1):
            r = get(ids[i] << 20 | ids[i + 1])
            if r is not None:
                tree[width + i] = r * width + i
        for node in range(width - 1, 0, -1):
            tree[node] = min(tree[2 * node], tree[2 * node + 1])

        def put(leaf: int, right: int) -> None:
            r = get(ids[leaf] << 20 | ids[right]) if right < n else None
            node = width + leaf
            tree[node] = none if r is None else r * width + leaf
            node >>= 1
            while node:
                tree[node] = min(tree[2 * node], tree[2 * node + 1])
                node >>= 1

        while (best := tree[1]) < none:
            at = best % width
            gone = after[at]
            ids[at], right = best // width, after[gone]
            ids[gone] = -1
            after[at] = right
            if right < n:
                before[right] = at
            put(gone, n)
            put(at, right)
            if before[at] >= 0:
                put(before[at], at)
        return [i for i in ids if i >= 0]

    def merge(self, pieces: list[bytes]) -> list[list[int]]:
        out: list[list[int]] = [[]] * len(pieces)
        classes: dict[int, list[int]] = {}
        for k, p in enumerate(pieces):
            if len(p) > BATCHED:
                out[k] = self.merge_one(p)
            elif (i := self.ranks.get(p)) is not None:
                out[k] = [i]
            else:
                classes.setdefault(1 << (len(p) - 1).bit_length(), []).append(k)
        for width, members in classes.items():
            for s in range(0, len(members), 8192):
                some = members[s : s + 8192]
                for k, ids in zip(some, self.merge_rows([pieces[k] for k in some], width)):
                    out[k] = ids
        return out

    # -- texts -----------------------------------------------------------------------------------

    def chunks(self, text: str) -> list[str]:
        """The text cut before each space that follows another character: no match reaches over such a place."""
        if not text:
            return []
        return self.parts.split(text)

    def learn(self, chunks: set[str]) -> dict[str, tuple[str, int, bytes]]:
        """(ids as text, their number, decoded bytes) of each chunk; those that are not long go into the cache."""
        chunks, out = list(chunks), {}
        split = [self.pattern.findall(c) for c in chunks]
        pieces = list({p for s in split for p in s})
        ids = dict(zip(pieces, self.merge([p.encode() for p in pieces])))
        for c, s in zip(chunks, split):
            own = [i for p in s for i in ids[p]]
            out[c] = (",".join(map(str, own)), len(own), b"".join(map(self.tokens.__getitem__, own)))
        short = {c: v for c, v in out.items() if len(c) <= LONGEST}
        self.cache.update(short)
        self.held += sum(map(len, short)) + sum(2 * len(v[0]) for v in short.values()) + ENTRY_BYTES * len(short)
        return out

    def encode(self, text: str) -> list[int]:
        return [i for ids in self.merge([p.encode() for p in self.pattern.findall(text)]) for i in ids]

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))

    def digests(self, texts: list[str]) -> tuple[list[int], list[str], list[str]]:
        """Of each text: number of tokens, SHA-256 of its ids, SHA-256 of its decoded bytes."""
        out: tuple[list[int], list[str], list[str]] = ([], [], [])
        # nothing here makes cycles, and searching the large cache for them takes time
        collecting = gc.isenabled()
        gc.disable()
        try:
            for s in range(0, len(texts), 512):
                split = [self.chunks(t) for t in texts[s : s + 512]]
                if self.held > self.cache_bytes:
                    self.cache.clear()
                    self.held = 0
                got = [list(map(self.cache.get, cs)) for cs in split]
                gaps = [places_of_none(g) for g in got]
                new = self.learn({cs[k] for cs, at in zip(split, gaps) for k in at})
                for cs, g, at in zip(split, got, gaps):
                    for k in at:
                        g[k] = new[cs[k]]
                    ids, n, raw = zip(*g) if g else ((), (), ())
                    out[0].append(sum(n))
                    out[1].append(hashlib.sha256(",".join(ids).encode()).hexdigest())
                    out[2].append(hashlib.sha256(b"".join(raw)).hexdigest())
        finally:
            if collecting:
                gc.enable()
        return out


@cache
def encoder(path: str, pattern: str) -> SegmentTreeBpe:
    return SegmentTreeBpe(read_ranks(path), pattern)


def encode_digests(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256) of every row; a narrow stage."""
    schema = f"{id_col} {dict(docs.dtypes)[id_col]}, n_tokens bigint, ids_sha256 string, decoded_sha256 string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = encoder(path, pattern)
        for batch in batches:
            n, ids, back = e.digests([x or "" for x in batch.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(back, pa.string())], [id_col, "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def encode_ids(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids array) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = encoder(path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([e.encode(x or "") for x in batch.column(1).to_pylist()], pa.list_(pa.int32()))], [id_col, "ids"])

    return docs.select(id_col, text_col).mapInArrow(run, f"{id_col} {dict(docs.dtypes)[id_col]}, ids array<int>")


def decode_ids(encoded: DataFrame, path: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(id, decoded binary) of every row of ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = encoder(path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([e.decode(x or []) for x in batch.column(1).to_pylist()], pa.binary())], [id_col, "decoded"])

    return encoded.select(id_col, ids_col).mapInArrow(run, f"{id_col} {dict(encoded.dtypes)[id_col]}, decoded binary")
