"""Distinct chunks as columns: digests, lengths and masks of who cut them, without an object a chunk; free of Spark."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np

#: Rows that wait before equal digests are joined.
WAITING = 1 << 19
#: (digest, length, mask), as arrays of n x 20 bytes, n and n numbers.
Columns = tuple[np.ndarray, np.ndarray, np.ndarray]


def joined(parts: list[Columns]) -> Columns:
    """Rows in order of their digests, each digest once, with all of its masks."""
    fp, length, mask = (np.concatenate([p[c] for p in parts]) for c in range(3))
    if not len(mask):
        return fp, length, mask
    head = heads(fp)
    order = np.argsort(head, kind="stable")
    fp, head = fp[order], head[order]
    same = np.flatnonzero(head[1:] == head[:-1]) + 1
    if (fp[same] != fp[same - 1]).any():
        # digests that differ after their first eight bytes
        order = order[by_words := np.lexsort([fp[:, 16:20].copy().view(">u4").ravel(), fp[:, 8:16].copy().view(">u8").ravel(), head])]
        fp = fp[by_words]
    begins = np.ones(len(fp), bool)
    begins[same] = (fp[same] != fp[same - 1]).any(axis=1)
    at = np.flatnonzero(begins)
    return fp[at], length[order][at], np.bitwise_or.reduceat(mask[order], at)


def heads(fp: np.ndarray) -> np.ndarray:
    return fp[:, :8].copy().view(">u8").ravel().astype(np.uint64)


class Distinct:
    """Chunks told of in any order and number; the rows held are distinct ones and at most as many more, or ``WAITING``."""

    def __init__(self):
        self.parts, self.waiting, self.held = [], 0, 0

    def add(self, fps: list[bytes], lengths: list[int], masks: list[int] | int) -> None:
        n = len(fps)
        mask = np.array(masks, np.int64) if isinstance(masks, list) else np.full(n, masks, np.int64)
        self.parts.append((np.frombuffer(b"".join(fps), np.uint8).reshape(n, 20), np.array(lengths, np.int32), mask))
        self.waiting += n
        if self.waiting >= max(WAITING, self.held):
            self.join()

    def join(self) -> None:
        self.parts = [joined(self.parts)]
        self.held, self.waiting = len(self.parts[0][2]), 0

    def __len__(self) -> int:
        """Rows held, an upper bound of the distinct ones."""
        return self.held + self.waiting

    def packed(self, buckets: int) -> Iterator[tuple[int, bytes]]:
        """All rows, which then are gone, as (bucket, packed): a bucket is a range of digests."""
        if not self.parts:
            return
        fp, length, mask = joined(self.parts)
        self.__init__()
        step = -(-(1 << 64) // buckets)
        head = heads(fp)
        ends = [0, *np.searchsorted(head, np.array([k * step for k in range(1, buckets)], np.uint64)).tolist(), len(fp)]
        for k in range(buckets):
            if ends[k] < ends[k + 1]:
                yield k, pack(*(c[ends[k] : ends[k + 1]] for c in (fp, length, mask)))


def pack(fp: np.ndarray, length: np.ndarray, mask: np.ndarray) -> bytes:
    """Digests as they are; the bytes of the numbers by their place, compressed."""
    planes = b"".join(np.ascontiguousarray(c).view(np.uint8).reshape(len(c), -1).T.tobytes() for c in (length, mask))
    return len(fp).to_bytes(4, "little") + fp.tobytes() + zlib.compress(planes, 1)


def unpack(data: bytes) -> Columns:
    n = int.from_bytes(data[:4], "little")
    planes = np.frombuffer(zlib.decompress(memoryview(data)[4 + 20 * n :]), np.uint8)
    number = lambda a, b, kind: np.ascontiguousarray(planes[a * n : b * n].reshape(b - a, n).T).view(kind).ravel()
    return np.frombuffer(data, np.uint8, 20 * n, 4).reshape(n, 20), number(0, 4, np.int32), number(4, 12, np.int64)


def totals(parts: list[bytes]) -> list[tuple[int, int, int]]:
    """(mask, bytes, chunks) of the distinct chunks of packed rows."""
    _, length, mask = joined([unpack(p) for p in parts])
    kinds, at = np.unique(mask, return_inverse=True)
    size = np.zeros(len(kinds), np.int64)
    np.add.at(size, at, length)
    return list(zip(kinds.tolist(), size.tolist(), np.bincount(at, minlength=len(kinds)).tolist()))
