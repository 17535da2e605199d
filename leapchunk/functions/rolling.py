"""Window hashes as NumPy kernels.

Hashes come by doubling: the hash of a window of 2m bytes is made from those of its halves, so that a window of 48 bytes takes
five array steps in place of 48. Long stretches under Rabin, whose steps look up tables, are cut into lanes of equal length instead, whose
windows roll side by side: each array step takes one byte into every lane and one out. A position is the offset after the window's last byte.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left
from functools import cache

import numpy as np

from ..params import ChunkParams

MASK31 = np.int64((1 << 31) - 1)


@cache
def gear_table() -> np.ndarray:
    """Entry i: the first 32 bits of SHA-256 of 'gear:i', so that SQL can rebuild it."""
    return np.array([int(hashlib.sha256(f"gear:{i}".encode()).hexdigest()[:8], 16) for i in range(256)], np.uint32)


def times_x(v: np.ndarray, s: int) -> np.ndarray:
    """Product with x^s modulo x^31 + x^3 + 1 over GF(2); v holds 31-bit polynomials."""
    while s:
        step = min(s, 28)
        v = v << np.int64(step)
        high = v >> np.int64(31)
        v = (v & MASK31) ^ high ^ (high << np.int64(3))
        s -= step
    return v


@cache
def product_tables(s: int) -> tuple[np.ndarray, ...]:
    """Products of x^s with each byte of a polynomial, lowest first; small enough to stay in the first cache."""
    return tuple(times_x(np.arange(256, dtype=np.int64) << np.int64(8 * k) & MASK31, s).astype(np.uint32) for k in range(4))


def shifted(v: np.ndarray, s: int) -> np.ndarray:
    raw = np.ascontiguousarray(v).view(np.uint8)
    out, *others = (t.take(raw[k::4], mode="wrap") for k, t in enumerate(product_tables(s)))
    for x in others:
        np.bitwise_xor(out, x, out=out)
    return out


def rabin_hashes(data: np.ndarray) -> np.ndarray:
    """Hash of the 48 bytes up to each index; the first 47 entries see fewer bytes."""
    # three bytes fit the 31 bits as they are; 48 = 3 * 2 ** 4
    h = data.astype(np.uint32)
    h[1:] |= data[:-1].astype(np.uint32) << np.uint32(8)
    h[2:] |= data[:-2].astype(np.uint32) << np.uint32(16)
    for m in (3, 6, 12, 24):
        out = h.copy()
        out[m:] ^= shifted(h[:-m] if len(h) > m else h[:0], 8 * m)
        h = out
    return h


def gear_hashes(data: np.ndarray) -> np.ndarray:
    """Shift-and-add hash of the 32 bytes up to each index."""
    h = gear_table()[data]
    for m in (1, 2, 4, 8, 16):
        out = h.copy()
        out[m:] += h[:-m] << np.uint32(m) if len(h) > m else h[:0]
        h = out
    return h


def passes(h: np.ndarray, p: ChunkParams) -> np.ndarray:
    """Rabin: the top bits equal 1 (all-zero data never passes); Gear: the top bits equal 0."""
    return h >> np.uint32(31 - p.bits) == 1 if p.hash == "rabin" else h >> np.uint32(32 - p.bits) == 0


#: Stretches of at least so many bytes roll in lanes of this many steps.
LANES_FROM, LANE_STEPS = 1 << 18, 128


@cache
def leaving() -> np.ndarray:
    """What each byte adds to a Rabin hash 48 bytes later."""
    return times_x(np.arange(256, dtype=np.int64), 8 * 48).astype(np.uint32)


def lane_ends(data: np.ndarray, p: ChunkParams) -> np.ndarray:
    """Sorted indexes that end a passing Rabin window, for long data; windows at the start see zero bytes before them."""
    w, n, steps = p.window, len(data), LANE_STEPS
    lanes = -(-n // steps)
    padded = np.zeros(w + lanes * steps, np.uint8)
    padded[w : w + n] = data
    # row k holds byte k of every lane
    rows = lambda at, k: np.ascontiguousarray(np.lib.stride_tricks.as_strided(padded[at:], (k, lanes), (1, steps)))
    h, t, hits = np.zeros(lanes, np.uint32), np.empty(lanes, np.uint32), np.empty((steps, lanes), bool)
    gone, went, lost, down = leaving(), rows(0, steps), np.empty(lanes, np.uint32), np.uint32(31 - p.bits)
    low, byte, top, cube = np.uint32((1 << 23) - 1), np.uint32(8), np.uint32(23), np.uint32(3)
    for full, block in enumerate((rows(0, w), rows(w, steps))):
        for k, x in enumerate(block):
            np.right_shift(h, top, out=t)
            np.bitwise_and(h, low, out=h)
            np.left_shift(h, byte, out=h)
            np.bitwise_xor(h, x, out=h)
            # the bits that overflow, times x^31 = x^3 + 1
            np.bitwise_xor(h, t, out=h)
            np.left_shift(t, cube, out=t)
            np.bitwise_xor(h, t, out=h)
            if full:
                np.bitwise_xor(h, gone.take(went[k], out=lost, mode="wrap"), out=h)
                np.right_shift(h, down, out=t)
                np.equal(t, 1, out=hits[k])
    k, lane = np.divmod(np.flatnonzero(hits), lanes)
    at = np.sort(lane * steps + k)
    return at[at < n]


def positions(data: np.ndarray, p: ChunkParams) -> np.ndarray:
    """Sorted candidate boundaries (offset after the window) of whole windows."""
    if len(data) < p.effective_window:
        return np.zeros(0, np.int64)
    if p.hash == "rabin" and len(data) >= LANES_FROM:
        at = lane_ends(data, p) + 1
    else:
        at = np.flatnonzero(passes(rabin_hashes(data) if p.hash == "rabin" else gear_hashes(data), p)) + 1
    return at[at >= p.effective_window]


@cache
def window_tables(name: str) -> np.ndarray:
    """(window, 256): what a byte adds to the window hash, by its place."""
    if name == "gear":
        with np.errstate(over="ignore"):
            return np.stack([gear_table() << np.uint32(31 - k) for k in range(32)])
    return np.stack([times_x(np.arange(256, dtype=np.int64), 8 * (47 - k)).astype(np.uint32) for k in range(48)])


def window_passes(data: np.ndarray, end: int, p: ChunkParams) -> bool:
    """The test of one window, without rolling to it."""
    w = p.effective_window
    if end < w:
        return False
    flat, places = flat_tables(p.hash)
    parts = flat.take(places + data[end - w : end])
    h = int(np.bitwise_xor.reduce(parts)) if p.hash == "rabin" else int(parts.sum(dtype=np.uint32))
    return h >> 31 - p.bits == 1 if p.hash == "rabin" else h >> 32 - p.bits == 0


@cache
def flat_tables(name: str) -> tuple[np.ndarray, np.ndarray]:
    t = window_tables(name)
    return t.reshape(-1), np.arange(len(t), dtype=np.intp) * 256


class Roller:
    """Candidate boundaries of one file, hashed only where the window really rolls.

    A roll hashes ``STEP`` bytes at a time from its chunk's least size on, until a boundary shows. Where such steps would take more than a
    share ``OFTEN`` of the last ``SPAN`` bytes, hashing all of the next ``AHEAD`` bytes at once is cheaper by the byte and is done.
    """

    STEP, SPAN = 4096, 1 << 17
    AHEAD = {"rabin": 1 << 20, "gear": 1 << 16}
    OFTEN = {"rabin": 0.25, "gear": 0.6}

    def __init__(self, data: np.ndarray, p: ChunkParams):
        self.data, self.p = data, p
        #: candidates lo < end <= hi are known
        self.lo = self.hi = 0
        self.at: list[int] = []
        self.mark = self.asked = 0
        self.often = False

    def next_boundary(self, start: int) -> tuple[int, str]:
        """End of the chunk that begins at ``start``, and why it ends there: hash, max or eof."""
        if start - self.mark >= self.SPAN:
            self.often = self.asked > self.OFTEN[self.p.hash] * (start - self.mark)
            self.mark, self.asked = start, 0
        end, cut = self._next(start)
        self.asked += -(-(end - start - self.p.min_size) // self.STEP) * self.STEP
        return end, cut

    def _next(self, start: int) -> tuple[int, str]:
        n, p = len(self.data), self.p
        if n - start <= p.min_size:
            return n, "eof"
        first, last = start + p.min_size, min(n, start + p.max_size)
        if not self.lo < first <= self.hi + 1:
            self.lo = self.hi = first - 1
            self.at = []
        while True:
            k = bisect_left(self.at, first)
            if k < len(self.at) and self.at[k] <= last:
                return self.at[k], "hash"
            if self.hi >= last:
                return (last, "max") if last == start + p.max_size else (n, "eof")
            begin, hi = max(0, self.hi - p.effective_window + 1), min(n, self.hi + (self.AHEAD[p.hash] if self.often else self.STEP))
            found = positions(self.data[begin:hi], p) + begin
            self.at = self.at[k:] + found[found > self.hi].tolist()
            self.lo, self.hi = max(self.lo, first - 1), hi
