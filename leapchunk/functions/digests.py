"""MD5 of many short messages at once: each step takes one word of every message."""

from __future__ import annotations

import hashlib
import math
from functools import cache

import numpy as np

#: Messages that are hashed at once, and bytes that one may take to be hashed so.
SIDE, SHORT = 1 << 13, 55
SHIFTS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
SINES = [np.uint32(int(abs(math.sin(k + 1)) * (1 << 32))) for k in range(64)]
START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


@cache
def decimals(begin: int, end: int) -> tuple[tuple[int, int, np.ndarray], ...]:
    """The numbers of a range by their digits: (place of the first, digits, the digits of each)."""
    out, at = [], begin
    while at < end:
        n = len(str(at))
        stop = min(end, 10**n)
        out.append((at - begin, n, np.frombuffer("".join(map(str, range(at, stop))).encode(), np.uint8).reshape(stop - at, n)))
        at = stop
    return tuple(out)


def numbered_heads(heads: list[bytes], n: int) -> np.ndarray:
    """(heads, n): the first eight bytes, as a number, of the digest of each of ``heads`` and each number below ``n`` in decimals."""
    out = np.zeros((len(heads), n), np.uint64)
    rows = max(1, SIDE // max(1, n))
    for k in range(0, len(heads), rows):
        some = heads[k : k + rows]
        if max(map(len, some)) + len(str(n)) > SHORT:
            out[k : k + rows] = [[int.from_bytes(hashlib.md5(h + str(j).encode()).digest()[:8], "big") for j in range(n)] for h in some]
            continue
        for at in range(0, n, SIDE):
            stop = min(n, at + SIDE)
            out[k : k + rows, at:stop] = _heads(some, at, stop).reshape(len(some), stop - at)
    return out


def _heads(heads: list[bytes], begin: int, end: int) -> np.ndarray:
    block = np.zeros((len(heads), end - begin, 64), np.uint8)
    for own, head in zip(block, heads):
        own[:, : len(head)] = np.frombuffer(head, np.uint8)
        for at, n, digits in decimals(begin, end):
            stop = len(head) + n
            rows = own[at : at + len(digits)]
            rows[:, len(head) : stop] = digits
            rows[:, stop] = 0x80
            rows[:, 56:58] = np.frombuffer((8 * stop).to_bytes(2, "little"), np.uint8)
    block = block.reshape(-1, 64)
    words = np.ascontiguousarray(block.view("<u4").T)
    a, b, c, d = (np.full(len(block), x, np.uint32) for x in START)
    f, t = np.empty_like(a), np.empty_like(a)
    for k in range(64):
        turn, at = k >> 4, (k, 5 * k + 1, 3 * k + 5, 7 * k)[k >> 4] & 15
        if turn == 0:
            np.bitwise_xor(c, d, out=f)
            np.bitwise_and(f, b, out=f)
            np.bitwise_xor(f, d, out=f)
        elif turn == 1:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_and(f, d, out=f)
            np.bitwise_xor(f, c, out=f)
        elif turn == 2:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_xor(f, d, out=f)
        else:
            np.bitwise_not(d, out=f)
            np.bitwise_or(f, b, out=f)
            np.bitwise_xor(f, c, out=f)
        f += a
        f += SINES[k]
        f += words[at]
        left = SHIFTS[turn][k & 3]
        np.right_shift(f, np.uint32(32 - left), out=t)
        np.left_shift(f, np.uint32(left), out=f)
        np.bitwise_or(f, t, out=f)
        f += b
        a, d, c, b, f = d, c, b, f, a
    first, second = ((x + np.uint32(s)).byteswap().astype(np.uint64) for x, s in ((a, START[0]), (b, START[1])))
    return first << np.uint64(32) | second
