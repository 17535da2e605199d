"""Slow per-byte versions of the chunkers, for tests only. No NumPy, no shared code with the library."""

from __future__ import annotations

import hashlib

GEAR = [int(hashlib.sha256(f"gear:{i}".encode()).hexdigest()[:8], 16) for i in range(256)]
POLY = (1 << 31) | (1 << 3) | 1


def polynomial_remainder(data: bytes) -> int:
    """Of the bytes read as a polynomial over GF(2), modulo x^31 + x^3 + 1, bit by bit."""
    r = 0
    for byte in data:
        for bit in range(7, -1, -1):
            r = (r << 1) | (byte >> bit & 1)
            if r >> 31:
                r ^= POLY
    return r


def is_boundary(data: bytes, end: int, divisor: int, hash: str) -> bool:
    bits = divisor.bit_length() - 1
    if hash == "rabin":
        return end >= 48 and polynomial_remainder(data[end - 48 : end]) >> (31 - bits) == 1
    if end < 32:
        return False
    h = 0
    for b in data[end - 32 : end]:
        h = (h << 1) + GEAR[b] & 0xFFFFFFFF
    return h >> (32 - bits) == 0


def next_cut(data: bytes, start: int, least: int, most: int, divisor: int, hash: str) -> int:
    end = start + least
    while end < len(data) and end < start + most:
        if is_boundary(data, end, divisor, hash):
            return end
        end += 1
    return min(len(data), start + most)


def regular(data: bytes, least: int, most: int, divisor: int, hash: str) -> list[tuple[int, int]]:
    out, start = [], 0
    while start < len(data):
        end = next_cut(data, start, least, most, divisor, hash)
        out.append((start, end))
        start = end
    return out


class Store:
    """Fingerprints seen, with their lists of next sizes, for one lineage."""

    def __init__(self, k: int):
        self.k, self.lists = k, {}

    def write(self, data: bytes, least: int, most: int, divisor: int, hash: str, test: str, force_miss: bool = False) -> list[tuple[int, int]]:
        cuts, start, last_fp, last_known = [], 0, None, False
        while start < len(data):
            end = None
            if last_known:
                for size, mark in list(self.lists[last_fp]):
                    stop = start + size
                    if stop > len(data):
                        continue
                    window = is_boundary(data, stop, divisor, hash) or size == most or stop == len(data)
                    good = {
                        "FF": lambda: True,
                        "MT": lambda: data[stop - 1] == mark,
                        "RWT": lambda: window,
                        "FPT": lambda: window and hashlib.sha1(data[start:stop]).digest() in self.lists,
                    }[test]()
                    if good and not (force_miss and test != "FF"):
                        end = stop
                        break
            if end is None:
                end = next_cut(data, start, least, most, divisor, hash)
            fp = hashlib.sha1(data[start:end]).digest()
            if last_fp is not None and end - start >= least:
                entry = (end - start, data[end - 1])
                self.lists[last_fp] = ([entry] + [x for x in self.lists[last_fp] if x[0] != entry[0]])[: self.k]
            last_known = fp in self.lists
            self.lists.setdefault(fp, [])
            cuts.append((start, end))
            last_fp, start = fp, end
        return cuts
