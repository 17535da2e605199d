"""Chunking and hint parameters, and their presets."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class ChunkParams:
    """Least and greatest chunk size, rolling window (bytes), hash, and divisor (a power of two) of the boundary test."""

    min_size: int
    avg_size: int
    max_size: int
    divisor: int
    hash: str = "rabin"
    window: int = 48

    def __post_init__(self):
        if self.hash not in ("rabin", "gear"):
            raise ValueError(f"unknown hash {self.hash}")
        if not 0 < self.effective_window <= self.min_size < self.max_size:
            # a window that reached into the chunk before would make a chunk depend on it
            raise ValueError("need window <= min_size < max_size")
        if self.divisor < 2 or self.divisor & (self.divisor - 1):
            raise ValueError("divisor must be a power of two")

    @property
    def effective_window(self) -> int:
        """Gear's 32-bit state forgets bytes after 32 shifts."""
        return 32 if self.hash == "gear" else self.window

    @property
    def bits(self) -> int:
        return self.divisor.bit_length() - 1

    def with_hash(self, name: str) -> ChunkParams:
        return replace(self, hash=name)


STANDARD = ChunkParams(4096, 8192, 12288, 1 << 12)
WIDE = ChunkParams(2048, 16384, 65536, 1 << 14)
#: The same divided by 32, for small files.
SMALL = ChunkParams(128, 256, 384, 1 << 7)
SMALL_WIDE = ChunkParams(64, 512, 2048, 1 << 9)
PRESETS = {"STANDARD": STANDARD, "WIDE": WIDE, "SMALL": SMALL, "SMALL_WIDE": SMALL_WIDE}

ACCEPT = ("FF", "RWT", "MT", "FPT")


@dataclass(frozen=True)
class HintParams:
    """Length of size lists, and options of the acceptance tests.

    strict_rwt: a hint passes the window test only by its hash, not because it is the greatest size or ends the file.
    force_miss: run the test, then reject (the worst case). learn: whether a file adds to the hints it is chunked with.
    max_entries: size lists that one run of files keeps in memory; more go to files of the task, and none is dropped (``kernel.Pool``). Only a plain
    dict that a caller gives to the kernel drops its oldest beyond them.
    """

    k: int = 2
    strict_rwt: bool = False
    force_miss: bool = False
    learn: bool = True
    max_entries: int = 5_000_000

    def __post_init__(self):
        if self.k < 1:
            raise ValueError("k must be at least 1")


#: name, write and read bandwidth in MB/s
DEVICES = (("hdd", 138.0, 150.0), ("sata", 520.0, 550.0), ("nvme", 1200.0, 2400.0))
