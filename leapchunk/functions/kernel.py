"""The chunkers' state machines over one file's bytes, free of Spark."""

from __future__ import annotations

import hashlib
import mmap
import tempfile
from collections.abc import Iterable, Iterator, MutableMapping

import numpy as np

from ..params import ChunkParams, HintParams
from .rolling import Roller, window_passes


class SizeList:
    """Recent sizes of the chunk that followed a fingerprint, newest first, each with that chunk's last byte."""

    __slots__ = ("items",)

    def __init__(self, items: list[tuple[int, int]] | None = None):
        self.items = items or []

    def touch(self, size: int, last_byte: int, k: int) -> None:
        """A hit or a new size goes to the front; what overflows leaves at the back."""
        self.items = [(size, last_byte), *[x for x in self.items if x[0] != size]][:k]

    def touched(self, size: int, last_byte: int, k: int) -> SizeList:
        """The list after ``touch``, itself unchanged. Equal short lists are one object, as most stored chunks have one of few lists."""
        old = self.items
        if old and old[0] == (size, last_byte):
            return self
        key = tuple([(size, last_byte), *[x for x in old if x[0] != size]][:k])
        if (got := _lists.get(key)) is None:
            got = SizeList(list(key))
            if len(_lists) < MOST_LISTS:
                _lists[key] = got
        return got

    def copy(self) -> SizeList:
        return SizeList(list(self.items))


#: Lists that are shared, and how many of them at most. Nothing that is shared is changed in place.
_lists: dict[tuple, SizeList] = {}
MOST_LISTS, NO_SIZES = 1 << 18, SizeList()


class Overlay(MutableMapping):
    """A frozen pool with what one file learns on top; the frozen part is never changed."""

    def __init__(self, frozen: dict[bytes, SizeList] | FrozenPool):
        self.frozen, self.own = frozen, {}

    def __getitem__(self, fp):
        got = self.own.get(fp)
        if got is None:
            # a copy, so that what is learnt here stays here
            got = self.own[fp] = self.frozen[fp].copy()
        return got

    def __contains__(self, fp):
        return fp in self.own or fp in self.frozen

    def __setitem__(self, fp, value):
        self.own[fp] = value

    def __delitem__(self, fp):
        del self.own[fp]

    def __iter__(self):
        yield from self.own
        yield from (k for k in self.frozen if k not in self.own)

    def __len__(self):
        return len(self.own) + sum(k not in self.own for k in self.frozen)


class FrozenPool:
    """Digests (their first 16 bytes as two numbers) with their newest sizes and last bytes, as sorted arrays: 16 + 5 k bytes an entry."""

    def __init__(self, hi: np.ndarray, lo: np.ndarray, sizes: np.ndarray, lasts: np.ndarray, ordered: bool = False):
        order = slice(None) if ordered else np.lexsort((lo, hi))
        self.hi, self.lo, self.sizes, self.lasts = hi[order], lo[order], sizes[order], lasts[order]

    def _at(self, fp: bytes) -> int:
        hi, lo = int.from_bytes(fp[:8], "big", signed=True), int.from_bytes(fp[8:16], "big", signed=True)
        k = int(np.searchsorted(self.hi, hi))
        while k < len(self.hi) and self.hi[k] == hi:
            if self.lo[k] == lo:
                return k
            k += 1
        return -1

    def __contains__(self, fp: bytes) -> bool:
        return self._at(fp) >= 0

    def __getitem__(self, fp: bytes) -> SizeList:
        k = self._at(fp)
        if k < 0:
            raise KeyError(fp)
        return SizeList([(int(s), int(b)) for s, b in zip(self.sizes[k], self.lasts[k]) if s])

    def __len__(self) -> int:
        return len(self.hi)


class Layers:
    """Frozen pools as one, the newest first: a digest's list is the newest ``k`` sizes that any of them has."""

    def __init__(self, pools: list, k: int):
        self.pools, self.k = pools, k

    def __contains__(self, fp: bytes) -> bool:
        return any(fp in p for p in self.pools)

    def __getitem__(self, fp: bytes) -> SizeList:
        got = [p[fp].items for p in self.pools if fp in p]
        if not got:
            raise KeyError(fp)
        newest = dict(got[0])
        for items in got[1:]:
            for size, last in items:
                newest.setdefault(size, last)
        return SizeList(list(newest.items())[: self.k])


class Pool:
    """Size lists of a run of any length: ``most`` of them in memory, the others as sorted arrays in unnamed files of the task. None is dropped.

    Parts are joined when a later one has grown as large, so that there are few; a later part's list replaces an earlier one's.
    """

    def __init__(self, most: int, k: int):
        self.most, self.k, self.own, self.parts, self.fresh = most, k, {}, [], []

    def _part(self, fp: bytes) -> FrozenPool | None:
        return next((p for p in reversed(self.parts) if fp in p), None)

    def __contains__(self, fp: bytes) -> bool:
        return fp in self.own or bool(self.parts) and self._part(fp) is not None

    def __getitem__(self, fp: bytes) -> SizeList:
        got = self.own.get(fp)
        if got is None:
            part = self._part(fp)
            if part is None:
                raise KeyError(fp)
            got = part[fp]
        return got

    def __setitem__(self, fp: bytes, value: SizeList) -> None:
        if value is NO_SIZES:
            self.fresh.append(fp)
        if fp not in self.own and len(self.own) >= self.most:
            self._spill()
        self.own[fp] = value

    def see(self, fp: bytes) -> None:
        if fp not in self:
            self[fp] = NO_SIZES

    def taken(self) -> set[bytes]:
        """Digests that came in since this was asked before."""
        out, self.fresh = set(self.fresh), []
        return out

    def _spill(self) -> None:
        n = len(self.own)
        digests = np.frombuffer(b"".join(fp[:16] for fp in self.own), ">i8").reshape(n, 2).astype(np.int64)
        sizes, lasts = np.zeros((n, self.k), np.int32), np.zeros((n, self.k), np.uint8)
        for row, v in enumerate(self.own.values()):
            for j, (size, last) in enumerate(v.items):
                sizes[row, j], lasts[row, j] = size, last
        self.own = {}
        part = on_disk([FrozenPool(digests[:, 0], digests[:, 1], sizes, lasts)])
        while self.parts and len(self.parts[-1]) <= len(part):
            part = on_disk([self.parts.pop(), part])
        self.parts.append(part)


#: Entries of pools that are joined at once.
JOINED = 1 << 18


def on_disk(pools: list[FrozenPool]) -> FrozenPool:
    """Pools in one, in unnamed files that are mapped; of equal digests that of the last pool. A range of digests at a time is in memory."""
    ranges = max(1, -(-sum(map(len, pools)) // JOINED))
    cuts = np.array([-(1 << 63) + (1 << 64) * r // ranges for r in range(1, ranges)], np.int64)
    ends = [[0, *np.searchsorted(p.hi, cuts).tolist(), len(p)] for p in pools]
    files = [tempfile.TemporaryFile() for _ in range(4)]
    n = 0
    for r in range(ranges):
        some = [[a[e[r] : e[r + 1]] for a in (p.hi, p.lo, p.sizes, p.lasts)] for p, e in zip(pools, ends)]
        hi, lo, sizes, lasts = (np.concatenate(x) for x in zip(*some))
        order = np.lexsort((lo, hi))
        kept = np.ones(len(order), bool)
        kept[:-1] = (np.diff(hi[order]) != 0) | (np.diff(lo[order]) != 0)
        order = order[kept]
        n += len(order)
        for file, a in zip(files, (hi, lo, sizes, lasts)):
            file.write(a[order].tobytes())
    return FrozenPool(*(mapped(f, n, p.dtype, p.shape[1:]) for f, p in zip(files, (pools[0].hi, pools[0].lo, pools[0].sizes, pools[0].lasts))), ordered=True)


def mapped(file, n: int, kind, shape: tuple[int, ...]) -> np.ndarray:
    file.flush()
    if not n:
        return np.zeros((0, *shape), kind)
    return np.frombuffer(mmap.mmap(file.fileno(), 0, prot=mmap.PROT_READ), kind).reshape(n, *shape)


#: Fields of a chunk as the kernels return them.
FIELDS = ("seq", "offset", "length", "fp", "last_byte", "cut", "mode", "slot", "rolled", "offered", "window_tests", "marker_tests", "fp_tests", "fp_test_bytes", "listless")


#: Bytes of a file that is given in pieces which are looked at together.
WINDOW = 4 << 20


class Part:
    """Bytes of a file from offset ``at`` on, of which the chunks that start before ``limit`` are to be cut; ``used`` is where the last one ended."""

    __slots__ = ("data", "at", "limit", "used")

    def __init__(self, data: bytes | memoryview, at: int, limit: int):
        self.data, self.at, self.limit, self.used = data, at, limit, limit


def windows(content: bytes | memoryview | Iterable, reach: int) -> Iterator[Part]:
    """A file in parts: one if it is given as bytes, else as many as keep about ``WINDOW`` bytes in memory.

    No chunk or hint of at most ``reach`` bytes comes to the end of a part other than the last, so that a part's end is taken for the file's only there.
    """
    if isinstance(content, (bytes, bytearray, memoryview)):
        yield Part(content, 0, len(content))
        return
    held, n, at = [], 0, 0
    for piece in content:
        held.append(piece)
        n += len(piece)
        if n >= WINDOW + reach:
            part = Part(b"".join(held), at, n - reach)
            yield part
            held, n, at = [part.data[part.used :]], n - part.used, at + part.used
    yield Part(b"".join(held), at, n)


class Place:
    """Where the chunking of a file stands: the start of the next chunk, the chunk before it, and whether that one was a duplicate."""

    __slots__ = ("start", "before", "leaping")

    def __init__(self, start: int = 0, before: bytes | None = None, leaping: bool = False):
        self.start, self.before, self.leaping = start, before, leaping

    def copy(self) -> Place:
        return Place(self.start, self.before, self.leaping)


def cdc_file(content: bytes, p: ChunkParams) -> list[tuple]:
    """Regular content-defined chunking: every chunk by rolling."""
    return list(cdc_rows(content, p))


def cdc_rows(content: bytes | memoryview | Iterable, p: ChunkParams, show=bytes.hex, place: Place | None = None, limit: int | None = None) -> Iterator[tuple]:
    """``cdc_file``, a chunk at a time; ``show`` turns a digest into what the row gives as fp. content may be given in pieces.

    place: chunks the bytes from there on, up to the last chunk that starts before ``limit``; then it is where that chunk ends.
    """
    seq, start = 0, place.start if place else 0
    for part in windows(content, p.max_size) if place is None else [Part(content, 0, limit)]:
        raw, at, limit, start = part.data, part.at, part.limit, start if place else 0
        roll = Roller(np.frombuffer(raw, np.uint8), p)
        while start < limit:
            end, cut = roll.next_boundary(start)
            yield seq, at + start, end - start, show(hashlib.sha1(raw[start:end]).digest()), raw[end - 1], cut, "roll", -1, max(0, end - start - p.min_size), 0, 0, 0, 0, 0, 0
            seq, start = seq + 1, end
        part.used = start
    if place is not None:
        place.start = start


def fixed_rows(content: bytes | memoryview | Iterable, size: int, show=bytes.hex) -> Iterator[tuple]:
    """Chunks of ``size`` bytes, a chunk at a time."""
    seq = 0
    for part in windows(content, size):
        raw, n, start = part.data, len(part.data), 0
        while start < part.limit:
            end = min(n, start + size)
            yield seq, part.at + start, end - start, show(hashlib.sha1(raw[start:end]).digest()), raw[end - 1], "eof" if end == n else "fixed", "roll", -1, 0, 0, 0, 0, 0, 0, 0
            seq, start = seq + 1, end
        part.used = start


def leap_file(content: bytes, pool: MutableMapping, p: ChunkParams, hints: HintParams = HintParams(), accept: str = "MT") -> list[tuple]:
    """Chunking that leaps from a duplicate chunk to a remembered end of the next one.

    ``pool`` maps digests (20 bytes) to size lists and, if ``hints.learn``, is updated as chunks are stored.
    """
    return list(leap_rows(content, pool, p, hints, accept))


def leap_rows(content: bytes | memoryview | Iterable, pool: MutableMapping, p: ChunkParams, hints: HintParams = HintParams(), accept: str = "MT", show=bytes.hex, place: Place | None = None, limit: int | None = None) -> Iterator[tuple]:
    """``leap_file``, a chunk at a time; place and limit as for ``cdc_rows``."""
    seq, before, leaping, start = 0, place and place.before, bool(place and place.leaping), place.start if place else 0
    for part in windows(content, p.max_size) if place is None else [Part(content, 0, limit)]:
        raw, at, limit, start, n = part.data, part.at, part.limit, start if place else 0, len(part.data)
        data = np.frombuffer(raw, np.uint8)
        roll = Roller(data, p)
        while start < limit:
            end, slot, cut, digest = 0, -1, "", None
            offered = looked = markers = prints = print_bytes = listless = 0
            if leaping:
                items = pool[before].items if before in pool else []
                listless = int(not items)
                for j, (size, last) in enumerate(items):
                    offered += 1
                    stop = start + size
                    if stop > n:
                        continue
                    ok = True
                    if accept == "MT":
                        markers += 1
                        ok = raw[stop - 1] == last
                    elif accept in ("RWT", "FPT"):
                        looked += 1
                        ok = window_passes(data, stop, p) or (not hints.strict_rwt and (size == p.max_size or stop == n))
                        if ok and accept == "FPT":
                            prints += 1
                            print_bytes += size
                            tried = hashlib.sha1(raw[start:stop]).digest()
                            ok = tried in pool
                            if ok:
                                digest = tried
                    if ok and hints.force_miss and accept != "FF":
                        ok, digest = False, None
                    if ok:
                        end, slot = stop, j
                        cut = "eof" if stop == n else "max" if size == p.max_size else "hint"
                        break
            mode, rolled = "leap", 0
            if slot < 0:
                end, cut = roll.next_boundary(start)
                mode, rolled = "roll", max(0, end - start - p.min_size)
            if digest is None:
                digest = hashlib.sha1(raw[start:end]).digest()
            size, last = end - start, raw[end - 1]
            if hints.learn and before is not None and size >= p.min_size and before in pool:
                old = pool[before]
                new = old.touched(size, last, hints.k)
                if new is not old:
                    pool[before] = new
            known = digest in pool
            if not known and hints.learn:
                if isinstance(pool, dict) and len(pool) >= hints.max_entries:
                    pool.pop(next(iter(pool)))
                pool[digest] = NO_SIZES
            yield seq, at + start, size, show(digest), last, cut, mode, slot, rolled, offered, looked, markers, prints, print_bytes, listless
            before, leaping, start, seq = digest, known, end, seq + 1
        part.used = start
    if place is not None:
        place.start, place.before, place.leaping = start, before, leaping
