"""Versions of one file, chunked by several methods and summed up, free of Spark.

The sums and the distinct chunks are those of the kernels' rows, but what a version keeps of the one before is not chunked again where it cannot
come out otherwise:

* Bytes that pass the window test are found once for a version, for all methods, and hashed anew only around its edits.
* A chunk has a number by its content, so that its digest is taken once in a run.
* A method's trace of the version before (its chunks in order) is taken over for a stretch of kept bytes that is entered at the start of one of its chunks, after the
  same chunk, for as long as the newest remembered size after each chunk is the one it had there: each is then a hit in the first slot that changes no list.
"""

from __future__ import annotations

import hashlib
import sys
from array import array
from bisect import bisect_left, bisect_right
from collections.abc import Callable, Iterable, Iterator

import numpy as np

from ..params import ACCEPT, ChunkParams, HintParams
from .rolling import positions

#: (offset, offset in the version before, length) of bytes that a version keeps, in order.
Kept = list[tuple[int, int, int]]
#: Bytes that are hashed at once.
STEP = 4 << 20
#: A chunk's content is its own key in files of at most so many bytes, else its digest.
SHORT = 1 << 20
#: Chunks of a trace that are looked through for one of them; longer traces are sorted for that.
LOOK = 4096


def fits(methods: Iterable[str], hints: HintParams) -> bool:
    """Whether ``chunk_versions`` can stand for the kernels."""
    return hints.learn and not hints.force_miss and not hints.strict_rwt and all(m == "regular" or m.partition("/")[0] in ACCEPT for m in methods)


class Chunks:
    """Distinct chunks by number, each with its length and last byte as one number (``keys``) and a mask of who cut it."""

    def __init__(self, digests: bool):
        self.digests, self.ids, self.keys, self.masks = digests, {}, array("q"), []

    def numbered(self, raw: bytes | memoryview) -> tuple[Callable[[int, int], int], Callable[[int, int], int | None]]:
        """Functions of a chunk's start and end in ``raw``: its number, given if it has none; its number or None."""
        ids, keys, masks, sha1 = self.ids, self.keys, self.masks, hashlib.sha1
        key = (lambda a, b: sha1(raw[a:b]).digest()) if self.digests else (lambda a, b: bytes(raw[a:b]))

        def number(a: int, b: int) -> int:
            c = key(a, b)
            x = ids.get(c)
            if x is None:
                x = ids[c] = len(masks)
                keys.append(b - a << 8 | raw[b - 1])
                masks.append(0)
            return x

        return number, lambda a, b: ids.get(key(a, b))

    def rows(self) -> Iterator[tuple[bytes, int, int]]:
        """(digest, length, mask)."""
        for (c, x), n in zip(self.ids.items(), self.keys):
            if self.masks[x]:
                yield c if self.digests else hashlib.sha1(c).digest(), n >> 8, self.masks[x]


def all_positions(data: np.ndarray, p: ChunkParams) -> np.ndarray:
    """``rolling.positions``, a few MB at a time."""
    w, n, out = p.effective_window, len(data), []
    for at in range(0, max(1, n), STEP):
        begin = max(0, at - w + 1)
        out.append(positions(data[begin : at + STEP], p) + begin)
    return np.concatenate(out)


def kept_positions(data: np.ndarray, before: np.ndarray, kept: Kept, p: ChunkParams) -> np.ndarray:
    """``positions`` of a version from those of the version before: only windows that are not all kept are hashed."""
    w, n = p.effective_window, len(data)
    spans = [k for k in kept if k[2] >= w]
    new, old, size = (np.array([k[c] for k in spans], np.int64) for c in range(3))
    # the ends between spans, each stretch with the bytes that its first window needs
    begin = np.maximum(np.concatenate([[0], new + size]) - w + 1, 0)
    end = np.concatenate([new + w - 1, [n]])
    if not spans or 2 * int((end - begin).sum()) > n:
        return all_positions(data, p)
    at = np.searchsorted(old, before - w, "right") - 1
    inside = (at >= 0) & (before <= (old + size)[at])
    moved = before[inside] + (new - old)[at[inside]]
    length = np.maximum(end - begin, 0)
    first = np.cumsum(length) - length
    pasted = data[np.repeat(begin - first, length) + np.arange(int(length.sum()))]
    found = all_positions(pasted, p)
    which = np.searchsorted(first, found - 1, "right") - 1
    found = found[found - first[which] >= w] + (begin - first)[which[found - first[which] >= w]]
    return np.unique(np.concatenate([moved, found]))


class Version:
    """A version with its candidate boundaries; what is rolled from a start is found once for all methods."""

    def __init__(self, raw: bytes | memoryview, at: np.ndarray, chunks: Chunks, p: ChunkParams):
        self.raw, self.n, self.at, self.p, self.rolls = raw, len(raw), at.tolist(), p, {}
        flags = np.zeros(self.n + 1, np.uint8)
        flags[at] = 1
        self.passes = flags.tobytes()
        self.number, self.known = chunks.numbered(raw)

    def roll(self, start: int) -> tuple[int, int]:
        """End and number of the chunk that is rolled from ``start``."""
        n, p = self.n, self.p
        if n - start <= p.min_size:
            end = n
        else:
            end, k = min(n, start + p.max_size), bisect_left(self.at, start + p.min_size)
            if k < len(self.at) and self.at[k] < end:
                end = self.at[k]
        got = self.rolls[start] = end, self.number(start, end)
        return got


class Track:
    """One method over the versions of a run: its cost record (see ``measures.to_costs``), its hints, and the trace of the last version."""

    def __init__(self, method: str, own: int, chunks: Chunks, p: ChunkParams, hints: HintParams):
        self.method, _, k = method.partition("/")
        self.own, self.masks, self.keys, self.p, self.k = own, chunks.masks, chunks.keys, p, int(k) if k else hints.k
        #: hints of a chunk, newest first, and the newest by number: length and last byte as in ``Chunks.keys``
        self.lists: dict[int, tuple] = {}
        self.newest = array("q")
        self.single: dict[int, tuple] = {}
        self.starts, self.ids, self.fine = [0], array("i"), bytearray()
        self.sums = dict.fromkeys(("n_bytes", "chunks", "bytes_rolled", "window_tests", "marker_tests", "fp_tests", "fp_test_bytes", "list_misses", "wasted_window_tests", "wasted_fp_bytes"), 0)
        self.slots, self.tried = [0] * self.k, [0] * (self.k + 1)

    def take_over(self, done: Track) -> None:
        """Goes on from where ``done``, the same method in another run, stands; nothing that either changes is shared."""
        self.lists, self.newest, self.starts, self.ids, self.fine = done.lists.copy(), done.newest[:], done.starts, done.ids, bytearray(done.fine)
        self.sums, self.slots, self.tried = done.sums.copy(), done.slots.copy(), done.tried.copy()
        for x in self.ids:
            self.masks[x] |= self.own

    def finish(self, ids: array) -> None:
        """The trace becomes ``ids``; fine: where the newest size after the chunk before is the one that a chunk has."""
        at = np.frombuffer(ids, np.int32) if ids else np.zeros(0, np.int32)
        keys = np.frombuffer(self.keys, np.int64)[at] if ids else np.zeros(0, np.int64)
        self.ids, self.starts = ids, [0, *np.cumsum(keys >> 8).tolist()]
        if self.method != "regular" and ids:
            self.fine = bytearray(1) + (np.frombuffer(self.newest, np.int64)[at[:-1]] == keys[1:]).tobytes()
        self.sums["chunks"] += len(ids)
        self.sums["n_bytes"] += self.starts[-1]

    def take(self, v: Version, kept: Kept) -> None:
        (self.take_regular if self.method == "regular" else self.take_leap)(v, kept)

    def take_regular(self, v: Version, kept: Kept) -> None:
        old, starts, masks, own, rolls = self.ids, self.starts, self.masks, self.own, v.rolls
        ids = array("i")
        start, n, i, last, least, rolled = 0, v.n, 0, len(old) - 1, self.p.min_size, 0
        spans = iter(kept)
        to, frm, span = next(spans, (n, 0, 0))
        while start < n:
            while to + span <= start:
                to, frm, span = next(spans, (n, 0, 1))
            if to <= start and last > 0:
                at = start - to + frm
                i = bisect_left(starts, at, i)
                # the last chunk may have ended with its file, and is not taken over
                if i < last and starts[i] == at and (j := min(last, bisect_right(starts, frm + span, i) - 1)) > i:
                    ids += old[i:j]
                    start += starts[j] - at
                    rolled += starts[j] - at - (j - i) * least
                    i = j
                    continue
            end, x = rolls.get(start) or v.roll(start)
            masks[x] |= own
            ids.append(x)
            rolled += max(0, end - start - least)
            start = end
        self.sums["bytes_rolled"] += rolled
        self.finish(ids)

    def finder(self) -> Callable[[int], list[int]]:
        """A function of a chunk: places in the trace that follow it."""
        n = len(self.ids)
        if n > LOOK:
            ids = np.frombuffer(self.ids, np.int32)
            order = np.argsort(ids, kind="stable")
            ranked = ids[order].tolist()
            return lambda x: [p + 1 for p in order[bisect_left(ranked, x) : bisect_right(ranked, x)].tolist() if p + 1 < n]
        raw = self.ids.tobytes()

        def look(x: int) -> list[int]:
            key, out = x.to_bytes(4, sys.byteorder), []
            at = raw.find(key)
            while at >= 0:
                if at % 4 == 0 and at // 4 + 1 < n:
                    out.append(at // 4 + 1)
                at = raw.find(key, at + 1)
            return out

        return look

    def take_leap(self, v: Version, kept: Kept) -> None:
        old, fine, starts, masks, own, rolls = self.ids, self.fine, self.starts, self.masks, self.own, v.rolls
        lists, newest, keys, slots, tried, accept, k = self.lists, self.newest, self.keys, self.slots, self.tried, self.method, self.k
        raw, n, passes, number, known = v.raw, v.n, v.passes, v.number, v.known
        ids, places, single = array("i"), None, self.single
        least, most, last = self.p.min_size, self.p.max_size, len(old) - 1
        start = i = rolled = windows = markers = prints = print_bytes = listless = wasted = wasted_bytes = same = same_bytes = 0
        before, leaping, forced, marked = -1, False, accept == "FF", accept == "MT"
        printed = accept == "FPT"
        spans = iter(kept)
        to, frm, span = next(spans, (n, 0, 0))
        while start < n:
            while to + span <= start:
                to, frm, span = next(spans, (n, 0, 1))
            if leaping and to <= start and last > 0:
                at = start - to + frm
                i = bisect_left(starts, at, i)
                if 0 < i < last and starts[i] == at and old[i - 1] == before and fine[i]:
                    # the last chunk may have ended with its file, and is not taken over
                    j = min(last, bisect_right(starts, frm + span, i) - 1)
                    if j > i and (stop := fine.find(0, i, j)) >= 0:
                        j = stop
                    if j > i:
                        ids += old[i:j]
                        start += starts[j] - at
                        same += j - i
                        same_bytes += starts[j] - at
                        before, i = old[j - 1], j
                        continue
            end, slot, x = 0, -1, None
            if leaping:
                items = lists[before]
                if items:
                    looked = own_bytes = offered = 0
                    for size, byte in items:
                        offered += 1
                        stop = start + size
                        if stop > n:
                            continue
                        if forced:
                            end = stop
                        elif marked:
                            markers += 1
                            if raw[stop - 1] == byte:
                                end = stop
                        else:
                            looked += 1
                            if passes[stop] or size == most or stop == n:
                                if printed:
                                    prints += 1
                                    own_bytes += size
                                    got = rolls.get(start)
                                    x = got[1] if got and got[0] == stop else known(start, stop)
                                    if x is not None and x in lists:
                                        end = stop
                                else:
                                    end = stop
                        if end:
                            slot = offered - 1
                            break
                    tried[offered] += 1
                    windows += looked
                    print_bytes += own_bytes
                    if end:
                        slots[slot] += 1
                    else:
                        wasted += looked
                        wasted_bytes += own_bytes
                else:
                    listless += 1
            if slot < 0:
                end, x = rolls.get(start) or v.roll(start)
                size = end - start
                if size > least:
                    rolled += size - least
            else:
                size = end - start
                if not printed:
                    got = rolls.get(start)
                    x = got[1] if got and got[0] == end else number(start, end)
            if before >= 0 and size >= least and newest[before] != (key := keys[x]):
                items = lists[before]
                if items:
                    lists[before] = ((size, key & 255), *[y for y in items if y[0] != size])[:k]
                else:
                    # there are few short lists, and equal ones are one object
                    lists[before] = single.get(key) or single.setdefault(key, ((size, key & 255),))
                newest[before] = key
                if items and old:
                    places = places or self.finder()
                    for p in places(before):
                        fine[p] = 0
            leaping = x in lists
            if not leaping:
                lists[x] = ()
                masks[x] |= own
                if x >= len(newest):
                    newest.extend([0] * (x + 1000 - len(newest)))
            ids.append(x)
            before, start = x, end
        s = self.sums
        for name, more in (("bytes_rolled", rolled), ("window_tests", windows), ("marker_tests", markers), ("fp_tests", prints), ("fp_test_bytes", print_bytes), ("list_misses", listless), ("wasted_window_tests", wasted), ("wasted_fp_bytes", wasted_bytes)):
            s[name] += more
        # what is taken over: hits in the first slot
        slots[0] += same
        tried[1] += same
        if marked:
            s["marker_tests"] += same
        elif not forced:
            s["window_tests"] += same
        if printed:
            s["fp_tests"] += same
            s["fp_test_bytes"] += same_bytes
        self.finish(ids)

    def record(self, slots: int) -> tuple[dict[str, int], list[int], list[int]]:
        """(sums, hits, tries)."""
        jumps, beyond = sum(self.slots), [sum(self.tried[j + 1 :]) for j in range(slots)]
        more = {"offered": sum(o * c for o, c in enumerate(self.tried)), "jumps": jumps, "fallbacks": sum(self.tried) - jumps}
        return self.sums | more, [*self.slots, *[0] * slots][:slots], beyond


def chunk_versions(versions: Iterable[tuple[bytes | memoryview, Kept]], methods: dict[str, int], chunks: Chunks, p: ChunkParams, hints: HintParams, begun: list | None = None, found: list | None = None) -> list[Track]:
    """A track of each of ``methods`` (with its bit in the chunks' masks) over the versions of a run, each given with what it keeps of the one before.

    begun: a list that is empty at first, given again with the same first version, methods and chunks, which is then not chunked anew. found: a list that is
    empty at first, given again with the same versions and the same window test, whose passing bytes are then not sought anew.
    """
    versions = iter(versions)
    tracks = [Track(m, own, chunks, p, hints) for m, own in methods.items()]
    before, found = None, [] if found is None else found
    if begun:
        next(versions)
        before, first = begun
        found += [] if found else [before]
        for t, done in zip(tracks, first):
            t.take_over(done)
    for k, (raw, kept) in enumerate(versions, 1 if begun else 0):
        if k == len(found):
            data = np.frombuffer(raw, np.uint8)
            found.append(all_positions(data, p) if before is None or not kept else kept_positions(data, before, kept, p))
        before = found[k]
        v = Version(raw, before, chunks, p)
        for t in tracks:
            t.take(v, kept)
        if begun is not None and not begun:
            copies = [Track(m, own, chunks, p, hints) for m, own in methods.items()]
            for t, done in zip(copies, tracks):
                t.take_over(done)
            begun += [before, copies]
    return tracks
