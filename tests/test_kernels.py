"""Window hashes and state machines against per-byte versions."""

import random

import numpy as np
import pytest
import reference as ref
from hypothesis import given, settings
from hypothesis import strategies as st

from leapchunk.functions.kernel import FIELDS, Overlay, Pool, SizeList, cdc_file, cdc_rows, leap_file, leap_rows
from leapchunk.functions.rolling import Roller, gear_hashes, positions, rabin_hashes, window_passes
from leapchunk.operators.chunkers import choose_boundaries
from leapchunk.params import SMALL, STANDARD, ChunkParams, HintParams

TINY = ChunkParams(48, 80, 128, 1 << 5)
AT = {f: k for k, f in enumerate(FIELDS)}


def text(n, seed):
    r = random.Random(seed)
    return bytes(r.choice(b"abcdefgh \n") for _ in range(n))


def edited(data, seed, n=3):
    r, out = random.Random(seed), bytearray(data)
    for _ in range(n):
        at = r.randrange(max(1, len(out)))
        kind = r.random()
        if kind < 0.4:
            out[at:at] = text(7, r.random())
        elif kind < 0.7:
            del out[at : at + 7]
        else:
            out[at : at + 7] = text(7, r.random())
    return bytes(out)


def spans(chunks):
    return [(c[AT["offset"]], c[AT["offset"]] + c[AT["length"]]) for c in chunks]


def test_rabin_is_the_polynomial_remainder():
    data = np.frombuffer(text(300, 1), np.uint8)
    h = rabin_hashes(data)
    assert all(int(h[i]) == ref.polynomial_remainder(data[i - 47 : i + 1].tobytes()) for i in range(47, 300))


def test_rabin_polynomial_is_irreducible():
    def times(a, b):
        r = 0
        while b:
            if b & 1:
                r ^= a
            a, b = a << 1, b >> 1
            if a >> 31:
                a ^= ref.POLY
        return r

    x = 2
    for _ in range(31):
        x = times(x, x)
    assert x == 2  # x^(2^31) = x; 31 is prime, so with x^2 != x the polynomial has no factor
    assert times(2, 2) != 2


def test_gear_recurrence():
    data = np.frombuffer(text(200, 2), np.uint8)
    h, r = gear_hashes(data), 0
    for i, b in enumerate(data.tolist()):
        r = (r << 1) + ref.GEAR[b] & 0xFFFFFFFF
        if i >= 31:
            assert int(h[i]) == r


@pytest.mark.parametrize("name", ["rabin", "gear"])
def test_window_test_agrees_with_rolling(name):
    data = np.frombuffer(text(3000, 3), np.uint8)
    p = TINY.with_hash(name)
    at = set(positions(data, p).tolist())
    assert at and all(window_passes(data, e, p) == (e in at) for e in range(p.effective_window, 3000))


@pytest.mark.parametrize("name", ["rabin", "gear"])
@pytest.mark.parametrize("n", [0, 1, 47, 48, 49, 127, 128, 129, 2000, 40000])
def test_regular_chunks(name, n):
    p, data = TINY.with_hash(name), text(n, n)
    assert spans(cdc_file(data, p)) == ref.regular(data, p.min_size, p.max_size, p.divisor, name) if n < 5000 else True
    got = spans(cdc_file(data, p))
    assert b"".join(data[a:b] for a, b in got) == data
    assert [(o, o + s) for o, s, _ in choose_boundaries(positions(np.frombuffer(data, np.uint8), p), n, p)] == got


@pytest.mark.parametrize("data", [b"\0" * 5000, b"a" * 5000, "é".encode() * 700])
def test_constant_data(data):
    for name in ("rabin", "gear"):
        p = SMALL.with_hash(name)
        sizes = [b - a for a, b in spans(cdc_file(data, p))]
        assert sum(sizes) == len(data) and all(p.min_size <= s <= p.max_size for s in sizes[:-1])
    assert set(b - a for a, b in spans(cdc_file(b"\0" * 3840, SMALL))) == {384}  # a zero window is no boundary


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from(["FF", "RWT", "MT", "FPT"]), st.sampled_from(["rabin", "gear"]), st.sampled_from([1, 2, 4]), st.booleans())
def test_leap_against_reference(seed, accept, name, k, miss):
    p, store, pool = TINY.with_hash(name), ref.Store(k), {}
    data = text(1500, seed)
    for g in range(4):
        got = leap_file(data, pool, p, HintParams(k=k, force_miss=miss), accept)
        assert spans(got) == store.write(data, p.min_size, p.max_size, p.divisor, name, accept, miss)
        regular = spans(cdc_file(data, p))
        if accept == "FPT" or (miss and accept != "FF"):
            assert spans(got) == regular
        data = edited(data, seed + g)


def test_overlay_leaves_the_frozen_pool_alone():
    data = text(4000, 5)
    frozen = {}
    leap_file(data, frozen, TINY)
    before = {k: list(v.items) for k, v in frozen.items()}
    a = leap_file(edited(data, 9), Overlay(frozen), TINY)
    b = leap_file(edited(data, 9), Overlay(frozen), TINY)
    assert a == b and {k: list(v.items) for k, v in frozen.items()} == before


@pytest.mark.parametrize("accept", ["FF", "RWT", "MT", "FPT"])
def test_a_pool_in_files_gives_what_one_in_memory_gives(accept, monkeypatch):
    """Hints are kept however few of them memory holds, and every chunk is told of as new once."""
    from leapchunk.functions import kernel

    monkeypatch.setattr(kernel, "JOINED", 64)
    plain, pool, data, told = {}, Pool(20, 2), text(6000, 3), []
    for g in range(8):
        assert leap_file(data, pool, TINY, HintParams(k=2), accept) == leap_file(data, plain, TINY, HintParams(k=2), accept)
        told += pool.taken()
        data = edited(data, g)
    assert len(pool.own) <= 20 and len(pool.parts) < 6
    assert sorted(told) == sorted(plain) and all(pool[fp].items == v.items for fp, v in plain.items())
    assert bytes(20) not in pool


# -- worked examples ----------------------------------------------------------------------------


def test_size_list_grows_moves_and_evicts():
    s = SizeList()
    s.touch(200, 1, 2)
    assert s.items == [(200, 1)]
    s.touch(300, 2, 2)  # another file goes on with another size
    assert s.items == [(300, 2), (200, 1)]
    s.touch(200, 1, 2)  # a hit in the second place comes to the front
    assert s.items == [(200, 1), (300, 2)]
    s.touch(400, 3, 2)
    assert s.items == [(400, 3), (200, 1)]


@pytest.mark.parametrize("accept", ["FF", "RWT", "MT", "FPT"])
def test_same_file_again_leaps_from_its_second_chunk_on(accept):
    pool, data = {}, text(3000, 11)
    first = leap_file(data, pool, TINY, accept=accept)
    again = leap_file(data, pool, TINY, accept=accept)
    assert spans(again) == spans(first)
    tail = first[-1][AT["length"]] < TINY.min_size
    assert [c[AT["mode"]] for c in again] == ["roll"] + ["leap"] * (len(again) - 1 - tail) + ["roll"] * tail
    assert sum(c[AT["rolled"]] for c in again[1:]) == 0


def test_overwritten_next_chunk():
    pool, data = {}, text(3000, 12)
    first = leap_file(data, pool, TINY)
    a, b = spans(first)[3]
    new = data[:a] + bytes(255 - x for x in data[a : b - 1]) + data[b - 1 :]
    ff = leap_file(new, {k: v.copy() for k, v in pool.items()}, TINY, accept="FF")
    assert (a, b) in spans(ff)  # taken untested, stored as a new chunk
    assert ff[spans(ff).index((a, b)) + 1][AT["mode"]] == "roll"  # and the window rolls after it
    mt = leap_file(new, {k: v.copy() for k, v in pool.items()}, TINY, accept="MT")
    assert (a, b) in spans(mt)  # the last byte agrees by chance
    fpt = leap_file(new, {k: v.copy() for k, v in pool.items()}, TINY, accept="FPT")
    assert spans(fpt) == spans(cdc_file(new, TINY))


def test_greatest_size_is_a_boundary_unless_strict():
    data = b"\0" * 128 * 6
    for strict, leaps in ((False, True), (True, False)):
        pool, p = {}, TINY
        leap_file(data, pool, p, HintParams(strict_rwt=strict), "RWT")
        got = leap_file(data, pool, p, HintParams(strict_rwt=strict), "RWT")
        assert any(c[AT["mode"]] == "leap" for c in got) == leaps


def test_presets_are_checked():
    for bad in ((40, 80, 128, 32), (64, 80, 64, 32), (64, 80, 128, 33)):
        with pytest.raises(ValueError):
            ChunkParams(*bad)
    assert STANDARD.bits == 12


def test_roller_crosses_blocks():
    data = text(200_000, 21)
    arr = np.frombuffer(data, np.uint8)
    whole = [(o, o + s) for o, s, _ in choose_boundaries(positions(arr, SMALL), len(data), SMALL)]
    r, start, got = Roller(arr, SMALL), 0, []
    while start < len(data):
        end, _ = r.next_boundary(start)
        got.append((start, end))
        start = end
    assert got == whole


@pytest.mark.parametrize("method", ["regular", "fixed", "FF", "RWT", "MT", "FPT"])
def test_files_in_pieces_are_cut_like_whole_ones(method, monkeypatch):
    """A file that comes in pieces is never held as a whole, and its chunks, costs and hints are those of the whole file."""
    from leapchunk.functions import kernel

    rng = np.random.default_rng(5)
    old = rng.integers(0, 256, 60_000, np.uint8).tobytes()
    files = [old, old[:20_000] + b"new" * 9 + old[20_000:] + bytes(3000), b"", old[:100], old + old]
    monkeypatch.setattr(kernel, "WINDOW", 1500)
    seen = []

    def rows(cut_up):
        pool, out = {}, []
        for f in files:
            given = (f[k : k + 700] for k in range(0, len(f), 700)) if cut_up else f
            if method == "regular":
                out.append(list(kernel.cdc_rows(given, TINY)))
            elif method == "fixed":
                out.append(list(kernel.fixed_rows(given, TINY.avg_size)))
            else:
                out.append(list(kernel.leap_rows(given, pool, TINY, HintParams(), method)))
        return out

    whole = rows(False)
    part = kernel.Part
    monkeypatch.setattr(kernel, "Part", lambda data, at, limit: seen.append(len(data)) or part(data, at, limit))
    assert rows(True) == whole
    assert 0 < max(seen) < 4000


# -- versions of one file: sums of the kernels' rows without chunking again what is kept ---------------------------


@pytest.mark.parametrize("name", ["rabin", "gear"])
@pytest.mark.parametrize("kind,share", [("id", 0.016), ("id", 0.32), ("overwrite", 0.08)])
def test_versions_sum_up_to_the_rows_of_the_kernels(name, kind, share, monkeypatch):
    from leapchunk.functions import versions
    from leapchunk.operators.summary import Tally
    from leapchunk.params import ACCEPT, SMALL_WIDE
    from leapchunk.plans import workload

    rng = np.random.default_rng(7)
    content = b"".join([rng.integers(97, 105, 30_000).astype(np.uint8).tobytes(), b"abcd " * 900, bytes(3000), rng.integers(0, 256, 20_000).astype(np.uint8).tobytes()])
    content += content[4000:9000] + b"tail"
    hashed = []
    positions = versions.positions
    monkeypatch.setattr(versions, "positions", lambda data, p: hashed.append(len(data)) or positions(data, p))
    for p in (SMALL.with_hash(name), SMALL_WIDE.with_hash(name)):
        hashed.clear()
        slots, made, kept = len(content) // p.avg_size, [content], [[]]
        for edits in workload.block_plan("c", kind, share, 1.0, 6, 0, len(content), p.avg_size):
            kept.append(workload.kept_spans(len(made[-1]), edits, slots, 16))
            made.append(workload.apply_edits(made[-1], edits, slots, 16))
            assert all(made[-1][a : a + n] == made[-2][b : b + n] for a, b, n in kept[-1])
        methods = ("regular", *ACCEPT, "RWT/1")
        chunks, hints, begun = versions.Chunks(False), HintParams(k=3), []
        for shift in (0, len(methods)):
            # another chain of the same first version goes on from it
            tracks = versions.chunk_versions(zip(made, kept), {m: 1 << shift + b for b, m in enumerate(methods)}, chunks, p, hints, begun)
        if share == 0.016:
            assert sum(hashed) < 2 * sum(map(len, made)) / 3
        cut = {}
        for bit, (m, t) in enumerate(zip(methods, tracks)):
            want, pool, (accept, _, k) = Tally(4, cut, bit), {}, m.partition("/")
            for c in made:
                want.add(list(cdc_rows(c, p, show=bytes)) if m == "regular" else list(leap_rows(c, pool, p, HintParams(k=int(k) if k else 3), accept, show=bytes)))
            assert t.record(4) == (want.sums, want.hits, want.tries), m
        assert {d: (n, x & 63, x >> 6) for d, n, x in chunks.rows()} == {d: (x >> 8, x & 255, x & 255) for d, x in cut.items()}


def test_versions_that_grow(monkeypatch):
    from leapchunk.functions import versions

    content = np.random.default_rng(3).integers(97, 100, 60_000).astype(np.uint8).tobytes()
    ends = [0, 50, 9000, 9000, 30_000, 60_000]
    for digests in (False, True):
        monkeypatch.setattr(versions, "LOOK", 16 if digests else 4096)
        view = memoryview(content)
        kept = [[], *[[(0, 0, n)] for n in ends[:-1]]]
        tracks = versions.chunk_versions(zip([view[:n] for n in ends], kept), {"regular": 1, "MT": 2}, versions.Chunks(digests), SMALL, HintParams())
        pool = {}
        rows = [[r for n in ends for r in cdc_file(content[:n], SMALL)], [r for n in ends for r in leap_file(content[:n], pool, SMALL, HintParams(), "MT")]]
        for t, r in zip(tracks, rows):
            assert (t.sums["chunks"], t.sums["n_bytes"], t.sums["bytes_rolled"]) == (len(r), sum(x[2] for x in r), sum(x[8] for x in r))


# -- distinct chunks as columns, digests of many messages, parts of a file ------------------------------------------


def test_distinct_chunks_are_joined_whatever_their_order(monkeypatch):
    from leapchunk.functions import distinct

    monkeypatch.setattr(distinct, "WAITING", 50)
    rng = np.random.default_rng(5)
    # digests that are alike in their first bytes, too
    keys = [rng.bytes(20) for _ in range(80)] + [bytes(8) + bytes([k % 3]) + rng.bytes(11) for k in range(40)]
    want, held, told = {}, distinct.Distinct(), []
    for _ in range(60):
        some = [keys[k] for k in rng.integers(0, len(keys), 9)]
        masks = [1 << int(b) for b in rng.integers(0, 62, 9)]
        held.add(some, [len(k) + k[9] for k in some], masks)
        assert len(held) <= 2 * len(keys) + 50
        for k, m in zip(some, masks):
            want[k] = want.get(k, 0) | m
        if rng.random() < 0.1:
            told += held.packed(7)
    told += held.packed(7)
    assert not list(held.packed(7))
    got = {}
    for bucket in range(7):
        parts = [data for b, data in told if b == bucket]
        if not parts:
            continue
        fp, length, mask = distinct.joined([distinct.unpack(p) for p in parts])
        got |= {f.tobytes(): (int(n), int(m)) for f, n, m in zip(fp, length, mask)}
        assert len(fp) == len({f.tobytes() for f in fp})
        assert sum(t[2] for t in distinct.totals(parts)) == len(fp) and sum(t[1] for t in distinct.totals(parts)) == int(length.sum())
    assert got == {k: (20 + k[9], m) for k, m in want.items()}


def test_digests_of_numbered_messages():
    import hashlib

    from leapchunk.functions.digests import numbered_heads

    for heads in ([b"42|id-1.6-1|12|3|", b"", b"x" * 50], [b"y" * 60, b"z"], []):
        for n in (0, 1, 10, 11, 1024, 9000):
            want = [[int(hashlib.md5(h + str(k).encode()).hexdigest()[:16], 16) for k in range(n)] for h in heads]
            assert numbered_heads(heads, n).tolist() == want


def test_all_versions_of_a_block_are_ranked_together(monkeypatch):
    """One pass of digests for the edits of all versions, which are those of the ranking by whole digests."""
    import hashlib

    from leapchunk.plans import workload

    asked = []
    plain = workload.numbered_heads
    monkeypatch.setattr(workload, "numbered_heads", lambda heads, n: asked.append(len(heads)) or plain(heads, n))
    got = workload.block_plan("c", "id", 0.1, 0.5, 6, 3, 100_000)
    assert asked == [5]
    for g, edits in enumerate(got, 1):
        first = sorted((hashlib.md5(f"42|c|3|{g}|{k}".encode()).hexdigest(), k) for k in range(195))[:39]
        assert [(k, d) for k, _, d in edits] == [(k, d) for d, k in first]


@pytest.mark.parametrize("method", ["regular", "FF", "RWT", "MT", "FPT"])
def test_a_file_in_parts_up_to_any_end(method):
    """Chunks up to a limit, then the rest up to an earlier end, are those of the file that ends there."""
    from leapchunk.functions.kernel import Place

    rng = np.random.default_rng(11)
    content = rng.integers(97, 100, 9000).astype(np.uint8).tobytes()
    content = content + content[500:6000] + bytes(2000) + content[3000:]
    rows = (lambda c, pool, *at: list(cdc_rows(c, SMALL, bytes, *at))) if method == "regular" else (lambda c, pool, *at: list(leap_rows(c, pool, SMALL, HintParams(), method, bytes, *at)))
    plain = lambda some: [r[2:5] + r[6:] for r in some]
    done, pool, place = [], {}, Place()
    for end in (0, 100, 400, 401, 9000, 9000, 12_345, 16_500, 18_000, len(content)):
        done += rows(content, pool, place, max(place.start, end - SMALL.max_size + 1))
        before = {k: v.items[:] for k, v in pool.items()}
        tail = rows(memoryview(content)[:end], Overlay(pool), place.copy(), end)
        assert {k: v.items for k, v in pool.items()} == before
        assert plain(done + tail) == plain(rows(content[:end], {}))
