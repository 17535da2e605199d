"""The ten operators against the libraries, brute force and planted cases; odd rows for each."""

import base64
import collections
import hashlib
import html
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

_tokenizer_assets = pytest.importorskip("leapchunk._tokenizer_assets")

from leapchunk.llm import byte_bpe, html_text, kneser_ney, language, merkle, packing, quality_rules, simhash, substring_dedup, token_counts  # noqa: E402
from leapchunk.llm.common import Scratch  # noqa: E402
from leapchunk.llm.queries import QUERIES  # noqa: E402

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
WORDS = "the of and to in was that for on with alpha beta gamma delta stone river cloud paper".split()


def prose(n, seed):
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) + str(r.randrange(30)) * (r.random() < 0.5) for _ in range(n))


ODD = [None, "", " ", "\n\n\t ", "one", "one", "a  b ▁ c▁", "x" * 5000, "\x00\x1c\x85 nbsp here", "🙂🙂 é É é İ ſ", "<s> <|endoftext|> <unk>", "don't I'LL 12 345", "line\nline\nline\n\n", "é" * 300 + " " * 90 + "!"]


def frame(spark, texts, lang="en"):
    rows = [(i, t, lang, "s", None if t is None else len(t)) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS).withColumn("n_tokens", F.lit("clash")).withColumn("length", F.lit(-1)).withColumn("kept", F.lit("x"))


def empty(spark):
    return spark.createDataFrame([], DOCS)


def random_texts(n, seed=1):
    r = random.Random(seed)
    return ["".join(r.choice("ab cé\n\t.'sS🙂1▁  z!") for _ in range(r.randint(0, 60))) for _ in range(n)]


# -- 1 ------------------------------------------------------------------------------------------------


def test_merkle_next_document_and_edits(spark):
    texts = [*ODD, prose(300, 1), prose(300, 2)]
    rows = {r.doc_id: r for r in merkle.edited_fingerprints(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        t, nx = t or "", texts[(i + 1) % len(texts)] or ""
        half = len(t) // 2
        assert rows[i].n_chars == len(t)
        assert rows[i].edited_sha256 == hashlib.sha256((t[: len(t) - half] + nx[:half]).encode()).hexdigest()
    assert rows[4].fingerprint == rows[5].fingerprint != rows[6].fingerprint
    assert rows[len(texts) - 2].near_edited > 0.2 > rows[len(texts) - 2].near_next


def next_texts(rows):
    """(id, text) and the next row's text, in the order of (id, digest); null ids come first."""
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, hashlib.md5((r[1] or "").encode()).hexdigest()))
    return sorted((i or 0, t or "", order[(k + 1) % len(order)][1] or "") for k, (i, t) in enumerate(order))


@pytest.mark.parametrize("most", [16_384, 5])
@pytest.mark.parametrize("ids", [[0, 1, 5, 5, 900, 901, 902, 50_000, 50_001], [*range(300), 10**15], [7] * 120 + [None] * 80 + [*range(0, 60, 2)], [3]])
def test_merkle_blocks_with_gaps_and_repeats(spark, ids, most):
    rows = [(i, f"text {k} of the table") for k, i in enumerate(ids)]
    got = merkle.with_next(spark.createDataFrame(rows, "doc_id bigint, text string"), block_rows=2, most_blocks=most)
    assert sorted((r.doc_id or 0, r.text, r.next_text) for r in got.collect()) == next_texts(rows)


def test_merkle_blocks_stay_small_beside_an_outlier(spark):
    d = spark.createDataFrame([(i, "t") for i in [*range(2000), 10**15]], "doc_id bigint, text string")
    cuts = d.agg(F.percentile_approx("doc_id", [k / 20 for k in range(1, 20)], 400)).first()[0]
    sizes = d.groupBy(merkle.Blocks(cuts).of(F.col("doc_id"), F.lit(""))).count().collect()
    assert max(r["count"] for r in sizes) < 250


def plain_tree(text):
    """{section: {paragraph: leaves}} of a text, without Spark."""
    md5 = lambda x: hashlib.md5(x.encode()).hexdigest()
    sections, now = [], []
    paragraphs = (text or "").split("\n")
    for k, p in enumerate(paragraphs):
        now.append((md5(p), [md5(x)[:12] for x in re.findall(r"[^.!?]{1,96}[.!?]*|[.!?]+", p)]))
        if md5(p)[0] in "01" or k == len(paragraphs) - 1:
            sections.append(tuple((d, tuple(x)) for d, x in now))
            now = []
    return sections


def plain_likeness(a, b):
    """Share of equal leaves found on the way down, with sets."""
    if (a or "") == (b or ""):
        return 1.0
    sa, sb = set(plain_tree(a)), set(plain_tree(b))
    pa, pb = ({p for s in x - y for p in s} for x, y in ((sa, sb), (sb, sa)))
    la, lb = ({leaf for p in x - y for leaf in p[1]} for x, y in ((pa, pb), (pb, pa)))
    whole = sum(len(p[1]) for s in sa & sb for p in s) + sum(len(p[1]) for p in pa & pb)
    return (whole + len(la & lb)) / (whole + len(la | lb)) if whole + len(la | lb) else 0.0


def test_merkle_likeness_descends_the_tree(spark):
    lines = [f"Paragraph {k} begins here. It goes on, and ends {k % 7}." for k in range(60)]
    a = "\n".join(lines)
    texts = [a, a.replace("Paragraph 31", "Another 31"), "\n".join([*lines[:20], "Put in between.", *lines[20:]]), "\n".join(lines[::-1]), *ODD, prose(300, 1)]
    rows = [r.near_next for r in sorted(merkle.edited_fingerprints(frame(spark, texts)).collect(), key=lambda r: r.doc_id)]
    assert rows == pytest.approx([plain_likeness(t, texts[(i + 1) % len(texts)]) for i, t in enumerate(texts)])
    assert rows[0] > 0.95 and rows[1] > 0.9


def test_merkle_locates_edits(spark):
    lines = [f"paragraph {k}. It goes on." for k in range(40)]
    a = "\n".join(lines)
    trees = lambda t: merkle.fingerprint(spark.createDataFrame([(1, t), (2, "same")], "doc_id bigint, text string"))
    diff = lambda b: [(r.doc_id, r.removed, r.added) for r in merkle.branch_diff(trees(a), trees(b)).collect()]
    assert diff(a.replace("paragraph 21.", "another 21.")) == [(1, [21], [21])]
    # an inserted paragraph marks itself, not those after it
    assert diff("\n".join([*lines[:13], "new one.", *lines[13:]])) == [(1, [], [13])]
    assert diff("\n".join(lines[:5] + lines[6:])) == [(1, [5], [])] and diff(a) == []
    assert merkle.fingerprint(empty(spark)).count() == 0 and merkle.edited_fingerprints(empty(spark)).count() == 0


# -- 2, 3 ---------------------------------------------------------------------------------------------


def test_token_counts_agree_with_the_library(spark):
    import sentencepiece

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    texts = [*ODD, *random_texts(300), prose(500, 3)]
    rows = {r.doc_id: r for r in token_counts.count_tokens(frame(spark, texts), path, limit=100).collect()}
    for i, t in enumerate(texts):
        n = len(sp.encode(t or "", num_threads=1))
        assert (rows[i].n_tokens, rows[i].n_bytes, rows[i].over_limit) == (n, len((t or "").encode()), n > 100)
    assert token_counts.count_tokens(empty(spark), path).count() == 0
    assert len(token_counts.counter(path).whole) > 10_000


def test_byte_bpe_agrees_with_the_library(spark):
    import tiktoken

    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    lib = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    texts = [*ODD, *random_texts(300, 2), prose(400, 4), "abcab" * 60]
    rows = {r.doc_id: r for r in byte_bpe.encode_digests(frame(spark, texts), path, _tokenizer_assets.PATTERN).collect()}
    for i, t in enumerate(texts):
        ids = lib.encode_ordinary(t or "")
        assert rows[i].n_tokens == len(ids) and rows[i].ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert rows[i].decoded_sha256 == hashlib.sha256((t or "").encode()).hexdigest()
    small = frame(spark, texts[:20])
    back = byte_bpe.decode_ids(byte_bpe.encode_ids(small, path, _tokenizer_assets.PATTERN), path, _tokenizer_assets.PATTERN)
    assert {r.doc_id: bytes(r.decoded).decode() for r in back.collect()} == {i: t or "" for i, t in enumerate(texts[:20])}
    assert byte_bpe.encode_digests(empty(spark), path, _tokenizer_assets.PATTERN).count() == 0


def test_segment_tree_rows_and_single_tree_agree():
    e = byte_bpe.encoder(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)
    r = random.Random(5)
    pieces = ["".join(r.choice("thenr aéio") for _ in range(r.randint(1, 30))).encode() for _ in range(300)]
    assert e.merge_rows(pieces, 64) == [e.merge_one(p) for p in pieces]


# -- 4 ------------------------------------------------------------------------------------------------


def test_pieces_agree_with_the_library():
    path = _tokenizer_assets.path("word_bpe_49k.json")
    t = packing.tokenizer(path)
    for x in [y or "" for y in ODD] + random_texts(300, 3) + ["Ça ÉTÉ, straße! DON'T l'été", "a<|endoftext|>b ...,,;"]:
        assert t.encode_batch([x])[0] == np.array(t.tok.encode(x, add_special_tokens=False).ids, "<u4").tobytes(), x


def test_packing_is_gapless_and_certified(spark):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    texts = [*ODD, *(prose(n, n) for n in range(5, 120)), prose(900, 9)]
    packed = packing.pack(packing.pieces_of(frame(spark, texts), path, capacity=256), capacity=256, per_partition=40).collect()
    by = collections.defaultdict(list)
    for r in packed:
        by[r.sequence_id].append((r.offset, r.length))
    for parts in by.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= 256
    tok = packing.tokenizer(path).tok
    got = collections.defaultdict(list)
    for r in packed:
        got[r.doc_id].append((r.piece, r.start, r.length, r.ids_crc32))
    for i, t in enumerate(texts):
        ids = np.array([*tok.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        assert sorted(got[i]) == [(k, s, len(ids[s : s + 256]), zlib.crc32(ids[s : s + 256].tobytes())) for k, s in enumerate(range(0, len(ids), 256))]
    lengths = np.array([r.length for r in packed])
    assert packing.lower_bound(lengths, 256) <= len(by) <= packing.lower_bound(lengths, 256) + 3
    assert packing.pack(packing.pieces_of(empty(spark), path)).count() == 0


def test_partitions_without_certificate_exchange(spark):
    r = random.Random(3)
    lengths = [r.choice([*range(8, 30), 40, 51, 62]) for _ in range(3000)]
    for ids in ([*range(3000)], [None] * 3000):  # whatever the ids are, pieces spread
        d = spark.createDataFrame([(i, 0, n) for i, n in zip(ids, lengths)], "other_id bigint, piece int, length bigint")
        rows = packing.pack(d, capacity=100, per_partition=50).collect()
        fill = collections.Counter()
        for x in rows:
            fill[x.sequence_id] += x.length
        assert sorted(x.length for x in rows) == sorted(lengths) and max(fill.values()) <= 100
        assert max(x["round"] for x in rows) > 0 and {x["round"] for x in rows} >= {0}
        # what closed in the first round is a certified partition or a full bin
        assert all(x.bins == x.bound or fill[x.sequence_id] >= 99 for x in rows if x["round"] == 0)
        once = packing.best_fit_decreasing(np.array(lengths), 100)[2]
        assert packing.lower_bound(np.array(lengths), 100) <= len(fill) <= 1.02 * once


def test_long_words_are_not_cached():
    path = _tokenizer_assets.path("word_bpe_49k.json")
    t = packing.ChunkTokenizer(path, cache_bytes=20_000)
    long = "漢字" * 500
    for k in range(50):
        x = f"{long}{k} word{k} {'ab' * 60}{k}"
        assert t.encode_batch([x])[0] == np.array(t.tok.encode(x, add_special_tokens=False).ids, "<u4").tobytes()
        assert max(map(len, t.cache)) <= packing.LONGEST and t.held < 60_000
    e = byte_bpe.SegmentTreeBpe(byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")), _tokenizer_assets.PATTERN, cache_bytes=20_000)
    for k in range(50):
        e.digests([f"{long}{k} word{k}"])
        assert all(len(c) <= byte_bpe.LONGEST for c in e.cache) and e.held < 40_000


def test_lower_bound_and_best_fit():
    assert packing.lower_bound(np.array([6, 6, 6]), 10) == 3  # sizes alone would allow two
    assert packing.lower_bound(np.array([4, 4, 4]), 10) == 2
    assert packing.best_fit_decreasing(np.array([6, 4, 7, 3]), 10)[2] == 2
    r = np.random.default_rng(1)
    for _ in range(30):
        lengths = r.integers(1, 101, 200)
        bins, offsets, n = packing.best_fit_decreasing(lengths, 100)
        assert np.bincount(bins, weights=lengths).max() <= 100 and packing.lower_bound(lengths, 100) <= n


# -- 5 ------------------------------------------------------------------------------------------------


def plain_simhash(text, k=3):
    words = re.findall(rb"[^\x20\x09-\x0D]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (text or "").encode()))
    shingles = [b" ".join(words[i : i + k]) for i in range(max(1, len(words) - k + 1))] if words else []
    hs = [xxhash.xxh64(s, seed=42).intdigest() for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def groups_of(fps):
    root = list(range(len(fps)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, j in zip(*np.nonzero(np.bitwise_count(fps[:, None] ^ fps[None, :]) <= 2)):
        a, b = find(i), find(j)
        root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(fps))]


def test_simhash_groups_against_all_pairs(spark):
    texts = [*ODD, prose(300, 1), prose(300, 1) + " end", prose(300, 1).upper(), *(prose(200, 7 + k % 3) + f" {k}" for k in range(30))]
    rows = {r.doc_id: r for r in simhash.near_duplicates(frame(spark, texts)).collect()}
    fps = np.array([plain_simhash(t) for t in texts], np.uint64)
    want = groups_of(fps)
    assert [(rows[i].fp & (1 << 64) - 1, rows[i].component_id) for i in range(len(texts))] == list(zip(fps.tolist(), want))
    assert simhash.near_duplicates(empty(spark)).count() == 0


@pytest.mark.parametrize("small", [64, 2])
def test_golay_links_connect_what_all_pairs_connect(spark, small):
    r = np.random.default_rng(3)
    base = r.integers(0, 1 << 63, 40).astype(np.uint64)
    fps = [*base]
    for b in base[:10]:
        for _ in range(25):
            b = b ^ np.uint64(1 << int(r.integers(64))) ^ np.uint64(1 << int(r.integers(64)))
            fps.append(b)
    fps = np.unique(np.array(fps, np.uint64))
    d = spark.createDataFrame([(int(x),) for x in fps.view(np.int64)], "fp bigint")
    scratch = Scratch(spark, "test")
    roots = {x.node: x.root for x in simhash.components(simhash.links(d, scratch, small=small), scratch).collect()}
    own = [roots.get(int(x), int(x)) for x in fps.view(np.int64)]
    want = groups_of(fps)
    assert len(set(zip(own, want))) == len(set(own)) == len(set(want))


@pytest.mark.parametrize("small", [64, 3])
def test_similar_texts_against_all_pairs(spark, monkeypatch, small):
    r = random.Random(4)
    given = simhash.band_pairs
    monkeypatch.setattr(simhash, "band_pairs", lambda d, s, x: given(d, s, x, small))
    base = [prose(120, k).split() for k in range(12)]
    texts = [" ".join(b) for b in base]
    for b in base:
        for edits in (0, 1, 1, 2, 3, 6, 20):
            c = list(b)
            for _ in range(edits):
                c[r.randrange(len(c))] = f"new{r.randrange(1000)}"
            texts.append("  ".join(c).upper() if edits == 0 else " ".join(c))
    texts += ODD
    rows = {x.doc_id: x.component_id for x in simhash.similar_texts(frame(spark, texts)).collect()}
    words = [(t or "").encode().lower().split() for t in texts]
    sets = [{tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for w in words]
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                root[max(find(i), find(j))] = min(find(i), find(j))
    want = [find(i) for i in range(len(texts))]
    assert len(set(want)) < len(texts) - 40
    # in large buckets a text meets the least one of each band only
    assert [rows[i] for i in range(len(texts))] == want if small == 64 else sum(rows[i] == w for i, w in enumerate(want)) > 0.9 * len(want)


def edited_copies(n, edits, seed):
    """A text and copies of it, each with words of its own: many are near the original and fewer near each other."""
    r = random.Random(seed)
    base = [f"w{r.randrange(5000)}" for _ in range(200)]
    out = [base]
    for k in range(n):
        c = list(base)
        for at in r.sample(range(200), edits):
            c[at] = f"new{k}x{at}"
        out.append(c)
    return [" ".join(c) for c in out]


def groups_by_all_pairs(texts):
    words = [t.split() for t in texts]
    sets = [{tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for w in words]
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if root[i] != root[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                a, b = sorted((root[i], root[j]))
                root = [a if x == b else x for x in root]
    return root


@pytest.mark.parametrize("copies, tile", [(60, 512), (400, 512), (400, 30)])
def test_large_groups_of_near_copies_against_all_pairs(spark, monkeypatch, copies, tile):
    monkeypatch.setattr(simhash, "TILE", tile, raising=False)
    texts = edited_copies(copies, 4, 5) + edited_copies(20, 12, 6)
    random.Random(7).shuffle(texts)
    want = groups_by_all_pairs(texts)
    rows = {x.doc_id: x.component_id for x in simhash.similar_texts(frame(spark, texts)).collect()}
    assert max(collections.Counter(want).values()) > 0.6 * copies
    assert [rows[i] for i in range(len(texts))] == want


def test_golay_code_is_perfect():
    counts = sum(np.bincount(simhash.nearest_codeword(np.arange(k << 20, k + 1 << 20)), minlength=4096) for k in range(8))
    assert len(counts) == 4096 and (counts == 2048).all()
    words = np.random.default_rng(1).integers(0, 1 << 23, 2000)
    rest, of = simhash.syndromes()
    codeword = words ^ of[rest[words >> 11] ^ words & 2047]
    assert (np.bitwise_count(words ^ codeword) <= 3).all() and not (rest[codeword >> 11] ^ codeword & 2047).any()
    assert (simhash.golay_keys(np.arange(1000)) >= 0).sum(1).max() <= 6


def test_components_of_a_chain(spark):
    n = 60
    e = spark.createDataFrame([(i, i + 1) for i in range(n)], "a bigint, b bigint")
    scratch = Scratch(spark, "test")
    assert {(r.node, r.root) for r in simhash.components(e, scratch).collect()} == {(i, 0) for i in range(1, n + 1)}


def test_keep_one(spark):
    docs = spark.createDataFrame([(3, prose(100, 1), "en", "s", 1), (1, prose(100, 1), "en", "s", 1), (1, prose(100, 1), "en", "s", 1), (2, prose(100, 2), "en", "s", 1)], DOCS)
    out = simhash.keep_one(docs)
    assert sorted(r.doc_id for r in out.collect()) == [1, 2] and out.columns == docs.columns


def test_keep_one_with_null_and_repeated_ids(spark):
    near = prose(100, 3)
    texts = [(None, prose(100, 1)), (None, prose(100, 2)), (None, near), (None, near + " end"), (7, prose(100, 4)), (7, prose(100, 5)), (7, prose(100, 5)), (8, prose(100, 6)), (None, prose(100, 6)), (None, None), (None, "")]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in texts], DOCS)
    got = sorted((r.doc_id or 0, r.text or "") for r in simhash.keep_one(docs).collect())
    assert [x for x in got if x[1] not in (near, near + " end")] == sorted([(0, texts[0][1]), (0, texts[1][1]), (7, texts[4][1]), (7, texts[5][1]), (8, texts[7][1]), (0, "")])
    assert len(got) == 7


# -- 6 ------------------------------------------------------------------------------------------------


def plain_units(t):
    raw = " ".join((t or "").split()).encode("utf-16-le")
    own = [int.from_bytes(raw[k : k + 2], "little") for k in range(0, len(raw), 2)]
    return ["<", "<", "<", *(0xFFFD if c in (0, 0xFFFE, 0xFFFF) else c for c in own), ">"]


def plain_model(texts):
    """Interpolated modified Kneser-Ney over characters, with dictionaries."""
    seqs = [plain_units(t) for t in texts]
    counts = {4: collections.Counter(tuple(s[i : i + 4]) for s in seqs for i in range(len(s) - 3))}
    for k in (3, 2, 1):
        counts[k] = collections.Counter(g[1:] for g in counts[k + 1])
    d, total, groups = {}, {}, {}
    for k in range(1, 5):
        n = collections.Counter(counts[k].values())
        if n[1] and n[2]:
            y = n[1] / (n[1] + 2 * n[2])
            raw = [j - (j + 1) * y * n[j + 1] / n[j] if n[j] else j * y for j in (1, 2, 3)]
            d[k] = [min(max(x, 0), j * 0.99) for j, x in zip((1, 2, 3), raw)]
        else:
            d[k] = [0.5, 0.75, 0.9]
        total[k], groups[k] = collections.Counter(), collections.defaultdict(float)
        for g, c in counts[k].items():
            total[k][g[:-1]] += c
            groups[k][g[:-1]] += d[k][min(c, 3) - 1]
    size = len(counts[1]) + 1

    def p(g):
        if not g:
            return 1 / size
        k, ctx = len(g), g[:-1]
        if not total[k][ctx]:
            return p(g[1:])
        c = counts[k][g]
        return max(c - d[k][min(c, 3) - 1] if c else 0, 0) / total[k][ctx] + groups[k][ctx] / total[k][ctx] * p(g[1:])

    return p


def test_perplexity_against_dictionaries(spark):
    good = [prose(60, k) for k in range(12)] + ["rare 🙂 and 🙃 \uffff"]
    tests = [*good[:2], good[-1], prose(50, 99), "ZZZ### QQQ", "", None, "é", "🙂", "🙃", "\U00020000\U000203e8"]
    scratch = Scratch(spark, "test")
    model = kneser_ney.build_model(spark.createDataFrame([(t,) for t in good], "text string"), scratch)
    rows = {r.doc_id: r for r in kneser_ney.score(frame(spark, tests), model).collect()}
    p = plain_model(good)
    for i, t in enumerate(tests):
        s = plain_units(t)
        want = np.exp(-np.mean([np.log(p(tuple(s[k : k + 4]))) for k in range(len(s) - 3)]))
        assert rows[i].perplexity == pytest.approx(want, rel=1e-9), t
    # all probabilities after a context sum to one, the unseen character included
    seen = {c for t in good for c in plain_units(t)[3:]}
    ctx = tuple(map(ord, "the"))
    assert sum(p((*ctx, c)) for c in seen) + p((*ctx, 60000)) == pytest.approx(1)


def test_classifier_against_dictionaries(spark, monkeypatch):
    """Perplexities, thresholds and verdicts of every row, over several batches and languages."""
    monkeypatch.setattr(kneser_ney, "BATCH_CHARS", 3000)
    texts = [prose(40 + k % 5, k) for k in range(30)] + [" ".join(random.Random(k).choice(TONGUES["fr"]) for _ in range(40)) for k in range(20)] + ["Q#" * 60, "zz yy " * 30, None, prose(40, 3)]
    langs = ["en"] * 30 + ["fr"] * 20 + ["en", "fr", "de", None]
    docs = spark.createDataFrame([(i, t, x) for i, (t, x) in enumerate(zip(texts, langs))], "doc_id bigint, text string, lang string")
    trusted = [*range(0, 20), *range(30, 42)]
    labels = spark.createDataFrame([(i, 1, 0) for i in trusted] + [(25, 1, 1), (26, 0, 0)], "doc_id bigint, quality int, toxic int")
    p = plain_model([texts[i] for i in trusted])

    def perplexity(t):
        s = plain_units(t)
        return len(s) - 3, float(np.exp(-np.mean([np.log(p(tuple(s[k : k + 4]))) for k in range(len(s) - 3)])))

    rates = [perplexity(t) for t in texts]
    limits = {}
    for lang in ("en", "fr"):
        own = sorted(rates[i][1] for i in trusted if langs[i] == lang)
        q50, q90 = (own[max(0, int(np.ceil(q * len(own))) - 1)] for q in (0.5, 0.9))
        limits[lang] = q90 + kneser_ney.MARGIN * (q90 - q50)
    for r in kneser_ney.classify(docs, labels).collect():
        n, want = rates[r.doc_id]
        assert r.n_units == n and r.perplexity == pytest.approx(want, rel=1e-9)
        if langs[r.doc_id] not in limits:
            assert r.threshold is None and r.kept
        else:
            assert r.threshold == pytest.approx(limits[langs[r.doc_id]] * np.exp(kneser_ney.SHORT / np.sqrt(n)), rel=1e-9)
            assert r.kept == (want <= r.threshold)
    kept = {r.doc_id for r in kneser_ney.keep_good(docs, labels).collect()}
    assert not {50, 51} & kept and set(trusted) <= kept


def test_classifier_rejects_junk_and_keeps_clean(spark):
    texts = [prose(80, k) for k in range(60)] + ["".join(random.Random(k).choice("#$%&*QXZ|!") for _ in range(400)) for k in range(5)] + [None, "the of and to", texts_repeat := prose(80, 1), texts_repeat]
    docs = frame(spark, texts)
    labels = spark.createDataFrame([(i, 1, 0) for i in range(40)] + [(60, 0, 0)], "doc_id bigint, quality int, toxic int")
    rows = {r.doc_id: r.kept for r in kneser_ney.classify(docs, labels).collect()}
    assert all(rows[i] for i in [*range(60), 66, 67, 68]) and not any(rows[i] for i in range(60, 66))
    kept = kneser_ney.keep_good(docs, labels)
    assert kept.count() == len(texts) - 6 and kept.columns == docs.columns
    assert kneser_ney.classify(docs, labels.limit(0)).where("not kept").count() == 0  # nothing trusted, nothing rejected
    assert kneser_ney.classify(empty(spark), labels).count() == 0


# -- 7 ------------------------------------------------------------------------------------------------

PAGE = """<!DOCTYPE html><html><head><title>t</title><style>p{}</style></head><body>
<header class="site-header"><a href="/">Home</a></header><nav><ul><li><a>One</a><li><a>Two</a></ul></nav>
<div class="cookie-notice">We use cookies <button>OK</button></div><form><label>Search</label><input></form>
%s<h1>A &amp; B</h1><p>First  paragraph &eacute; of\n the text, which is long enough to matter here.<p>Second <b>bold</b> paragraph<br>after a break, again with a fair number of words.</p>
<script>var x = "<p>no</p>";</script><div class="ad">Buy now</div><p>Short.</p><p>Third paragraph is as long as the others are, or nearly so.</p>%s
<aside>Related things</aside><section id="comments"><p>I think that this is a comment of a reader.</p></section><footer>&copy; 2024</footer></body></html>"""
MAIN = "A & B\nFirst paragraph é of the text, which is long enough to matter here.\nSecond bold paragraph\nafter a break, again with a fair number of words.\nShort.\nThird paragraph is as long as the others are, or nearly so."


@pytest.mark.parametrize("marks", [("<article>", "</article>"), ("<div class='post-content'>", "</div>"), ("<div>", "</div>")])
def test_main_text(marks):
    assert html_text.extract(PAGE % marks) == MAIN


def test_html_odd_pages(spark):
    pages = [None, "", "<p>", "<article><p>cut off <b", "plain text only", "<script>x", "<!-- never closed <p>a", "<p>a &am b &amp c &#233; &#x41;</p>", "<article></article>"]
    d = spark.createDataFrame([(i, "u", p, 1) for i, p in enumerate(pages)], "page_id bigint, url string, html string, n_chars int")
    rows = {r.page_id: r for r in html_text.extract_pages(d).collect()}
    assert [rows[i].text for i in range(5)] == ["", "", "", "cut off", "plain text only"]
    assert rows[7].text == html.unescape("a &am b &amp c é A") and all(r.n_chars == len(r.text) for r in rows.values())
    assert html_text.surge_and_dive([0, 0, 0, 50, 60, 0, 70, 0, 0, 0, 5], 20) == [(3, 7)]
    assert html_text.surge_and_dive([9, 9, 500, 9, 9, 9, 600, 9, 9], 100, 100) == [(2, 3), (6, 7)]
    assert html_text.extract("<article><p>one</p></article><p>aside, unmarked</p><article><p>two</p></article>") == "one\ntwo"


def test_broken_markup_takes_linear_time():
    import time

    for page in ("<p>text<a " + "\"" * 10_000, "<a " * 30_000, "<a href=\"" * 10_000, "<!--" * 30_000, "<![CDATA[" * 10_000, "<a ='" * 10_001, "</" * 30_000, "<p>a" * 20_000, "< " * 50_000, "<x" + " class" * 20_000 + ">y"):
        t = time.perf_counter()
        html_text.extract(page)
        assert time.perf_counter() - t < 5, page[:12]
    assert html_text.extract("<p>text<a " + "\"" * 999) == "text" and html_text.extract("<p>1 < 2 and 3 <4</p>") == "1 < 2 and 3 <4"


def plain_stretches(weights, surge, dive, window=3):
    """Every block on its own: lines over the dive that a chain of blocks over it ties to a block over the surge."""
    sums = [sum(weights[k : k + window]) for k in range(len(weights))]
    out = []
    for k, w in enumerate(weights):
        if not any(x > dive for x in sums[k : k + 1]):
            continue
        a = k
        while a and sums[a - 1] > dive:
            a -= 1
        b = k
        while b + 1 < len(sums) and sums[b + 1] > dive:
            b += 1
        heavy = [j for j in range(a, b + 1) if weights[j] > dive]
        if max(sums[a : b + 1]) > surge and heavy and heavy[0] <= k <= heavy[-1]:
            out.append(k)
    return out


def test_line_blocks_against_brute_force():
    r = random.Random(8)
    for _ in range(500):
        weights = [r.choice([0, 0, 0, 3, 30, 200]) for _ in range(r.randint(0, 30))]
        surge, dive = r.choice([(50, 0), (220, 0), (40, 40)])
        got = [k for a, b in html_text.surge_and_dive(weights, surge, dive) for k in range(a, b)]
        assert got == plain_stretches(weights, surge, dive)


@pytest.mark.parametrize("marks", [True, False])
def test_made_up_pages(marks):
    """Pages put together from furniture and an article whose lines are known."""
    r = random.Random(9)
    for n in range(200):
        words = lambda a, b: " ".join(r.choice(WORDS) for _ in range(r.randint(a, b)))
        lines = [words(4, 60) for _ in range(r.randint(1, 12))]
        furniture = ['<nav><ul><li><a href="#">%s</a></li></ul></nav>', '<aside class="x"><p>%s</p></aside>', '<div class="cookie-notice">%s</div>', '<div id="comments"><p>%s</p></div>', "<footer>%s</footer>", "<script>%s</script>", "<form><p>%s</p></form>", "<!-- %s -->"]
        some = lambda: "".join(r.choice(furniture) % words(1, 40) for _ in range(r.randint(0, 4)))
        body = "".join(r.choice(["<p>%s</p>", "<p>%s", "<h2>%s</h2>", "<div>%s</div>", "<ul><li>%s</ul>"]) % x + (some() if r.random() < 0.2 else "") for x in lines)
        page = f"<html><head><title>t</title></head><body>{some()}{'<article>' if marks else '<section>'}{body}{'</article>' if marks else '</section>'}{some()}</body></html>"
        assert html_text.extract(page) == "\n".join(lines), n


# -- 8 ------------------------------------------------------------------------------------------------


def plain_removal(texts, window):
    words = [re.findall(rb"[^\x20\x09-\x0D]+", (t or "").encode()) for t in texts]
    seen = collections.Counter(tuple(w[s : s + window]) for w in words for s in range(len(w) - window + 1))
    out = []
    for w in words:
        gone = set()
        for s in range(len(w) - window + 1):
            if seen[tuple(w[s : s + window])] > 1:
                gone.update(range(s, s + window))
        out.append((len(w), len(gone), hashlib.sha256(b" ".join(x for k, x in enumerate(w) if k not in gone)).hexdigest()))
    return out


def shared_passages(seed):
    r = random.Random(seed)
    passage = [prose(n, 100 + n) for n in (20, 40, 60)]
    out = []
    for k in range(40):
        parts = [prose(r.randint(0, 60), 1000 + k), r.choice(passage), prose(r.randint(0, 60), 2000 + k), r.choice([*passage, ""]), "ab cd " * r.choice([0, 0, 30])]
        out.append(" \n".join(parts))
    return [*out, out[0], out[0], *ODD]


@pytest.mark.parametrize("most", [(500, 2_000_000), (2, 2_000_000), (2, 210)])
def test_removal_against_all_windows(spark, monkeypatch, most):
    monkeypatch.setattr(substring_dedup, "MOST_SEGMENTS", most[0])
    given = substring_dedup.repeated_windows
    monkeypatch.setattr(substring_dedup, "repeated_windows", lambda d, s, w, g: given(d, s, w, g, most[0], most[1]))
    texts = shared_passages(1)
    rows = {r.doc_id: r for r in substring_dedup.removal_digests(frame(spark, texts), window=35).collect()}
    assert [(rows[i].n_words, rows[i].n_removed, rows[i].kept_sha256) for i in range(len(texts))] == plain_removal(texts, 35)


@pytest.mark.parametrize("window", [1, 5, 100, 500])
@pytest.mark.parametrize("most", [2_000_000, 3])
def test_removal_with_other_windows(spark, monkeypatch, window, most):
    given = substring_dedup.repeated_windows
    monkeypatch.setattr(substring_dedup, "repeated_windows", lambda d, s, w, g: given(d, s, w, g, 500, most))
    long = prose(1300, 77)
    texts = [*shared_passages(3)[:12], long, "x y " + long + " z", prose(300, 78) + " " + long[:7000], prose(700, 79), None]
    rows = {r.doc_id: r for r in substring_dedup.removal_digests(frame(spark, texts), window=window).collect()}
    assert [(rows[i].n_words, rows[i].n_removed, rows[i].kept_sha256) for i in range(len(texts))] == plain_removal(texts, window)


def test_suffix_automaton_counts_places():
    r = random.Random(2)
    for _ in range(50):
        seqs = [[r.choice("ab") for _ in range(r.randint(5, 25))] for _ in range(4)]
        times = [r.randint(1, 2) for _ in seqs]
        a = substring_dedup.SuffixAutomaton()
        for s, t in zip(seqs, times):
            a.add(s, t)
        a.finish()
        n = collections.Counter(tuple(s[i : i + 5]) for s, t in zip(seqs, times) for i in range(len(s) - 4) for _ in range(t))
        for s in seqs:
            assert a.repeated(s, 5) == [i for i in range(len(s) - 4) if n[tuple(s[i : i + 5])] > 1]


def test_strip_keeps_columns_and_untouched_texts(spark):
    p = prose(60, 5)
    docs = frame(spark, [f"start  one\n{p} \n end", f"other {p}", prose(80, 6) + " \n", None, p])
    out = {r.doc_id: r for r in substring_dedup.strip_repeats(docs).collect()}
    assert [out[i].text for i in range(5)] == ["start  one \n end", "other", prose(80, 6) + " \n", None, ""]
    assert substring_dedup.strip_repeats(docs).columns == docs.columns and out[0].n_chars == len(out[0].text) and out[3].n_chars is None
    assert substring_dedup.removal_digests(empty(spark)).count() == 0


# -- 9 ------------------------------------------------------------------------------------------------


def plain_measures(t):
    words = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    tri = collections.Counter(zip(words, words[1:], words[2:]))
    hit = {k + j for k in range(len(words) - 2) if tri[tuple(words[k : k + 3])] > 1 for j in range(3)}
    lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(hit)


def test_quality_measures_and_verdicts(spark):
    clean = " ".join(["the river and the stone of the cloud was"] * 1 + [prose(80, 3)])
    texts = [*ODD, clean, "a b c " * 40, clean.replace(" ", "### "), clean.upper(), "\n".join(["one line of the page with words"] * 12), *random_texts(100, 4)]
    rows = {r.doc_id: r for r in quality_rules.judge(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        r = rows[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == plain_measures(t)
        assert r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words) and not (r.base_failed and r.kept)
    n = len(ODD)
    assert [rows[n + k].kept for k in range(5)] == [True, False, False, False, False] and "symbols" in rows[n + 2].failed
    good = quality_rules.keep_good(frame(spark, texts))
    assert good.count() == sum(r.kept for r in rows.values()) and good.columns == frame(spark, texts).columns
    assert quality_rules.judge(empty(spark)).count() == 0
    plan = quality_rules.judge(frame(spark, texts))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Exchange" not in plan


# -- 10 -----------------------------------------------------------------------------------------------

TONGUES = {"en": "the and of that with this from which have there people".split(), "fr": "les des une dans pour avec être nous vous cette".split(), "de": "der die und nicht eine werden schön straße auch über".split()}


def test_languages(spark):
    r = random.Random(1)
    rows = [(k, " ".join(r.choice(TONGUES[lang]) for _ in range(60)), lang) for k, lang in enumerate(list(TONGUES) * 20)]
    labelled = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = language.train(labelled)
    mixed = " ".join(r.choice(TONGUES["en"]) for _ in range(200)) + " " + " ".join(r.choice(TONGUES["de"]) for _ in range(100))
    texts = [" ".join(r.choice(TONGUES[x]) for _ in range(30)) for x in TONGUES] + [mixed, None, "", "123 !!", "the"]
    d = spark.createDataFrame([(i, t, "zz") for i, t in enumerate(texts)], "doc_id bigint, text string, lang string")
    got = {x.doc_id: x for x in language.identify(d, model).collect()}
    assert [got[i].lang_pred for i in range(8)] == ["en", "fr", "de", "en", "und", "und", "und", "en"] and all(0 <= x.score <= 1 for x in got.values())
    share = language.mixtures(d.where("doc_id = 3"), model).first().languages
    assert set(share) == {"en", "de"} and 0.5 < share["en"] < 0.8
    none = language.train(labelled.limit(0))
    assert {x.lang_pred for x in language.identify(d, none).collect()} == {"und"}
    assert language.identify(empty(spark), model).count() == 0


def plain_mixture(text, counts, rounds=language.ROUNDS, penalty=language.PENALTY):
    """Mixture of languages by expectation-maximisation with lists and dictionaries; counts: language to bucket counts."""
    langs = sorted(counts)
    total = {x: sum(counts[x].values()) + 0.05 * language.BUCKETS for x in langs}
    grams = collections.Counter(language.trigrams(text).tolist())
    p = {g: [(counts[x][g] + 0.05) / total[x] for x in langs] for g in grams}
    size = sum(grams.values())

    def fit(some):
        share = [1 / len(some)] * len(some)
        for _ in range(rounds):
            new = [0.0] * len(some)
            for g, n in grams.items():
                mix = sum(s * p[g][k] for s, k in zip(share, some))
                for j, k in enumerate(some):
                    new[j] += n * share[j] * p[g][k] / mix / size
            moved = max(abs(a - b) for a, b in zip(share, new))
            share = new
            if moved < 1e-3:
                break
        return share, sum(n * np.log(sum(s * p[g][k] for s, k in zip(share, some))) for g, n in grams.items())

    chosen = [max(range(len(langs)), key=lambda k: fit([k])[1])]
    share, value = fit(chosen)
    every, most = fit(list(range(len(langs))))
    price = penalty * np.log2(size + 1)
    if most - value > price:
        for k in sorted(range(len(langs)), key=lambda k: -every[k]):
            if k not in chosen and every[k] >= 0.01:
                s, v = fit([*chosen, k])
                if v - value > price:
                    chosen, share, value = [*chosen, k], s, v
    return {langs[k]: s for k, s in zip(chosen, share)}


def test_mixtures_against_plain_lists(spark):
    r = random.Random(5)
    rows = [(k, " ".join(r.choice(TONGUES[lang]) for _ in range(50)), lang) for k, lang in enumerate(list(TONGUES) * 15)]
    copies = [(1000 + k, rows[0][1], "en") for k in range(40)]  # copies count once
    labelled = spark.createDataFrame(rows + copies, "doc_id bigint, text string, lang string")
    counts = {x: collections.Counter() for x in TONGUES}
    for text, lang in {(t, x) for _, t, x in rows}:
        counts[lang].update(language.trigrams(text).tolist())
    model = language.train(labelled)
    for _ in range(40):
        a, b = r.sample(list(TONGUES), 2)
        text = " ".join([r.choice(TONGUES[a]) for _ in range(r.randint(1, 80))] + [r.choice(TONGUES[b]) for _ in range(r.randint(0, 80))])
        want = plain_mixture(text, counts)
        got = model.proportions(text)
        assert set(got) == set(want) and all(got[x] == pytest.approx(want[x], abs=2e-3) for x in want)
        assert model.predict(text)[0] == min(want, key=lambda x: (-want[x], x))


def test_language_queries_hold_out(spark, sf):
    got = QUERIES["op10_language_id"](spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id").toPandas()
    assert (got.held_out == [zlib.crc32(str(i).encode()) % 4 == 2 for i in got.doc_id]).all()
    assert (got[got.held_out].lang_pred == got[got.held_out].lang).mean() > 0.95


def test_every_operator_has_its_query(spark, sf):
    assert {n.split("_")[0] for n in QUERIES} == {f"op{k}" for k in range(1, 11)}
    n = spark.read.parquet(f"{sf}/documents.parquet").count()
    for name, f in QUERIES.items():
        if not name.startswith(("op4", "op7")):
            assert f(spark, sf).count() == n, name


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert len(corpus_pipeline.STAGES) == 5
    first = corpus_pipeline.STAGES[0][1](spark, docs, sf)
    assert first.columns == docs.columns
    out = corpus_pipeline.run(spark, sf)
    assert {"doc_id", "piece", "sequence_id", "offset"} <= set(out.columns) and out.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 4096").count() == 0
    assert 0 < out.select("doc_id").distinct().count() < docs.count()


def test_html_weights_are_text_lengths_whatever_the_page_marks():
    """The distribution is that of the page's text: marks neither raise a line's weight over its length nor leave a part of the article out."""
    long = "a long unmarked line of text, much longer than the article " * 20
    page = f"<div><p>{long}</p></div><article><p>short one</p><p><a href='x'>its link</a></p></article><p>{long}</p>" + "<p><a href='x'>more</a></p>" * 5 + "<article><p>two</p></article>"
    lines = [x for x in html_text.lines_of(page) if not x[2]]
    weights, surge, dive = html_text.line_weights(lines)
    assert all(w <= len(x[0]) for w, x in zip(weights, lines)) and dive == 0
    assert html_text.extract(page) == "short one\nits link\ntwo"
