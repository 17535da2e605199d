"""Operator 5: SimHash near-dedup with Golay-code fuzzy hashing.

A fingerprint of 64 bits is cut into segments of 23, 23 and 18 bits (the last padded to 23). The
binary Golay code is perfect: each 23-bit word lies within 3 bits of exactly one of 4096 codewords.
A segment's keys are the codewords nearest to the word and to its 23 neighbours at one bit; these are six
at most. Two words that differ in at most 2 bits have a word between them that is within 1 bit of both, so they
share a key. If two fingerprints differ in at most 2 bits, at least one segment has no error, and the next
segment has at most 2: so a bucket is (which segment, its exact bits, a Golay key of the next one), 18 per
fingerprint at most, and every linked pair meets in a bucket. Members of a bucket are verified.

Only distinct fingerprints are joined, so that copies cost one row. Buckets of at most ``SMALL`` members
are verified as a block, which gives a spanning forest of the links, not all pairs. In larger buckets every
member is dealt to itself and its 64 neighbours at one bit: all fingerprints that meet at one word are
within 2 bits of each other, and each links to the least of them. So no group is expanded into pairs.
Components come from alternating large-star and small-star rounds over tables in the shared folder.

A null or empty text has fingerprint zero and links like any other. Repeated rows each get a row. An
empty table gives an empty result. Only the two named columns are read; ``keep_one`` returns all columns.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch

#: Fixed value: the generator polynomial of the binary Golay code, x^11+x^9+x^7+x^6+x^5+x+1.
GOLAY = 0b101011100011
#: First bit and width of each segment.
SEGMENTS = ((0, 23), (23, 23), (46, 18))
SMALL = 64


# -- fingerprints --------------------------------------------------------------------------------------


def simhash(text: str | None, shingle: int = 3) -> int:
    """Fingerprint of one text, unsigned."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    if len(words) <= shingle:
        h = [xxhash.xxh64_intdigest(b" ".join(words), 42)]
    else:
        line, digest = b" ".join(words), xxhash.xxh64_intdigest
        size = np.fromiter(map(len, words), np.int64, len(words))
        ends = np.cumsum(size + 1) - 1
        h = [digest(line[a:b], 42) for a, b in zip((ends - size)[: len(words) - shingle + 1].tolist(), ends[shingle - 1 :].tolist())]
    bits = np.unpackbits(np.array(h, "<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * bits > len(h), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp) of every row, fp as a signed 64-bit number; a narrow stage."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([simhash(x, shingle) for x in batch.column(1).to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps)], [id_col, "fp"])

    return docs.select(id_col, text_col).mapInArrow(run, f"{id_col} {dict(docs.dtypes)[id_col]}, fp bigint")


# -- keys ------------------------------------------------------------------------------------------------


@cache
def syndromes() -> tuple[np.ndarray, np.ndarray]:
    """Remainders of x^11 times each 12-bit polynomial by the generator, and of each remainder the one error of at most 3 bits."""
    rest = np.arange(4096, dtype=np.int32) << 11
    for bit in range(22, 10, -1):
        rest ^= np.where(rest >> bit & 1, GOLAY << bit - 11, 0).astype(np.int32)
    ones = [1 << k for k in range(23)]
    errors = [0, *ones, *(a ^ b for a, b in combinations(ones, 2)), *(a ^ b ^ c for a, b, c in combinations(ones, 3))]
    of = np.zeros(2048, np.int32)
    errors = np.array(errors, np.int32)
    of[rest[errors >> 11] ^ errors & 2047] = errors
    return rest, of


def nearest_codeword(words: np.ndarray) -> np.ndarray:
    """Of 23-bit words the number (0 to 4095) of the nearest codeword: its first 12 bits, which determine it."""
    rest, of = syndromes()
    words = words.astype(np.int32)
    return (words ^ of[rest[words >> 11] ^ words & 2047]) >> 11


def golay_keys(words: np.ndarray) -> np.ndarray:
    """Keys of 23-bit words, (n, 24), sorted in each row; repeats are -1."""
    near = np.concatenate([[0], 1 << np.arange(23)])
    keys = np.sort(nearest_codeword(words[:, None] ^ near[None, :]), axis=1)
    repeats = keys[:, 1:] == keys[:, :-1]
    keys[:, 1:][repeats] = -1
    return keys


def bucket_rows(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bucket key, index into fp) of every bucket of every fingerprint."""
    u = fp.view(np.uint64)
    parts = [(u >> np.uint64(at) & np.uint64((1 << width) - 1)).astype(np.int64) for at, width in SEGMENTS]
    keys, index = [], []
    for k in range(3):
        near = golay_keys(parts[(k + 1) % 3])
        row, col = np.nonzero(near >= 0)
        keys.append((k << 35) | (parts[k][row] << 12) | near[row, col].astype(np.int64))
        index.append(row)
    return np.concatenate(keys), np.concatenate(index)


def buckets(distinct: DataFrame) -> DataFrame:
    """(key, fp) of distinct fingerprints."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp = batch.column(0).to_numpy(zero_copy_only=False)
            for s in range(0, len(fp), 4_000):
                keys, index = bucket_rows(fp[s : s + 4_000])
                yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(fp[s : s + 4_000][index])], ["key", "fp"])

    return distinct.select("fp").mapInArrow(run, "key bigint, fp bigint")


def spanning_links(fp: np.ndarray, most: int) -> list[tuple[int, int]]:
    """A spanning forest of the links among a block's members: (member, root of its tree)."""
    near = np.bitwise_count(fp[:, None].view(np.uint64) ^ fp[None, :].view(np.uint64)) <= most
    out, left = [], set(range(len(fp)))
    while left:
        root = left.pop()
        todo = [root]
        while todo:
            for j in np.flatnonzero(near[todo.pop()]).tolist():
                if j in left:
                    left.remove(j)
                    todo.append(j)
                    out.append((int(fp[j]), int(fp[root])))
    return out


def links(distinct: DataFrame, scratch: Scratch, most: int = 2, small: int = SMALL) -> DataFrame:
    """(a, b), distinct: enough links between distinct fingerprints to connect all that differ in at most ``most`` <= 2 bits."""
    if most > 2:
        raise ValueError("the buckets are complete up to 2 bits")
    rows = scratch.keep(buckets(distinct))
    size = rows.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    met = scratch.keep(rows.join(size, "key"))

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pairs = {p for members in batch.column(0).to_pylist() for p in spanning_links(np.array(members, np.int64), most)}
            a, b = zip(*pairs) if pairs else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    blocks = met.where(F.col("n") <= small).groupBy("key").agg(F.collect_list("fp").alias("fps")).select("fps").mapInArrow(verify, "a bigint, b bigint")
    members = met.where(F.col("n") > small).select("fp").distinct()
    flips = [0] + [1 << i if i < 63 else -(1 << 63) for i in range(64)] if most == 2 else [0]
    at = members.select("fp", F.explode(F.array([F.col("fp").bitwiseXOR(F.lit(f).cast("bigint")) for f in flips])).alias("word"))
    least = at.groupBy("word").agg(F.min("fp").alias("b"), F.count("*").alias("n")).where("n > 1").drop("n")
    meeting = at.join(least, "word").where("fp != b").select(F.col("fp").alias("a"), "b")
    out = scratch.keep(blocks.unionByName(meeting).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a != b").distinct())
    scratch.drop(rows)
    scratch.drop(met)
    return out


# -- components --------------------------------------------------------------------------------------------


def components(edges: DataFrame, scratch: Scratch, rounds: int = 60) -> DataFrame:
    """(node, root) of every node of ``edges`` (a, b); root is the least node that is reachable.

    Large-star and small-star rounds: each a few aggregations and joins, whose edges are written to
    the shared folder; the driver sees only their number and a checksum.
    """

    def star(e: DataFrame, large: bool) -> DataFrame:
        if large:
            both = e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
            least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
            out = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        else:
            least = e.groupBy("a").agg(F.min("b").alias("m"))
            out = e.join(least, "a").where("b != m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b")))
        return out.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a != b").distinct()

    def mark(e: DataFrame) -> tuple:
        return tuple(e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())

    now = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    was, held = mark(now), None
    for _ in range(rounds):
        nxt = scratch.keep(star(star(now, True), False))
        if held is not None:
            scratch.drop(held)
        now, held = nxt, nxt
        if (new := mark(now)) == was:
            break
        was = new
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    # at the fixed point each node has one edge, to its root
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def near_duplicates(docs: DataFrame, shingle: int = 3, most: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fp, component_id): component_id is the least id that links reach."""
    scratch = Scratch(docs.sparkSession, "simhash")
    own = scratch.keep(fingerprints(docs, shingle, id_col, text_col))
    distinct = own.groupBy("fp").agg(F.min(id_col).alias("least_id"))
    roots = components(links(distinct, scratch, most), scratch)
    named = distinct.join(roots, F.col("fp") == F.col("node"), "left").select("fp", "least_id", F.coalesce("root", "fp").alias("root"))
    named = scratch.keep(named)
    ids = named.join(named.groupBy("root").agg(F.min("least_id").alias("component_id")), "root").select(F.col("fp").alias("_fp"), "component_id")
    return own.join(ids, F.col("fp") == F.col("_fp")).drop("_fp")


# -- similar texts --------------------------------------------------------------------------------------------
#
# Texts whose five-word shingles are 0.8 alike differ in about ten of the 64 bits of their fingerprints, far more than
# the buckets above can bridge. So candidates come from two sides: the Golay buckets of the five-word fingerprints, and bands
# of least shingle hashes, which find a pair at 0.8 with a chance of 0.999. Whatever the side, the shingles' exact
# Jaccard similarity decides. A few pairs of each band are tried first; then all those of a band whose texts are still in
# different groups.

BANDS, IN_BAND = 14, 4
#: Members of a tile of a large band.
TILE = 512
BLOCK = ("key", "i", "j")


class Bands:
    """Least hashes of shingle sets, and their band keys."""

    def __init__(self, shingle: int):
        self.shingle = shingle
        r = np.random.default_rng(42)
        self.a = (r.integers(1, 1 << 63, BANDS * IN_BAND, dtype=np.uint64) * np.uint64(2) + np.uint64(1))[:, None]
        self.b = r.integers(0, 1 << 63, BANDS * IN_BAND, dtype=np.uint64)[:, None]

    def of(self, words: list[bytes]) -> tuple[list[int], list[int]]:
        """(least hashes, 32 bits each; keys of the bands)."""
        if not words:
            return [0] * (BANDS * IN_BAND), []
        n = max(1, len(words) - self.shingle + 1)
        h = np.fromiter((xxhash.xxh3_64_intdigest(b" ".join(words[i : i + self.shingle])) for i in range(n)), np.uint64, n)
        least = np.full(BANDS * IN_BAND, np.iinfo(np.uint64).max, np.uint64)
        for s in range(0, n, 4096):
            np.minimum(least, (self.a * h[None, s : s + 4096] + self.b).min(1), out=least)
        top = (least >> np.uint64(32)).astype("<u4")
        keys = [xxhash.xxh3_64_intdigest(top[k * IN_BAND : (k + 1) * IN_BAND].tobytes(), k) for k in range(BANDS)]
        return top.view("<i4").tolist(), np.array(keys, np.uint64).view(np.int64).tolist()


def shingle_set(words: list[bytes], shingle: int) -> np.ndarray:
    """Distinct 32-bit hashes of the shingles (fewer words: the whole sequence)."""
    if not words:
        return np.zeros(0, np.int32)
    n = max(1, len(words) - shingle + 1)
    return np.unique(np.fromiter((xxhash.xxh32_intdigest(b" ".join(words[i : i + shingle])) for i in range(n)), np.uint32, n)).view(np.int32)


def band_pairs(rows: DataFrame, scratch: Scratch, least_share: float, small: int = SMALL) -> DataFrame:
    """(a, b): first proposals among texts that share a band. rows: (key, node, n, least, mins) of shared bands.

    In a block of at most ``small`` members each is paired with the least and with the likest member of those that agree in
    ``least_share`` of their least hashes. In a larger one each is paired with the least member. What these leave apart,
    ``missed_links`` compares.
    """

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pairs = set()
            for nodes, mins in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                node, m = np.array(nodes, np.int64), np.array(mins, np.int32)
                order = np.argsort(node)
                node, m = node[order], m[order]
                share = np.stack([(m == x).mean(1) for x in m])
                np.fill_diagonal(share, 0)
                for k in range(len(node)):
                    near = np.flatnonzero(share[k] >= least_share)
                    for j in {int(near[0]), int(share[k].argmax())} if len(near) else ():
                        pairs.add((int(max(node[k], node[j])), int(min(node[k], node[j]))))
            a, b = zip(*pairs) if pairs else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    blocks = rows.where(F.col("n") <= small).groupBy("key").agg(F.collect_list(F.struct("node", "mins")).alias("m")).select(F.col("m.node").alias("nodes"), F.col("m.mins").alias("mins"))
    large = rows.where((F.col("n") > small) & (F.col("node") != F.col("least"))).select(F.col("node").alias("a"), F.col("least").alias("b"))
    return blocks.mapInArrow(choose, "a bigint, b bigint").unionByName(large)


def across(labels: np.ndarray) -> np.ndarray:
    """Members whose comparison with all others covers every pair of different labels: those outside the most common one."""
    kinds, n = np.unique(labels, return_counts=True)
    return np.flatnonzero(labels != kinds[n.argmax()])


def hopeful(labels: np.ndarray, mins: np.ndarray, least_share: float) -> np.ndarray:
    """Members that agree in ``least_share`` of their least hashes with one of another label."""
    out = np.zeros(len(labels), bool)
    for k in across(labels):
        near = ((mins == mins[k]).mean(1) >= least_share) & (labels != labels[k])
        out |= near
        out[k] |= near.any()
    return np.flatnonzero(out)


def joining_links(labels: np.ndarray, sets: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """Places of exact links that connect all labels which links among the members connect; no set is empty."""
    labels, size = labels.copy(), np.fromiter(map(len, sets), np.int64, len(sets))
    kinds, flat = np.unique(np.concatenate(sets), return_inverse=True)
    starts, out = np.cumsum(size) - size, []
    for k in across(labels):
        if (labels == labels[k]).all():
            break
        has = np.zeros(len(kinds), bool)
        has[flat[starts[k] : starts[k] + size[k]]] = True
        both = np.add.reduceat(has[flat], starts, dtype=np.int64)
        for j in np.flatnonzero((both >= similarity * (size[k] + size - both)) & (labels != labels[k])).tolist():
            if labels[j] != labels[k]:
                labels[labels == labels[j]] = labels[k]
                out.append((int(k), j))
    return out


def missed_links(met: DataFrame, sketches: DataFrame, sets: DataFrame, roots: DataFrame, scratch: Scratch, least_share: float, similarity: float) -> DataFrame:
    """(a, b): links that connect whatever the first proposals left apart in a band of any size.

    met: (key, node) of shared bands, roots: (node, root) of the groups so far. In a band of several groups each member meets each
    of the other groups. Bands are cut into tiles of about ``TILE``, those of its largest group apart, and
    every two tiles that may hold different groups meet in a block; the largest group's tiles do not meet each other.
    A block compares sketches first, then shingles of those that agree in ``least_share``, and gives a forest, not all pairs.
    """
    at = scratch.keep(met.select("key", "node").join(roots, "node", "left").select("key", "node", F.coalesce("root", "node").alias("root")))
    per = at.groupBy("key", "root").agg(F.count("*").alias("n"))
    size = per.groupBy("key").agg(F.sum("n").alias("n"), F.max(F.struct("n", "root")).alias("top"), F.count("*").alias("groups")).where("groups > 1")
    tiles = lambda n: F.when(F.col("n") <= 2 * TILE, 1).otherwise(F.ceil(n / TILE)).cast("int")
    size = size.select("key", F.col("top.root").alias("largest"), tiles(F.col("top.n")).alias("ours"), tiles(F.col("n") - F.col("top.n")).alias("others"))
    inside = F.col("root") == F.col("largest")
    tile = F.pmod(F.xxhash64("node"), F.when(inside, F.col("ours")).otherwise(F.col("others"))).cast("int")
    upto = lambda n: F.sequence(F.lit(0), F.col(n) - 1)
    pair = lambda i, j: F.struct(i.cast("int").alias("i"), j.cast("int").alias("j"))
    mine = F.transform(upto("others"), lambda x: pair(F.col("tile"), x))
    foreign = F.concat(F.transform(upto("ours"), lambda x: pair(x, F.col("tile"))), F.transform(F.filter(upto("others"), lambda x: x != F.col("tile")), lambda x: pair(-1 - F.least(x, F.col("tile")), F.greatest(x, F.col("tile")))))
    dealt = at.join(size, "key").withColumn("tile", tile).select("key", "node", "root", F.explode(F.when(inside, mine).otherwise(foreign)).alias("block")).select("key", "block.*", "node", "root")

    def select(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for *block, nodes, roots, mins in zip(*(c.to_pylist() for c in batch.columns)):
                rows += [(*block, nodes[k], roots[k]) for k in hopeful(np.array(roots, np.int64), np.array(mins, np.int32), least_share)]
            cols = zip(*rows) if rows else ((),) * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64()))], [*BLOCK, "node", "root"])

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = set()
            for node, root, sets_ in zip(*batch.columns):
                own, s = node.values.to_numpy(), [x.values.to_numpy() for x in sets_.values]
                found |= {(int(own[k]), int(own[j])) for k, j in joining_links(root.values.to_numpy(), s, similarity)}
            a, b = zip(*found) if found else ((), ())
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    blocks = dealt.join(sketches, "node").groupBy(*BLOCK).agg(F.collect_list(F.struct("node", "root", "mins")).alias("m")).select(*BLOCK, "m.node", "m.root", "m.mins")
    chosen = scratch.keep(blocks.mapInArrow(select, "key bigint, i int, j int, node bigint, root bigint"))
    exact = chosen.join(sets, "node").groupBy(*BLOCK).agg(F.collect_list(F.struct("node", "root", "s")).alias("m")).select("m.node", "m.root", "m.s")
    return exact.mapInArrow(verify, "a bigint, b bigint").distinct()


def row_key(id_col: str, text_col: str) -> Column:
    """A row by its id and text: never null, and equal for repeated rows only."""
    return F.xxhash64(F.col(id_col), F.col(text_col)).alias("_row")


def similar_texts(docs: DataFrame, shingle: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, node, component_id): groups of texts that links of at least ``similarity`` connect; component_id is their least id.

    Null ids count as ids only where a group has no other.
    """
    return rooted_texts(docs, shingle, similarity, id_col, text_col).select(id_col, "node", "component_id")


def rooted_texts(docs: DataFrame, shingle: int, similarity: float, id_col: str, text_col: str) -> DataFrame:
    """(id, _row, node, root, component_id) of every row; a group is known by its root, as ids may be null or repeated.

    A link is an exact Jaccard similarity of the sets of ``shingle``-word shingles, lower-cased. Equal word sequences are one node, so
    copies cost a row each and no pair. Null and empty texts are equal to each other.
    """
    scratch = Scratch(docs.sparkSession, "similar")
    kind = dict(docs.dtypes)[id_col]

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bands = Bands(shingle)
        for batch in batches:
            cols: tuple[list, ...] = ([], [], [], [])
            for text in batch.column(1).to_pylist():
                words = (text or "").encode().lower().split()
                for c, v in zip(cols, (xxhash.xxh3_64_intdigest(b" ".join(words)), simhash(text, shingle), *bands.of(words))):
                    c.append(v)
            signed = [pa.array(np.array(c, np.uint64).view(np.int64)) for c in cols[:2]]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), *signed, pa.array(cols[2], pa.list_(pa.int32())), pa.array(cols[3], pa.list_(pa.int64()))], [id_col, "_row", "node", "fp", "mins", "bands"])

    own = scratch.keep(docs.select(id_col, text_col, row_key(id_col, text_col)).mapInArrow(read, f"{id_col} {kind}, _row bigint, node bigint, fp bigint, mins array<int>, bands array<bigint>"))
    distinct = scratch.keep(own.groupBy("node").agg(F.min(id_col).alias("least_id"), F.min("_row").alias("_row"), F.any_value(F.struct("fp", "mins", "bands")).alias("v")).select("node", "least_id", "_row", "v.*"))
    # texts of one fingerprint hang on the least of them; the fingerprints are linked by their Golay buckets
    prints = distinct.groupBy("fp").agg(F.min("node").alias("first"))
    close = links(prints, scratch)
    name = lambda c: prints.select(F.col("fp").alias(c), F.col("first").alias(f"n{c}"))
    by_bits = close.join(name("a"), "a").join(name("b"), "b").select(F.col("na").alias("a"), F.col("nb").alias("b"))
    by_print = distinct.join(prints, "fp").where("node != first").select(F.col("node").alias("a"), F.col("first").alias("b"))
    sketches, in_bands = distinct.select("node", "mins"), distinct.select(F.explode("bands").alias("key"), "node")
    size = in_bands.groupBy("key").agg(F.count("*").alias("n"), F.min("node").alias("least")).where("n > 1")
    shared = scratch.keep(in_bands.join(size, "key"))
    by_band = band_pairs(shared.join(sketches, "node"), scratch, similarity - 0.2)
    every = by_bits.unionByName(by_print).unionByName(by_band)
    pairs = scratch.keep(every.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    met = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_set((x or "").encode().lower().split(), shingle) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.list_(pa.int32()))], ["node", "s"])

    # one row of each text that has a candidate
    wanted = distinct.join(met, "node", "left_semi").select("node", "_row")
    texts = docs.select(row_key(id_col, text_col), F.col(text_col).alias("_text")).join(wanted, "_row")
    sets = scratch.keep(texts.select("node", "_text").mapInArrow(cut, "node bigint, s array<int>").dropDuplicates(["node"]))
    left, right = sets.select(F.col("node").alias("a"), F.col("s").alias("sa")), sets.select(F.col("node").alias("b"), F.col("s").alias("sb"))
    both = F.size(F.array_intersect("sa", "sb"))
    alike = pairs.join(left, "a").join(right, "b").where(both >= similarity * (F.size("sa") + F.size("sb") - both)).select("a", "b")
    first = components(scratch.keep(alike), scratch)
    missed = missed_links(shared, sketches, sets, first, scratch, similarity - 0.2, similarity)
    roots = components(scratch.keep(first.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(missed)), scratch)
    named = scratch.keep(distinct.select("node", "least_id").join(roots.withColumnRenamed("node", "_n"), F.col("node") == F.col("_n"), "left").select("node", "least_id", F.coalesce("root", "node").alias("root")))
    groups = named.join(named.groupBy("root").agg(F.min("least_id").alias("component_id")), "root").select(F.col("node").alias("_n"), "root", "component_id")
    return own.select(id_col, "_row", "node").join(groups, F.col("node") == F.col("_n")).drop("_n")


def keep_one(docs: DataFrame, shingle: int = 5, similarity: float = 0.8, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each group of similar texts, the one with the least id, with all columns as they were.

    Of several rows of a group that share that id, the one with the least hash stays; rows of other groups that share it are not
    touched. A null id is above all others.
    """
    least = F.min(F.struct(F.col(id_col).isNull().alias("none"), F.col(id_col).alias("id"), "_row")).alias("m")
    firsts = rooted_texts(docs, shingle, similarity, id_col, text_col).groupBy("root").agg(least).select("m._row")
    return docs.withColumn("_row", row_key(id_col, text_col)).join(firsts, "_row", "left_semi").dropDuplicates(["_row"]).drop("_row")
