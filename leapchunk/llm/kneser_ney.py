"""Operator 6: quality by perplexity under an interpolated modified Kneser-Ney model.

The model is trained on trusted text (rows labelled good and not toxic), all of it. Its units are
characters (UTF-16 units, so that every character counts as itself), its order is four: the number of distinct n-grams stays far below that of words, so that each
batch of documents asks for each n-gram once and the joins move little, whatever the language. Counts, continuation
counts, discounts and interpolated probabilities are DataFrame aggregations and joins, sharded by n-gram; neither the
counts nor the model ever come to the driver (it sees four counts of counts for each order).

Scoring: documents are dealt to batches by id. Each batch sends its distinct n-grams to the shards, a join brings
their probabilities and back-off weights back, and the batch's documents are scored by looking up. A
document's perplexity is exp of the mean negative log probability of its characters and end mark.

A document is rejected if its perplexity is over its language's threshold: with q50 and q90 the quantiles over the
language's trusted documents, the threshold is q90 + MARGIN * (q90 - q50), times exp(SHORT / sqrt(units)) because the
mean over few characters spreads wider. Languages without trusted documents keep all.

Null text counts as empty: only the end mark is predicted, which is improbable, so it is rejected unless trusted texts are empty too. White space is made one space. Repeated rows are each scored
and judged. An empty table, or no trusted rows: nothing is rejected. Null languages form a group of their own.
Only id, text, language are read; ``keep_good`` returns all columns as they were.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch

ORDER = 4
#: The two non-characters of the first plane mark start and end; if a text has them, or a NUL, they count as the replacement character.
START, END, REPLACEMENT = 0xFFFE, 0xFFFF, 0xFFFD
#: Characters of text in a batch, and the most tasks that batches are dealt to.
BATCH_CHARS, MOST_TASKS = 16_000_000, 20_000
MARGIN = 4.0
SHORT = 2.0


def units(text: str | None) -> np.ndarray:
    """The text's UTF-16 units, white space made one space; never 0, START or END."""
    line = " ".join((text or "").split())
    code = np.frombuffer(line.encode("utf-16-le", "surrogatepass"), "<u2")
    return np.where((code == 0) | (code >= START), np.uint16(REPLACEMENT), code)


def grams(text: str | None) -> np.ndarray:
    """Keys of the four-grams of a text: 16 bits for each unit, the predicted one lowest."""
    seq = np.concatenate([np.full(ORDER - 1, START, np.uint64), units(text), np.array([END], np.uint64)]).astype(np.uint64)
    s = np.uint64(16)
    return ((seq[:-3] << s | seq[1:-2]) << s | seq[2:-1]) << s | seq[3:]


MASKS = tuple(np.uint64((1 << 16 * k) - 1) for k in range(ORDER + 1))


class Gathering:
    """Sums counts of keys, merging whenever enough have come, so that memory follows the distinct keys."""

    def __init__(self, most: int = 4_000_000):
        self.most, self.parts, self.held = most, [], 0

    def add(self, keys: np.ndarray, counts: np.ndarray) -> None:
        self.parts.append((keys, counts))
        self.held += len(keys)
        if self.held > self.most:
            self.merge()

    def merge(self) -> tuple[np.ndarray, np.ndarray]:
        if not self.parts:
            return np.zeros(0, np.uint64), np.zeros(0, np.int64)
        keys, counts = (np.concatenate(x) for x in zip(*self.parts))
        order = np.argsort(keys)
        keys, counts = keys[order], counts[order]
        first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        keys, counts = keys[first], np.add.reduceat(counts, first)
        self.parts, self.held = [(keys, counts)], len(keys)
        self.most = max(self.most, 2 * len(keys))
        return keys, counts


def count_grams(trusted: DataFrame) -> DataFrame:
    """(key, n) of the four-grams of all trusted texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        g = Gathering()
        for batch in batches:
            for x in batch.column(0).to_pylist():
                g.add(*np.unique(grams(x), return_counts=True))
        keys, n = g.merge()
        for s in range(0, len(keys), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(keys[s : s + 100_000].view(np.int64)), pa.array(n[s : s + 100_000])], ["key", "n"])

    return trusted.mapInArrow(run, "key bigint, n bigint").groupBy("key").agg(F.sum("n").alias("n"))


def context(key: Column) -> Column:
    return F.shiftrightunsigned(key, 16)


def suffix(key: Column, order: int) -> Column:
    """The last ``order`` characters of a key."""
    return key.bitwiseAND(F.lit((1 << 16 * order) - 1).cast("bigint"))


def discounts(counts: DataFrame) -> list[float]:
    """Modified Kneser-Ney discounts for counts of one, two, and three or more."""
    row = counts.agg(*[F.sum((F.col("n") == k).cast("bigint")).alias(f"n{k}") for k in (1, 2, 3, 4)]).first()
    n = [0] + [int(x or 0) for x in row]
    if not n[1] or not n[2]:
        return [0.5, 0.75, 0.9]
    y = n[1] / (n[1] + 2 * n[2])
    raw = [k - (k + 1) * y * n[k + 1] / n[k] if n[k] else k * y for k in (1, 2, 3)]
    return [min(max(d, 0.0), k * 0.99) for k, d in zip((1, 2, 3), raw)]


def build_model(trusted: DataFrame, scratch: Scratch) -> DataFrame:
    """(key, p, g): p the interpolated probability of the key's last character after the others, g the key's back-off weight as a context.

    Keys of orders 1 to 4 are told apart by their leading zeros; key 0 holds the empty context, its p
    the probability of an unseen character.
    """
    tables = {ORDER: scratch.keep(count_grams(trusted))}
    for k in range(ORDER - 1, 0, -1):
        # continuation counts: how many different characters stand before
        tables[k] = scratch.keep(tables[k + 1].groupBy(suffix(F.col("key"), k).alias("key")).agg(F.count("*").alias("n")))
    size = tables[1].count() + 1
    lower = None
    rows: list[DataFrame] = []
    for k in range(1, ORDER + 1):
        d = discounts(tables[k])
        n = F.col("n")
        cut = F.when(n == 1, d[0]).when(n == 2, d[1]).otherwise(d[2])
        t = tables[k].withColumn("ctx", context(F.col("key")))
        by = t.groupBy("ctx").agg(F.sum("n").alias("total"), F.sum(cut).alias("freed"))
        by = by.select("ctx", "total", (F.col("freed") / F.col("total")).alias("g"))
        own = t.join(by, "ctx").select("key", ((n - cut) / F.col("total")).alias("own"), "g")
        if k == 1:
            probs = own.select("key", (F.col("own") + F.col("g") / size).alias("p"))
            rows.append(by.select(F.lit(0).cast("bigint").alias("key"), (F.col("g") / size).alias("p"), F.lit(None).cast("double").alias("g")))
        else:
            below = lower.select(F.col("key").alias("low"), F.col("p").alias("p_low"))
            probs = own.withColumn("low", suffix(F.col("key"), k - 1)).join(below, "low").select("key", (F.col("own") + F.col("g") * F.col("p_low")).alias("p"))
            rows.append(by.select(F.col("ctx").alias("key"), F.lit(None).cast("double").alias("p"), "g"))
        lower = scratch.keep(probs)
        rows.append(lower.select("key", "p", F.lit(None).cast("double").alias("g")))
    model = rows[0]
    for r in rows[1:]:
        model = model.unionByName(r)
    return scratch.keep(model.groupBy("key").agg(F.max("p").alias("p"), F.max("g").alias("g")))


def needed_keys(four: np.ndarray) -> np.ndarray:
    """All keys that scoring these distinct four-grams may look up: the grams, their suffixes, and their contexts."""
    three = np.unique(np.concatenate([four & MASKS[3], four >> np.uint64(16)]))
    two = np.unique(np.concatenate([three & MASKS[2], (four >> np.uint64(16)) & MASKS[2]]))
    one = np.unique(np.concatenate([two & MASKS[1], four & MASKS[1], (four >> np.uint64(16)) & MASKS[1]]))
    return np.concatenate([four, three, two, one, np.zeros(1, np.uint64)])


class Lookup:
    """Probabilities of four-grams from the model rows that were asked for; rows that are missing were never seen."""

    def __init__(self, keys: np.ndarray, p: np.ndarray, g: np.ndarray):
        order = np.argsort(keys)
        self.keys, self.p, self.g = keys[order], p[order], g[order]

    def _get(self, keys: np.ndarray, values: np.ndarray, missing: float) -> np.ndarray:
        if not len(self.keys):
            return np.full(len(keys), missing)
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        out = np.where(self.keys[at] == keys, values[at], missing)
        return np.where(np.isnan(out), missing, out)

    def probability(self, four: np.ndarray) -> np.ndarray:
        out = np.full(len(four), self._get(np.zeros(1, np.uint64), self.p, 1.0)[0])
        for k in range(1, ORDER + 1):
            key = four & MASKS[k]
            seen = self._get(key, self.p, -1.0)
            back = 1.0 if k == 1 else self._get((four >> np.uint64(16)) & MASKS[k - 1], self.g, 1.0)
            out = np.where(seen >= 0, seen, back * out)
        return out


def score(docs: DataFrame, model: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """(id, carried columns, n_units, perplexity) of every row."""
    types = dict(docs.dtypes)
    chars = docs.agg(F.sum(F.length(text_col))).first()[0] or 0
    n = max(1, -(-chars // BATCH_CHARS))
    dealt = docs.select(F.pmod(F.xxhash64(id_col, F.length(text_col)), F.lit(n)).alias("batch"), id_col, F.col(text_col).alias("_text"), *carry).repartition(min(n, MOST_TASKS), "batch")

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # batches come one after another, so that one is held at a time
        now, held = None, Gathering()

        def flush() -> Iterator[pa.RecordBatch]:
            keys = needed_keys(held.merge()[0]).view(np.int64)
            for s in range(0, len(keys), 100_000):
                part = keys[s : s + 100_000]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), now, np.int64)), pa.array(part)], ["batch", "key"])

        for batch in batches:
            for b, x in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist()):
                if b != now:
                    if now is not None:
                        yield from flush()
                    now, held = b, Gathering()
                four = np.unique(grams(x))
                held.add(four, np.zeros(len(four), np.int64))
        if now is not None:
            yield from flush()

    asked = dealt.sortWithinPartitions("batch").mapInArrow(ask, "batch bigint, key bigint")
    answered = asked.join(model, "key").select("batch", "key", "p", "g")
    schema = ", ".join([f"{c} {types[c]}" for c in (id_col, *carry)] + ["n_units bigint", "perplexity double"])

    def rate(left: pa.Table, right: pa.Table) -> pa.Table:
        nan = lambda c: right[c].to_numpy(zero_copy_only=False).astype(np.float64)  # noqa: E731  nulls come as NaN
        look = Lookup(right["key"].to_numpy().view(np.uint64), nan("p"), nan("g"))
        size, ppl = [], []
        for chunk in left["_text"].chunks:
            for x in chunk.to_pylist():
                four, count = np.unique(grams(x), return_counts=True)
                units = int(count.sum())
                size.append(units)
                ppl.append(float(np.exp(-(count @ np.log(look.probability(four))) / units)))
        out = left.drop_columns(["batch", "_text"])
        return out.append_column("n_units", pa.array(size, pa.int64())).append_column("perplexity", pa.array(ppl, pa.float64()))

    return dealt.groupBy("batch").cogroup(answered.groupBy("batch")).applyInArrow(rate, schema)


def trusted_ids(labels: DataFrame, id_col: str = "doc_id") -> DataFrame:
    return labels.where("quality = 1 AND toxic = 0").select(id_col).distinct()


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", margin: float = MARGIN) -> DataFrame:
    """(id, lang, text_hash, n_units, perplexity, threshold, kept) of every row; text_hash tells rows of one id apart."""
    scratch = Scratch(docs.sparkSession, "kneser_ney")
    good = scratch.keep(trusted_ids(labels, id_col))
    # a sorted join at every size: a broadcast of the ids would stop working as they grow
    trusted = docs.select(id_col, text_col).join(good.hint("merge"), id_col, "left_semi").select(text_col)
    model = build_model(trusted, scratch)
    given = docs.select(id_col, F.col(text_col).alias("_body"), F.col(lang_col).alias("_lang"), F.xxhash64(text_col).alias("text_hash"))
    scored = scratch.keep(score(given, model, id_col, "_body", ("_lang", "text_hash")))
    q = scored.join(good.hint("merge"), id_col, "left_semi").groupBy("_lang").agg(F.percentile_approx("perplexity", [0.5, 0.9], 10000).alias("q"))
    limits = q.select(F.col("_lang").alias("_of"), (F.col("q")[1] + margin * (F.col("q")[1] - F.col("q")[0])).alias("threshold"))
    rated = scored.join(limits, F.col("_lang").eqNullSafe(F.col("_of")), "left").withColumn("threshold", F.col("threshold") * F.exp(SHORT / F.sqrt("n_units")))
    return rated.select(id_col, F.col("_lang").alias(lang_col), "text_hash", "n_units", "perplexity", "threshold", (F.col("threshold").isNull() | (F.col("perplexity") <= F.col("threshold"))).alias("kept"))


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows that ``classify`` keeps, with their columns as they were."""
    bad = classify(docs, labels, id_col, text_col, lang_col).where("not kept").select(F.col(id_col).alias("_id"), F.col("text_hash").alias("_hash"), F.col(lang_col).alias("_of")).distinct()
    same = F.col(id_col).eqNullSafe(F.col("_id")) & (F.xxhash64(text_col) == F.col("_hash")) & F.col(lang_col).eqNullSafe(F.col("_of"))
    return docs.join(bad, same, "left_anti")
