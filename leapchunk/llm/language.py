"""Operator 10: language identification by multilingual mixture inference.

Training counts byte trigrams of lower-cased texts by language and gives each language a smoothed
distribution over hashed trigrams. A text is then a mixture: each of its trigrams comes from one of its
languages. Expectation-maximisation over the text's distinct trigrams estimates the proportions. The set of
languages is chosen by penalised likelihood: from the likeliest single language, the languages with the next
largest proportions join while each raises the log-likelihood by more than the penalty. The prediction is the
language with the largest proportion in the chosen set, the score is that proportion.

The model is fitted on a bounded sample of labelled rows: of each language the distinct texts, all up to about ``SAMPLE_ROWS`` of them,
else those with the least hash, drawn by a hash threshold; copies count once, so that no group of them fills the sample. ``SAMPLE_ROWS`` is a
parameter. So the table that is broadcast has a fixed bound: ``BUCKETS`` x languages x 4 bytes, and at most
``MOST_LANGUAGES`` languages (an error beyond). Every row is predicted, from its whole text.

Null text, or text without a letter: ``und`` with score 0. With no training rows at all every text is ``und``. Repeated
rows each get a row. Only id, text and, for training, the language column are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BUCKETS = 1 << 18
SAMPLE_ROWS = 2000
MOST_LANGUAGES = 256
ROUNDS = 12
#: Log-likelihood that one more language must add, for each doubling of the trigrams of the text.
PENALTY = 4.0
LETTER = regex.compile(r"\p{L}")


def trigrams(text: str) -> np.ndarray:
    """Bucket of every byte trigram of the text, white space made one space."""
    raw = np.frombuffer(b" " + b" ".join(text.lower().encode().split()) + b" ", np.uint8).astype(np.uint32)
    code = raw[:-2] << np.uint32(16) | raw[1:-1] << np.uint32(8) | raw[2:]
    return (code * np.uint32(2654435761) >> np.uint32(14)).astype(np.int64)


class MixtureModel:
    """log probabilities (BUCKETS, languages) and the languages' names."""

    def __init__(self, languages: list[str], counts: np.ndarray):
        """counts: (languages, BUCKETS)."""
        self.languages = languages
        smooth = counts + 0.05
        self.p = np.ascontiguousarray((smooth / smooth.sum(1, keepdims=True)).T.astype(np.float32))

    def proportions(self, text: str, rounds: int = ROUNDS, penalty: float = PENALTY) -> dict[str, float]:
        """The chosen languages with their proportions."""
        grams, n = np.unique(trigrams(text), return_counts=True)
        p, total = self.p[grams].astype(np.float64), n.sum()
        logs = np.log(p)
        single = n @ logs
        best = int(single.argmax())
        price = penalty * np.log2(total + 1)

        def fit(q: np.ndarray) -> tuple[np.ndarray, float]:
            share = np.full(q.shape[1], 1 / q.shape[1])
            for _ in range(rounds):
                mix = q @ share
                new = share * ((n / mix) @ q) / total
                if np.abs(new - share).max() < 1e-3:
                    share = new
                    break
                share = new
            return share, float(n @ np.log(q @ share))

        chosen, share, likelihood = [best], np.ones(1), float(single[best])
        if len(self.languages) > 1:
            everything, upper = fit(p)
            # no set can gain more than the fit of all languages
            if upper - likelihood > price:
                for k in np.argsort(-everything, kind="stable").tolist():
                    if k in chosen or everything[k] < 0.01:
                        continue
                    s, v = fit(p[:, [*chosen, k]])
                    if v - likelihood > price:
                        chosen, share, likelihood = [*chosen, k], s, v
        return {self.languages[k]: float(s) for k, s in zip(chosen, share)}

    def predict(self, text: str | None) -> tuple[str, float]:
        if not text or not self.languages or not LETTER.search(text):
            return "und", 0.0
        shares = self.proportions(text)
        lang = min(shares, key=lambda k: (-shares[k], k))
        return lang, min(1.0, max(0.0, shares[lang]))


def train(labelled: DataFrame, sample_rows: int = SAMPLE_ROWS, text_col: str = "text", lang_col: str = "lang") -> MixtureModel:
    """labelled: rows that may be learnt from. Their counts by language come to the driver as rows of fixed number."""
    d = labelled.where(F.col(lang_col).isNotNull()).select(F.col(lang_col).alias("lang"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).withColumn("h", F.xxhash64("text"))
    sizes = {r["lang"]: r["n"] for r in d.groupBy("lang").agg(F.approx_count_distinct("h", 0.02).alias("n")).limit(MOST_LANGUAGES + 1).collect()}
    if len(sizes) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")
    if not sizes:
        return MixtureModel([], np.ones((0, BUCKETS)))
    share = F.lit(0.0)
    for lang, n in sizes.items():
        share = F.when(F.col("lang") == lang, F.lit(min(1.0, sample_rows / max(1, n)))).otherwise(share)
    drawn = d.where((F.shiftrightunsigned("h", 11) / float(1 << 53)) < share)
    drawn = drawn.groupBy("lang", "h").agg(F.any_value("text").alias("text")).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                if lang not in sums:
                    sums[lang] = np.zeros(BUCKETS, np.int64)
                sums[lang] += np.bincount(trigrams(text), minlength=BUCKETS) if len(text) > 50_000 else 0
                if len(text) <= 50_000:
                    np.add.at(sums[lang], trigrams(text), 1)
        for lang, s in sums.items():
            at = np.flatnonzero(s)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at), pa.array(s[at])], ["lang", "bucket", "n"])

    rows = drawn.mapInArrow(count, "lang string, bucket bigint, n bigint").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toArrow()
    languages = sorted(sizes)
    counts = np.zeros((len(languages), BUCKETS), np.float64)
    place = np.searchsorted(np.array(languages), np.array(rows["lang"].to_pylist(), dtype=object).astype(str)) if rows.num_rows else []
    np.add.at(counts, (place, rows["bucket"].to_numpy()), rows["n"].to_numpy())
    return MixtureModel(languages, counts)


def identify(docs: DataFrame, model: MixtureModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, lang_pred, score) of every row; a narrow stage. The model's size is bounded (see above)."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for batch in batches:
            got = [m.predict(x) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], [id_col, "lang_pred", "score"])

    return docs.select(id_col, text_col).mapInArrow(run, f"{id_col} {dict(docs.dtypes)[id_col]}, lang_pred string, score double")


def mixtures(docs: DataFrame, model: MixtureModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, languages: map of language to proportion); empty for texts without a letter."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for batch in batches:
            got = [list(m.proportions(x).items()) if x and m.languages and LETTER.search(x) else [] for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(got, pa.map_(pa.string(), pa.float64()))], [id_col, "languages"])

    return docs.select(id_col, text_col).mapInArrow(run, f"{id_col} {dict(docs.dtypes)[id_col]}, languages map<string,double>")


def held_out(key: Column) -> Column:
    """Whether a row is kept from training; a null key is not."""
    return F.coalesce(F.pmod(F.crc32(key.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))
