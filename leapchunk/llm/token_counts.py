"""Operator 2: exact token counts with the whole-token shortcut.

The vocabulary is a byte-fallback BPE whose pieces hold the space mark U+2581 only at their
start. So no merge reaches over the start of a run of space marks that follows another
character, and a text can be counted word by word. Offline, once a worker, every piece that
starts with a mark is encoded alone: those that come back as themselves are *whole*. A word
that equals a whole piece counts one, without any merging; only the rest is merged by the
library, and each distinct word of up to 64 characters once a cache's life; the cache is bounded by bytes.

Nulls count as empty texts: 0 bytes, 0 tokens. Texts of any length are counted whole. Repeated
rows are counted row by row. Columns other than the two named are not read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import cache

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import Memo

MARK = "▁"


class WholeTokenCounter:
    """Counts tokens as the sentencepiece library would, for models that pass ``proved``."""

    def __init__(self, model_path: str, cache_bytes: int = 100_000_000):
        import sentencepiece

        self.sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
        pieces = [self.sp.id_to_piece(i) for i in range(self.sp.get_piece_size())]
        if not self.proved(pieces):
            raise ValueError("this model's pieces reach over spaces; count whole texts instead")
        lone = [p for p in pieces if p.startswith(MARK) and MARK not in p[1:]]
        coded = self.sp.encode([p[1:] for p in lone], num_threads=1)
        #: Words (without their space) whose piece encodes alone as one token.
        self.whole = frozenset(p[1:] for p, ids in zip(lone, coded) if len(ids) == 1 and self.sp.id_to_piece(ids[0]) == p)
        self.cache = Memo(self._count_word, cache_bytes)

    def proved(self, pieces: list[str]) -> bool:
        """True if no piece has a mark after another character, and the library keeps spaces and adds one in front."""
        return not any(re.search(f"[^{MARK}]{MARK}", p) for p in pieces) and self.sp.encode(" a", out_type=str) == [MARK, f"{MARK}a"]

    def _count_word(self, word: str) -> int:
        """word: what follows one space mark; may itself start with further marks, or be empty (a lone mark at the end)."""
        return 1 if word in self.whole or not word else len(self.sp.encode(word, num_threads=1))

    def count(self, text: str) -> int:
        if not text:
            return 0
        text = text.replace(MARK, " ")
        words = text.split(" ")
        if "" not in words:
            return sum(map(self.cache.__getitem__, words))
        # runs of spaces: a run belongs to the word after it, and the library puts one space in front
        return sum(map(self.cache.__getitem__, (m[0][1:] for m in re.finditer(" +[^ ]*", " " + text))))


@cache
def counter(model_path: str) -> WholeTokenCounter:
    return WholeTokenCounter(model_path)


def count_tokens(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 4096) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) of every row; a narrow stage without a shuffle."""
    schema = f"{id_col} {dict(docs.dtypes)[id_col]}, n_bytes bigint, n_tokens bigint, over_limit boolean"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = counter(model_path)
        for batch in batches:
            texts = [x or "" for x in batch.column(1).to_pylist()]
            n = [c.count(x) for x in texts]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([len(x.encode()) for x in texts], pa.int64()), pa.array(n, pa.int64()), pa.array([x > limit for x in n], pa.bool_())],
                [id_col, "n_bytes", "n_tokens", "over_limit"],
            )

    return docs.select(id_col, text_col).mapInArrow(run, schema)
