"""Exact token counts of whole texts under a byte-level BPE vocabulary, without materialising ids.

A text is cut into pre-tokens, which merges never cross, so that its count is the sum over its pre-tokens of their
pieces. Pieces are counted once for each distinct pre-token that a Python worker meets and kept in a dictionary; the
per-document pre-token frequencies are joined to that dictionary inside the task, and only sums leave it. The join has
no shuffle: distinct pre-tokens of all documents are a tenth of the corpus, and to send (document, pre-token) pairs by
pre-token moved more bytes than the texts have. The dictionary is emptied at `CACHE_LIMIT` entries, so memory is bounded.

Null and empty texts have no tokens. Special strings in a text count as the library counts them by default. Every
input row gives one row; other columns are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from cubeforge.llm.common import table

CACHE_LIMIT = 600_000
SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean"
_loaded: dict[str, PieceCounter] = {}


class PieceCounter:
    """Counts pieces of texts for one vocabulary file of the `tokenizers` library."""

    def __init__(self, vocabulary: str, pattern: str):
        import regex
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(vocabulary)
        self.find = regex.compile(pattern).findall
        specials = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.special = regex.compile("|".join(map(regex.escape, specials))) if specials else None
        self.pieces: dict[str, int] = {}
        #: Characters for which the pattern's classes are the same in every Unicode version in use.
        self.plain = regex.compile(r"[\x00-ɏΑ-ΡΣ-ϿЀ-ҁҊ-ԯ‐-‧‰-⁞₠-₿ぁ-ゖァ-ヺ一-龥가-힣]*").fullmatch

    def whole(self, text: str) -> int:
        return len(self.library.encode(text, add_special_tokens=False).ids)

    def learn(self, pre_tokens: set[str]) -> None:
        new = [p for p in pre_tokens if p not in self.pieces]
        if len(self.pieces) + len(new) > CACHE_LIMIT:
            self.pieces.clear()
            new = list(pre_tokens)
        for at in range(0, len(new), 2000):
            part = new[at : at + 2000]
            for p, e in zip(part, self.library.encode_batch_fast(part, add_special_tokens=False), strict=True):
                self.pieces[p] = len(e.ids)

    def count(self, texts: list[str]) -> list[int]:
        """One count for each text."""
        cut: list[list[str] | int] = []
        for t in texts:
            if not t:
                cut.append(0)
            elif self.plain(t) and not (self.special and self.special.search(t)):
                cut.append(self.find(t))
            else:
                cut.append(self.whole(t))
        self.learn(set().union(*(c for c in cut if not isinstance(c, int))))
        get = self.pieces.__getitem__
        return [c if isinstance(c, int) else sum(map(get, c)) for c in cut]


def counter(vocabulary: str, pattern: str) -> PieceCounter:
    """One counter for each worker process, kept between tasks."""
    if vocabulary not in _loaded:
        _loaded[vocabulary] = PieceCounter(vocabulary, pattern)
    return _loaded[vocabulary]


def token_counts(docs: DataFrame, vocabulary: str, pattern: str, limit: int = 1024, text: str = "text", key: str = "doc_id") -> DataFrame:
    """n_bytes, n_tokens and whether n_tokens exceeds `limit`, for each row of `docs`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        own = counter(vocabulary, pattern)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                texts = part.column(1).to_pylist()
                n = np.array(own.count(texts), dtype=np.int64)
                size = np.array([len(t.encode()) if t else 0 for t in texts], dtype=np.int64)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(size), pa.array(n), pa.array(n > limit)], ["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.select(docs[key].cast("long").alias("doc_id"), docs[text].cast("string").alias("text")).mapInArrow(run, SCHEMA)


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from cubeforge import _tokenizer_assets

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.PATTERN)
