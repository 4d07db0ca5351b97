"""Token counts by batch encoding in Arrow functions that return lengths only.

Texts are cut at safe boundaries (between a character and the white space behind it);
pieces of all texts of a slice are encoded once each, in batches of about equal bytes.
Null and empty texts count 0 tokens and 0 bytes.  One row out for each row in, repeated rows
and rows of equal or null doc_id too; other columns are ignored, an empty table gives none.
Pieces of over 64 bytes are not remembered, so memory is bounded in bytes by the slice, or by
one text where that is longer.
"""

from __future__ import annotations

import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

MEMO_PIECES = 1_000_000
SLICE_BYTES = 8 << 20
BATCH_BYTES = 1 << 18
COUNTED = "doc_id long, n_bytes long, n_tokens long"


class JsonCounter:
    """For a tokenizers file with the byte-level split pattern."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.memo = common.Remembered("<i4", MEMO_PIECES)

    def _count_new(self, pieces: list[str]) -> common.Found:
        counts: list[int] = []
        for batch in batches(pieces):
            counts += map(len, self.tokenizer.encode_batch_fast(batch, add_special_tokens=False))
        return pieces, np.array(counts, np.int32), np.ones(len(pieces), np.int64)

    def count(self, texts: pa.Array) -> np.ndarray:
        pieces, many = common.safe_chunks(texts)
        coded = pieces.dictionary_encode()
        counts, _, place = self.memo.look_up(coded.dictionary, self._count_new)
        return common.per_text(counts[place].astype(np.int64)[coded.indices.to_numpy()], many)


def batches(pieces: list[str], limit: int = BATCH_BYTES) -> Iterator[list[str]]:
    """``pieces`` in order, in batches of ``limit`` bytes of UTF-8 and at most one piece more."""
    start = size = 0
    for k, p in enumerate(pieces, 1):
        size += len(p) if p.isascii() else len(p.encode())
        if size >= limit:
            yield pieces[start:k]
            start, size = k, 0
    if start < len(pieces):
        yield pieces[start:]


class ModelCounter:
    """For a sentencepiece model, whose pieces may cross any boundary: whole texts."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)

    def count(self, texts: pa.Array) -> np.ndarray:
        return np.array([len(self.model.encode(t)) if t else 0 for t in texts.to_pylist()], np.int64)


def _lengths(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = common.resident(("count", path), lambda: (ModelCounter if path.endswith(".model") else JsonCounter)(path))
        for whole in batches:
            for batch in common.byte_slices(whole, "text", SLICE_BYTES):
                text = common.column(batch, "text")
                sizes = pc.fill_null(pc.binary_length(text), 0).cast(pa.int64())
                yield pa.RecordBatch.from_arrays([common.column(batch, "doc_id"), sizes, pa.array(counter.count(text), pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    return run


def count_tokens(docs: DataFrame, tokenizer: str, limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row of ``docs`` (doc_id, text)."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(_lengths(tokenizer), COUNTED).withColumn("over_limit", F.col("n_tokens") > limit)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    from skewgraph import _tokenizer_assets

    return count_tokens(common.table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
