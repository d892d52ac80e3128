"""Packing by power-of-two decomposition: no sequence crosses documents, none is padded."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from ._text import slim

SCHEMA = "doc_id long, piece int, bucket int, start long, length int, tokens array<int>"
MIN_LENGTH, MAX_LENGTH = 1, 8192


def decompose(n: int, max_length: int) -> np.ndarray:
    """Descending powers of two that add up to n: whole max_length pieces, then the bits of the rest."""
    whole, rest = divmod(n, max_length)
    bits = [1 << k for k in range(max_length.bit_length() - 2, -1, -1) if rest >> k & 1]
    return np.array([max_length] * whole + bits, dtype=np.int64)


def pack(docs: DataFrame, vocabulary: str | None = None, max_length: int = MAX_LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per training sequence: (doc_id, piece, bucket, start, length, tokens), length == 2**bucket.

    A document's token ids are cut into pieces whose lengths are the set bits of its token count, the
    longest first; counts beyond max_length (a power of two) give whole pieces of max_length before.
    Sequences of a bucket have equal lengths, so a batch needs no padding: see write_buckets.
    Narrow: one pass, no shuffle, and memory of one Arrow batch.

    Null and empty texts give no row; a null id is kept as null; repeated rows are packed each by itself;
    an empty table gives an empty result; texts of any length are encoded whole.
    """
    if max_length < 1 or max_length & max_length - 1:
        raise ValueError("max_length must be a power of two")
    path = vocabulary or bpe.default_vocabulary()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = bpe.load(path)
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1)
            i = 0
            while i < batch.num_rows:
                rows, pieces, buckets, starts, sizes, tokens, held = [], [], [], [], [], [], 0
                while i < batch.num_rows and held < 1 << 20:
                    text = texts[i].as_py()
                    if text:
                        got = coder.encode(text)
                        cut = decompose(len(got), max_length)
                        rows.append(np.full(len(cut), i))
                        pieces.append(np.arange(len(cut)))
                        sizes.append(cut)
                        starts.append(np.cumsum(cut) - cut)
                        tokens.append(got)
                        held += len(got)
                    i += 1
                if not rows:
                    continue
                size = np.concatenate(sizes)
                lists = pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum(size)]).astype(np.int32), np.concatenate(tokens))
                buckets = np.log2(size).astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [ids.take(pa.array(np.concatenate(rows))), pa.array(np.concatenate(pieces).astype(np.int32)), pa.array(buckets), pa.array(np.concatenate(starts)), pa.array(size.astype(np.int32)), lists],
                    names=["doc_id", "piece", "bucket", "start", "length", "tokens"],
                )

    return slim(docs, id_col, text_col).mapInArrow(run, SCHEMA)


def write_buckets(packed: DataFrame, path: str) -> None:
    """A folder per sequence length, from which a trainer reads batches of equal shape."""
    packed.write.partitionBy("bucket").parquet(path)


def bucket_sizes(packed: DataFrame) -> DataFrame:
    """Sequences and tokens of each bucket."""
    return packed.groupBy("bucket").agg(F.count("*").alias("sequences"), F.sum("length").alias("tokens"))
