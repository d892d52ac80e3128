"""Exact BPE token counts; huge documents are encoded in overlapping chunks that are spliced at proven boundaries."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import bpe
from ._text import safe_checkpoint, slim

CHUNK_CHARS, OVERLAP_CHARS = 32_768, 256
#: Times by which overlaps grow where neighbours share no boundary.
WIDEN = 8

#: Where a letter is followed by something other than a letter, every alternative of the pattern ends: no
#: pre-token holds a letter and a non-letter behind it, whatever stands to the left.  What follows such a
#: place is encoded as if the text began there.
STABLE = regex.compile(r"(?<=\p{L})(?=[^\p{L}])")


def boundaries(text: str, ids: np.ndarray, width: np.ndarray, lo: int, hi: int) -> list[tuple[int, int]]:
    """(char position, tokens before it) for the stable places of text[lo:hi] at which a token ends, too."""
    if hi <= lo:
        return []
    ends = np.cumsum(width[ids])
    at = len(text[:lo].encode())
    seen, found, before = lo, [], at
    for m in STABLE.finditer(text, max(lo, 1), min(hi, len(text))):
        p = m.start()
        before += len(text[seen:p].encode())
        seen = p
        k = int(np.searchsorted(ends, before))
        if k < len(ends) and ends[k] == before:
            found.append((p, k + 1))
    return found


def _cut_chunks(stride: int, overlap: int):
    """Chunks of whole texts, in time that grows with the text alone: a column's substr would begin anew for each chunk."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for key, text in zip(batch.column(0), batch.column(1), strict=True):
                text = text.as_py()
                n = -(-max(len(text) - overlap, 1) // stride)
                for a in range(0, n, 64):
                    at = range(a, min(n, a + 64))
                    yield pa.RecordBatch.from_arrays([pa.array([key.as_py()] * len(at)), pa.array(at, pa.int32()), pa.array([n] * len(at), pa.int32()), pa.array([text[i * stride : i * stride + stride + overlap] for i in at])], names=["doc_key", "chunk", "n_chunks", "text"])

    return run


def _encode_chunks(path: str, stride: int, overlap: int):
    schema_names = ["doc_key", "chunk", "n_chunks", "tokens", "head", "tail"]
    point = pa.list_(pa.struct([("p", pa.int64()), ("t", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = bpe.load(path)
        for batch in batches:
            keys, chunk, many, texts = (c.to_pylist() for c in batch.columns)
            counts, heads, tails = [], [], []
            for i, n, text in zip(chunk, many, texts, strict=True):
                ids = coder.encode(text)
                base = i * stride
                head = boundaries(text, ids, coder.width, 0, overlap) if i else []
                tail = boundaries(text, ids, coder.width, stride, len(text)) if i + 1 < n else []
                counts.append(len(ids))
                heads.append([{"p": base + p, "t": t} for p, t in head])
                tails.append([{"p": base + p, "t": t} for p, t in tail])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(2), pa.array(counts, pa.int64()), pa.array(heads, point), pa.array(tails, point)], names=schema_names)

    return run


def _spliced(long_docs: DataFrame, path: str, stride: int, overlap: int) -> DataFrame:
    """(doc_key, n_tokens or null where some neighbours share no proven boundary)."""
    chunks = (
        long_docs.mapInArrow(_cut_chunks(stride, overlap), "doc_key string, chunk int, n_chunks int, text string")
        .repartition("doc_key", "chunk")  # spreads one document over the cluster
        .dropDuplicates(["doc_key", "chunk"])
    )
    done = chunks.mapInArrow(_encode_chunks(path, stride, overlap), "doc_key string, chunk int, n_chunks int, tokens long, head array<struct<p:long,t:long>>, tail array<struct<p:long,t:long>>")
    order = Window.partitionBy("doc_key").orderBy("chunk")
    pairs = (
        done.withColumn("next_head", F.lead("head").over(order))
        .withColumn("p", F.expr("CASE WHEN chunk + 1 < n_chunks THEN try_element_at(array_sort(array_intersect(transform(tail, x -> x.p), transform(next_head, x -> x.p))), 1) END"))
        .withColumn("left_t", F.expr("get(filter(tail, x -> x.p = p), 0).t"))
        .withColumn("right_t", F.expr("get(filter(next_head, x -> x.p = p), 0).t"))
    )
    last = F.col("chunk") + 1 == F.col("n_chunks")
    part = F.when(last, F.col("tokens")).otherwise(F.col("left_t") - F.col("right_t"))
    return pairs.groupBy("doc_key").agg(F.sum(part).alias("s"), F.count(part).alias("ok"), F.max("n_chunks").alias("n")).select("doc_key", F.when(F.col("ok") == F.col("n"), F.col("s")).alias("n_tokens"))


def count_tokens(docs: DataFrame, vocabulary: str | None = None, chunk_chars: int = CHUNK_CHARS, overlap_chars: int = OVERLAP_CHARS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens) for every row, exactly what encoding the whole text gives.

    Texts up to chunk_chars + overlap_chars are encoded where they are.  Longer ones are exploded into
    chunks, spread over the cluster by (document, chunk), and encoded with the positions of tokens in the
    overlaps.  Neighbours are spliced at the first place that is a token boundary in both encodings and
    stable by STABLE; documents without one are encoded again with overlaps WIDEN times as wide, until the
    overlap holds the whole text.  Only chunks of long documents and counts are shuffled.

    Null and empty texts have 0 tokens; null and repeated ids stay, one row for each input row; an empty
    table gives an empty result.
    """
    path = vocabulary or bpe.default_vocabulary()
    rows = slim(docs, id_col, text_col).withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)))
    limit = chunk_chars + overlap_chars

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = bpe.load(path)
        for batch in batches:
            counts = [coder.count(t.as_py() or "") for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(counts, pa.int64())], names=["doc_id", "n_tokens"])

    short = rows.where(F.col("n_chars") <= limit).select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long")
    big = rows.where(F.col("n_chars") > limit).withColumn("doc_key", F.md5("text"))
    counted, overlap, keys = None, overlap_chars, None
    todo = big
    while True:
        # The chunk grows with the overlap, which so stays a bounded share of the work.
        stride = max(chunk_chars, overlap)
        got = safe_checkpoint(_spliced(todo.select("doc_key", "text"), path, stride, overlap))
        good = got.where("n_tokens IS NOT NULL")
        counted = good if counted is None else counted.unionByName(good)
        keys = got.where("n_tokens IS NULL").select("doc_key")
        if keys.isEmpty():
            break
        overlap *= WIDEN
        todo = big.join(keys, "doc_key", "left_semi")
    return short.unionByName(big.select("doc_id", "doc_key").join(counted, "doc_key").select("doc_id", "n_tokens"))


def count_resynced(text: str, coder: bpe.BPE, chunk_chars: int, overlap_chars: int) -> tuple[int, int]:
    """The same splice on one machine, for tests: (tokens, times the overlap was widened)."""
    widened = 0
    overlap = overlap_chars
    while True:
        stride = max(chunk_chars, overlap)
        n = max(1, -(-max(len(text) - overlap, 1) // stride))
        parts = [text[i * stride : i * stride + stride + overlap] for i in range(n)]
        ids = [coder.encode(t) for t in parts]
        total, ok = 0, True
        for i in range(n - 1):
            tail = dict((i * stride + p, t) for p, t in boundaries(parts[i], ids[i], coder.width, stride, len(parts[i])))
            head = dict(((i + 1) * stride + p, t) for p, t in boundaries(parts[i + 1], ids[i + 1], coder.width, 0, overlap))
            both = sorted(tail.keys() & head.keys())
            if not both:
                ok = False
                break
            total += tail[both[0]] - head[both[0]]
        if ok:
            return total + len(ids[-1]), widened
        overlap, widened = overlap * WIDEN, widened + 1

