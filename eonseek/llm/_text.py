"""Vectorised text primitives shared by the operators (numpy over Arrow buffers)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

MIX1, MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
BASE = 0x9E3779B97F4A7C15 | 1
_INV = pow(BASE, -1, 1 << 64)
_SEGMENT = 1 << 20
_powers: dict[str, np.ndarray] = {}

#: Bytes that belong to a word: ASCII letters and digits, and everything beyond ASCII.
WORD_BYTE = np.zeros(256, dtype=bool)
for _c in b"abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789":
    WORD_BYTE[_c] = True
WORD_BYTE[128:] = True


def mix64(h: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    h = h ^ (h >> np.uint64(30))
    h *= MIX1
    h ^= h >> np.uint64(27)
    h *= MIX2
    h ^= h >> np.uint64(31)
    return h


def _power_table(kind: str) -> np.ndarray:
    if kind not in _powers:
        step = np.full(_SEGMENT + 1, BASE if kind == "up" else _INV, dtype=np.uint64)
        step[0] = 1
        _powers[kind] = np.cumprod(step, dtype=np.uint64)
    return _powers[kind]


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A position-independent 64-bit hash of data[start:end] for each ascending, disjoint span.

    Prefix sums of a polynomial over bounded segments; a span longer than a segment is hashed piecewise.
    """
    out = np.zeros(len(start), dtype=np.uint64)
    up, down = _power_table("up"), _power_table("down")
    i = 0
    while i < len(start):
        lo = int(start[i])
        j = int(np.searchsorted(end, lo + _SEGMENT, side="right"))
        if j <= i:
            h = np.uint64(0)
            for at in range(lo, int(end[i]), _SEGMENT):
                part = data[at : min(int(end[i]), at + _SEGMENT)].astype(np.uint64) + np.uint64(1)
                h = (mix64(np.array([h], dtype=np.uint64)) + (part * up[: len(part)]).sum(dtype=np.uint64, keepdims=True))[0]
            out[i] = h
            i += 1
            continue
        part = data[lo : int(end[j - 1])].astype(np.uint64) + np.uint64(1)
        part *= up[: len(part)]
        total = np.zeros(len(part) + 1, dtype=np.uint64)
        np.cumsum(part, out=total[1:])
        s, e = start[i:j] - lo, end[i:j] - lo
        out[i:j] = (total[e] - total[s]) * down[s]
        i = j
    return mix64(out)


def text_buffers(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string array without copying; nulls are empty."""
    texts = texts.fill_null("") if texts.null_count else texts
    wide = pa.types.is_large_string(texts.type)
    if not wide and not pa.types.is_string(texts.type):
        texts, wide = texts.cast(pa.large_string()), True
    _, off, data = texts.buffers()
    offsets = np.frombuffer(off, dtype=np.int64 if wide else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, dtype=np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, first): byte spans of all words in document order; words of document d are first[d]:first[d+1]."""
    inside = WORD_BYTE[data]
    before = np.zeros(len(data), dtype=bool)
    before[1:] = inside[:-1]
    cut = offsets[(offsets < len(data)) & (offsets >= 0)]
    before[cut] = False
    start = np.flatnonzero(inside & ~before)
    after = np.zeros(len(data), dtype=bool)
    after[:-1] = inside[1:]
    cut = offsets[(offsets > 0) & (offsets <= len(data))] - 1
    after[cut] = False
    end = np.flatnonzero(inside & ~after) + 1
    return start, end, np.searchsorted(start, offsets)


def byte_batches(batch: pa.RecordBatch, column: str, most: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts a batch so that a piece has at most `most` bytes of text, or one row."""
    sizes = np.diff(text_buffers(batch.column(column))[1])
    at = np.concatenate([[0], np.cumsum(sizes)])
    i = 0
    while i < batch.num_rows:
        j = max(i + 1, int(np.searchsorted(at, at[i] + most, side="right")) - 1)
        yield batch.slice(i, j - i)
        i = j


def slim(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only (doc_id, text), under those names and types; an id that isn't a whole number counts as null."""
    return docs.select(F.col(id_col).try_cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def row_key(id_col: str = "doc_id", text_col: str = "text") -> Column:
    """128 bits that stand for (id, text); rows equal in both are one document."""
    return F.md5(F.concat_ws("\x01", F.coalesce(F.col(id_col).cast("string"), F.lit("-")), F.coalesce(F.col(text_col), F.lit("\x00"))))


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir.  Where none is set, a local session - one process, as in tests - gets one of
    its own; on a cluster that is an error, as a folder of one machine would be lost with it."""
    sc = spark.sparkContext
    where = sc._jsc.sc().getCheckpointDir()
    if where.isDefined():
        return where.get()
    given = spark.conf.get("spark.checkpoint.dir", None)
    if given is None:
        if not sc.master.split("[")[0] == "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all machines share")
        import tempfile

        given = tempfile.mkdtemp(prefix="eonseek-checkpoint-")
    sc.setCheckpointDir(given)
    return given


def safe_checkpoint(df: DataFrame) -> DataFrame:
    """Cuts lineage by checkpoint() in the shared folder, which survives the loss of executors."""
    shared_folder(df.sparkSession)
    return df.checkpoint()
