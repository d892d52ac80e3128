"""Document fingerprints by locally consistent parsing with deterministic coin tossing."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ._text import byte_batches, mix64, slim, text_buffers

#: The sketch has the phrase names of this level; a level shortens a string two- to fourfold or so.
SKETCH_LEVEL = 5
#: Names of this level and above are reported with their level; its phrases have about two words.
LOWEST_LEVEL = 3
#: Rounds of label reduction: 64-bit names have labels below 128, then 14, 8, 6.
ROUNDS = 4
_GOLD = np.uint64(0x9E3779B97F4A7C15)
SCHEMA = "doc_id long, levels int, root long, sketch array<long>, phrases array<struct<level: int, name: long>>"


def _low_bit(x: np.ndarray) -> np.ndarray:
    """Index of the lowest set bit of nonzero words."""
    low = (x & (~x + x.dtype.type(1))).astype(np.float64)
    return (np.frexp(low)[1] - 1).astype(np.uint8)


def _toss(names: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Labels 0..5 that differ between neighbours of a document; a name has no equal neighbour."""
    left = np.empty_like(names)
    left[1:] = names[:-1]
    left[first] = ~names[first]
    bit = _low_bit(names ^ left)
    label = (bit << np.uint8(1)) | ((names >> bit.astype(names.dtype)) & names.dtype.type(1)).astype(np.uint8)
    for _ in range(ROUNDS - 1):
        left = np.empty_like(label)
        left[1:] = label[:-1]
        # A document's first label is compared with its own inverse: bit 0.
        left[first] = label[first] ^ np.uint8(1)
        bit = _LOW[label ^ left]
        label = (bit << np.uint8(1)) | ((label >> bit) & np.uint8(1))
    return label


_LOW = np.array([0] + [(i & -i).bit_length() - 1 for i in range(1, 256)], dtype=np.uint8)


def _name(values: np.ndarray, start: np.ndarray, kind: int) -> np.ndarray:
    """Names of the phrases that begin at start: a polynomial in the names inside, mixed."""
    if not len(start):
        return np.zeros(0, dtype=np.uint64)
    ends = np.append(start[1:], len(values))
    size = ends - start
    out = np.full(len(start), np.uint64((kind + 1) * int(_GOLD) % 2**64), dtype=np.uint64)
    for k in range(int(size.max())):
        has = np.flatnonzero(size > k) if k else slice(None)
        at = start[has] + k
        out[has] = (out[has] ^ values[at]) * np.uint64(0xD6E8FEB86659FD93)
        out[has] ^= out[has] >> np.uint64(32)
    return mix64(out)


def _runs(names: np.ndarray, first: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
    """Merges each run of one name to a name of (name, length); (names, documents' first positions)."""
    new = np.ones(len(names), dtype=bool)
    new[1:] = names[1:] != names[:-1]
    new[first] = True
    start = np.flatnonzero(new)
    size = np.diff(np.append(start, len(names))).astype(np.uint64)
    kept = names[start]
    long = size > 1
    kept[long] = mix64(kept[long] ^ (size[long] * _GOLD) ^ np.uint64(level))
    return kept, np.searchsorted(start, first)


def parse_level(names: np.ndarray, first: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
    """One level of the parse of concatenated non-empty strings whose first positions are `first`.

    Cuts fall where a label is a local minimum, or at a document's start, so they depend on a few names
    to the left and one to the right alone: equal substrings are cut alike except near their ends.
    """
    names, first = _runs(names, first, level)
    label = _toss(names, first)
    cut = np.zeros(len(names), dtype=bool)
    cut[1:-1] = (label[1:-1] < label[:-2]) & (label[1:-1] < label[2:])
    # No cut next to a document's ends: phrases there would have one name only.
    cut[first[1:] - 1] = False
    cut[first] = True
    start = np.flatnonzero(cut)
    return _name(names, start, level), np.searchsorted(start, first)


def parse_batch(data: np.ndarray, offsets: np.ndarray, lowest: int) -> tuple[np.ndarray, np.ndarray, list[tuple[int, np.ndarray, np.ndarray]]]:
    """(levels, root, parts) of a batch; empty documents have 0 levels and root 0.

    A part is (level, document of each phrase, name of each phrase), one for each level from lowest up, and
    before that for the documents that end there.
    """
    n = len(offsets) - 1
    levels, root = np.zeros(n, dtype=np.int32), np.zeros(n, dtype=np.uint64)
    parts: list[tuple[int, np.ndarray, np.ndarray]] = []
    live = np.flatnonzero(np.diff(offsets) > 0)
    names = mix64(data.astype(np.uint64) + np.uint64(1))
    first = offsets[live]
    level = 0
    while len(live):
        size = np.diff(np.append(first, len(names)))
        over = size == 1
        if level >= lowest:
            parts.append((level, np.repeat(live, size), names))
        elif over.any():
            parts.append((level, live[over], names[first[over]]))
        if over.any():
            levels[live[over]], root[live[over]] = level, names[first[over]]
            keep = np.repeat(~over, size)
            live, size, names = live[~over], size[~over], names[keep]
            first = np.cumsum(size) - size
            if not len(live):
                break
        level += 1
        names, first = parse_level(names, first, level)
    return levels, root, parts


def _distinct(doc: np.ndarray, level: np.ndarray, name: np.ndarray) -> np.ndarray:
    """Positions of one of each (document, level, name), in this order."""
    order = np.lexsort((name, level, doc))
    d, v, x = doc[order], level[order], name[order]
    new = np.ones(len(order), dtype=bool)
    new[1:] = (d[1:] != d[:-1]) | (v[1:] != v[:-1]) | (x[1:] != x[:-1])
    return order[new]


def _flat(parts: list[tuple[int, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, level, name) of the distinct phrases of parts."""
    if not parts:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int32), np.zeros(0, dtype=np.int64)
    doc, name = np.concatenate([d for _, d, _ in parts]), np.concatenate([x for _, _, x in parts]).view(np.int64)
    level = np.repeat(np.array([k for k, _, _ in parts], dtype=np.int32), [len(d) for _, d, _ in parts])
    at = _distinct(doc, level, name)
    return doc[at], level[at], name[at]


def fingerprint_batch(data: np.ndarray, offsets: np.ndarray, sketch_level: int = SKETCH_LEVEL) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """(levels, root, sketches) of each document of a batch; empty ones have 0 levels and root 0."""
    levels, root, parts = parse_batch(data, offsets, sketch_level)
    doc, _, name = _flat([p for p in parts if p[0] <= sketch_level])
    return levels, root, np.split(name, np.searchsorted(doc, np.arange(1, len(levels)))) if len(levels) else []


def phrase_batch(data: np.ndarray, offsets: np.ndarray, lowest: int = LOWEST_LEVEL) -> list[set[tuple[int, int]]]:
    """The (level, name) pairs of each document of a batch."""
    levels, _, parts = parse_batch(data, offsets, lowest)
    out: list[set[tuple[int, int]]] = [set() for _ in levels]
    for d, k, x in zip(*(c.tolist() for c in _flat(parts)), strict=True):
        out[d].add((k, x))
    return out


def fingerprints(docs: DataFrame, sketch_level: int = SKETCH_LEVEL, id_col: str = "doc_id", text_col: str = "text", lowest: int = LOWEST_LEVEL) -> DataFrame:
    """(doc_id, levels, root, sketch, phrases) for every row.

    The text's UTF-8 bytes are parsed level by level: runs of a name are merged, coin tossing gives
    neighbours different small labels, phrases are cut at labels' local minima, and a phrase's name is a hash
    of the names in it, the same in every document and on every machine.  root is the name of the whole text
    (equal texts have equal roots); sketch is the sorted set of phrase names at sketch_level (of the last level
    of a text that ends before); phrases are the distinct names of every level from lowest up, each with its
    level.  Documents with a common passage share the names of the phrases that lie clear of the passage's
    ends, wherever it stands in them: short passages those of low levels, long ones those of high levels too.

    Narrow: numpy over Arrow batches, no shuffle.  Null and empty texts have 0 levels, root 0, an empty
    sketch and no phrases; null and repeated ids keep their rows; an empty table gives an empty result; a text
    is parsed whole.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_batches(whole, "text", 1 << 20):
                levels, root, parts = parse_batch(*text_buffers(batch.column(1)), min(lowest, sketch_level))
                doc, level, name = _flat(parts)
                last = level == np.minimum(sketch_level, levels[doc])
                told = level >= np.minimum(lowest, levels[doc])
                edges = np.arange(len(levels) + 1)
                sketch = pa.ListArray.from_arrays(np.searchsorted(doc[last], edges).astype(np.int32), name[last])
                pairs = pa.StructArray.from_arrays([level[told], name[told]], names=["level", "name"])
                phrases = pa.ListArray.from_arrays(np.searchsorted(doc[told], edges).astype(np.int32), pairs)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(levels), pa.array(root.view(np.int64)), sketch, phrases], names=["doc_id", "levels", "root", "sketch", "phrases"])

    return slim(docs, id_col, text_col).mapInArrow(run, SCHEMA)


def resemblance(a: np.ndarray, b: np.ndarray) -> float:
    """Share of common phrase names of two sketches; 1 for two empty ones."""
    a, b = set(map(int, a)), set(map(int, b))
    return len(a & b) / len(a | b) if a | b else 1.0
