"""Benchmark decontamination: pigeonhole pieces by Aho-Corasick, verified by Myers' bit-parallel distance."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._text import slim

#: Edits allowed per character of a test item.
ERROR_RATE = 0.08
#: Bytes of test items that one automaton may hold; a larger benchmark is matched in several passes.
MAX_ITEM_BYTES = 32 << 20
SCHEMA = "doc_id long, item_id long, distance int"
_WORDS = re.compile(r"[\W_]+")
_built: dict[str, Matcher] = {}


def normalise(text: str) -> str:
    """Lower-case words with single spaces: marks, capitals and line breaks are no edits."""
    return _WORDS.sub(" ", text.lower()).strip()


def budget(length: int, rate: float = ERROR_RATE) -> int:
    return int(length * rate)


def pieces(item: str, k: int) -> list[tuple[int, str]]:
    """k+1 pieces (offset, text) that make up the item, of equal lengths but for one character."""
    cut = [len(item) * i // (k + 1) for i in range(k + 2)]
    return [(a, item[a:b]) for a, b in zip(cut, cut[1:], strict=False) if b > a]


def masks(pattern: str) -> dict[str, int]:
    out: dict[str, int] = {}
    for i, c in enumerate(pattern):
        out[c] = out.get(c, 0) | 1 << i
    return out


def best_distance(peq: dict[str, int], m: int, text: str, stop_at: int = 0) -> int:
    """Least edit distance of a pattern of m characters and any substring of text, by Myers' recurrence."""
    full, top = (1 << m) - 1, 1 << (m - 1)
    pv, mv, score = full, 0, m
    best = m
    get = peq.get
    for c in text:
        eq = get(c, 0)
        xv = eq | mv
        xh = (((eq & pv) + pv) ^ pv) | eq
        ph = mv | ~(xh | pv) & full
        mh = pv & xh
        if ph & top:
            score += 1
        elif mh & top:
            score -= 1
            if score < best:
                best = score
                if best <= stop_at:
                    return best
        ph = ph << 1 & full
        mh = mh << 1 & full
        pv = mh | ~(xv | ph) & full
        mv = ph & xv
    return best


class Matcher:
    def __init__(self, items: list[tuple[int, str]], rate: float):
        import ahocorasick

        self.items = []
        where: dict[str, list[tuple[int, int]]] = {}
        for item_id, raw in items:
            text = normalise(raw)
            if not text:
                continue
            k = budget(len(text), rate)
            at = len(self.items)
            self.items.append((item_id, text, k, masks(text)))
            for offset, piece in pieces(text, k):
                where.setdefault(piece, []).append((at, offset))
        self.auto = ahocorasick.Automaton()
        for piece, places in where.items():
            self.auto.add_word(piece, (len(piece), places))
        if where:
            self.auto.make_automaton()
        self.any = bool(where)

    def find(self, raw: str) -> list[tuple[int, int]]:
        """(item_id, distance) of each item that is in the text within its budget."""
        text = normalise(raw)
        if not self.any or not text:
            return []
        hits: dict[int, set[int]] = {}
        for end, (size, places) in self.auto.iter(text):
            for at, offset in places:
                hits.setdefault(at, set()).add(end + 1 - size - offset)
        found = []
        for at, starts in hits.items():
            item_id, item, k, peq = self.items[at]
            best, m = k + 1, len(item)
            lo = hi = None
            # An occurrence with k edits that holds the piece begins within k of where the piece puts the item.
            for s in [*sorted(starts), None]:
                if lo is not None and (s is None or s - k > hi):
                    window = text[max(0, lo) : hi]
                    if len(window) >= m - k:
                        best = min(best, best_distance(peq, m, window))
                        if best == 0:
                            break
                    lo = None
                if s is not None:
                    lo, hi = (s - k if lo is None else lo), s + m + k
            if best <= k:
                found.append((item_id, best))
        return found


def matcher(items: list[tuple[int, str]], rate: float) -> Matcher:
    key = hashlib.md5(repr((items, rate)).encode()).hexdigest()
    if key not in _built:
        _built.clear()
        _built[key] = Matcher(items, rate)
    return _built[key]


def item_groups(benchmark: DataFrame, item_col: str = "item_id", text_col: str = "text", most: int = MAX_ITEM_BYTES) -> Iterator[list[tuple[int, str]]]:
    """The benchmark's items in groups of bounded size, so that no group outgrows the driver or a worker.

    All texts of an item id are in one group, so that a document's least distance to them is known where it is found.
    """
    rows = benchmark.select(F.col(item_col).try_cast("long").alias("item_id"), F.col(text_col).cast("string").alias("text")).where("item_id IS NOT NULL AND text IS NOT NULL").distinct()
    total = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0)).alias("b")).first()["b"]
    n = max(1, -(-2 * total // most)) if total > most else 1
    for g in range(n):
        part = rows if n == 1 else rows.where(F.pmod(F.xxhash64("item_id"), F.lit(n)) == g)
        got = sorted((r["item_id"], r["text"]) for r in part.collect())
        if got or g == 0:
            yield got


def contaminated(docs: DataFrame, benchmark: DataFrame, error_rate: float = ERROR_RATE, id_col: str = "doc_id", text_col: str = "text", max_item_bytes: int = MAX_ITEM_BYTES) -> DataFrame:
    """(doc_id, item_id, distance): test items that a document holds within error_rate edits a character.

    Item and text are reduced to lower-case words.  An item with an error budget of k edits is cut into k+1
    pieces, of which at least one is unharmed in any occurrence; one automaton finds the pieces of all
    items in one scan of the whole text, and Myers' recurrence gives the least distance around each hit, so no
    occurrence within the budget is missed.  The items' size is measured before they are collected: beyond
    max_item_bytes they are matched in several passes over the documents.

    Null and empty texts and items match nothing, nor do items without a word; null document ids stay
    null; an item id with several texts gives its least distance; each row of docs is matched, so repeated
    rows repeat; an empty table on either side gives an empty result.
    """
    rows = slim(docs, id_col, text_col).where("text IS NOT NULL")
    out = None
    for items in item_groups(benchmark, most=max_item_bytes):

        def run(batches: Iterator[pa.RecordBatch], items: list = items) -> Iterator[pa.RecordBatch]:
            m = matcher(items, error_rate)
            for batch in batches:
                at, ids, distances = [], [], []
                for i, text in enumerate(batch.column(1)):
                    best: dict[int, int] = {}
                    for item_id, d in m.find(text.as_py()):
                        best[item_id] = min(d, best.get(item_id, d))
                    for item_id, d in best.items():
                        at.append(i)
                        ids.append(item_id)
                        distances.append(d)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at, pa.int64())), pa.array(ids, pa.int64()), pa.array(distances, pa.int32())], names=["doc_id", "item_id", "distance"])

        part = rows.mapInArrow(run, SCHEMA)
        out = part if out is None else out.unionByName(part)
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, error_rate: float = ERROR_RATE, text_col: str = "text", max_item_bytes: int = MAX_ITEM_BYTES) -> DataFrame:
    """docs without the rows that hold a test item; all columns as they are, null texts stay."""
    out, at = docs, docs.columns.index(text_col)
    for items in item_groups(benchmark, most=max_item_bytes):

        def run(batches: Iterator[pa.RecordBatch], items: list = items) -> Iterator[pa.RecordBatch]:
            m = matcher(items, error_rate)
            for batch in batches:
                yield batch.filter(pa.array([t is None or not m.find(t) for t in batch.column(at).to_pylist()], pa.bool_()))

        out = out.mapInArrow(run, docs.schema)
    return out

