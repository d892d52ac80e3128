"""Repeated passages by suffix arrays: induced sorting over shards of text that share anchors."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._text import byte_batches, mix64, row_key, safe_checkpoint, slim, span_hashes, text_buffers, words

MIN_WORDS, GRAM = 50, 10
SHARD_WORDS = 150_000
#: Contexts of an anchor from which on they are told apart by more than the anchor, and offsets of windows to it taken together then.
HOT, OFFSETS = 20_000, 8
#: Words of contexts in one Arrow batch.
BATCH_WORDS = 4 << 20

# ---------------------------------------------------------------- suffix arrays


def _types(s: np.ndarray) -> np.ndarray:
    """True where a suffix is smaller than the next one; the last symbol is the only least one."""
    n = len(s)
    step = np.sign(s[1:].astype(np.int64) - s[:-1])
    # Of equal neighbours the type is that of the next unequal pair.
    at = np.where(step != 0, np.arange(n - 1), n - 1)
    nxt = np.minimum.accumulate(at[::-1])[::-1]
    out = np.ones(n, dtype=bool)
    out[:-1] = step[np.minimum(nxt, n - 2)] > 0
    return out


def _induce(s: list[int], smaller: list[bool], ends: np.ndarray, seeds: list[int]) -> list[int]:
    """Order of all suffixes from that of the seeds (leftmost-smaller places), one scan each way."""
    n = len(s)
    sa = [-1] * n
    tail = ends.tolist()
    for j in reversed(seeds):
        c = s[j]
        tail[c] -= 1
        sa[tail[c]] = j
    head = [0, *ends.tolist()[:-1]]
    for i in range(n):
        j = sa[i] - 1
        if j >= 0 and not smaller[j]:
            c = s[j]
            sa[head[c]] = j
            head[c] += 1
    tail = ends.tolist()
    for i in range(n - 1, -1, -1):
        j = sa[i] - 1
        if j >= 0 and smaller[j]:
            c = s[j]
            tail[c] -= 1
            sa[tail[c]] = j
    return sa


def suffix_array(s: np.ndarray) -> np.ndarray:
    """Order of the suffixes of s: dense integers, of which the last, 0, occurs once."""
    n = len(s)
    if n <= 1:
        return np.arange(n)
    smaller = _types(s)
    lms = np.flatnonzero(smaller[1:] & ~smaller[:-1]) + 1
    ends = np.cumsum(np.bincount(s))
    text, kind = s.tolist(), smaller.tolist()
    sa = np.array(_induce(text, kind, ends, lms.tolist()))
    is_lms = np.zeros(n, dtype=bool)
    is_lms[lms] = True
    order = sa[is_lms[sa]]
    # Leftmost-smaller substrings, of which equal ones get one name.
    stop = np.full(n, n, dtype=np.int64)
    stop[lms[:-1]] = lms[1:] + 1
    raw = np.ascontiguousarray(s, dtype=np.int32).tobytes()
    parts = [raw[4 * a : 4 * b] for a, b in zip(order.tolist(), stop[order].tolist(), strict=True)]
    name = np.cumsum([0, *(x != y for x, y in zip(parts, parts[1:], strict=False))])
    if name[-1] + 1 < len(lms):
        names = np.empty(n, dtype=np.int64)
        names[order] = name
        order = lms[suffix_array(names[lms])]
    return np.array(_induce(text, kind, ends, order.tolist()))


def common_prefixes(s: np.ndarray, sa: np.ndarray) -> np.ndarray:
    """Length of each suffix's common prefix with the one before it in order, computed in text order and permuted."""
    n = len(s)
    before = np.empty(n, dtype=np.int64)
    before[sa[1:]] = sa[:-1]
    before[sa[0]] = -1
    text, phi, out = s.tolist(), before.tolist(), [0] * n
    size = 0
    for i in range(n):
        j = phi[i]
        if j < 0:
            size = 0
            continue
        while text[i + size] == text[j + size]:
            size += 1
        out[i] = size
        if size:
            size -= 1
    return np.array(out)[sa]


def repeated_starts(contexts: list[np.ndarray], owners: list[int], least: int) -> list[np.ndarray]:
    """For each context the places at which `least` words begin that a context of another owner holds, too."""
    count = len(contexts)
    sizes = np.array([len(c) for c in contexts])
    _, dense = np.unique(np.concatenate(contexts), return_inverse=True)
    # A separator of its own behind each context, all below the words; the last is the least.
    s = np.zeros(len(dense) + count, dtype=np.int64)
    at = np.cumsum(sizes + 1) - 1
    place = np.ones(len(s), dtype=bool)
    place[at] = False
    s[place] = dense + count
    s[at] = np.arange(count - 1, -1, -1)
    sa = suffix_array(s)
    lcp = common_prefixes(s, sa)
    first = np.flatnonzero(lcp < least)
    owner = np.repeat(np.array(owners, dtype=np.int64), sizes + 1)[sa]
    differ = np.minimum.reduceat(owner, first) != np.maximum.reduceat(owner, first)
    hit = np.zeros(len(s), dtype=bool)
    hit[sa[np.repeat(differ, np.diff(np.append(first, len(s))))]] = True
    begin = at - sizes
    return [np.flatnonzero(hit[b : b + n]) for b, n in zip(begin.tolist(), sizes.tolist(), strict=True)]


# ---------------------------------------------------------------- anchors


def anchors(h: np.ndarray, first: np.ndarray, least: int = MIN_WORDS, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document, gram hash, lo, hi, at): the windows of `least` words starting at lo..hi of a document whose least gram, at `at`, this is.

    Equal windows have equal least grams, wherever they stand; of equal grams in a window the first counts.
    """
    empty = np.zeros(0, dtype=np.int64)
    span = least - gram + 1
    n = np.diff(first)
    if len(h) < least:
        return empty, empty.astype(np.uint64), empty, empty, empty
    g = np.zeros(len(h) - gram + 1, dtype=np.uint64)
    for j in range(gram):
        g = mix64(g * np.uint64(0xD6E8FEB86659FD93) + h[j : j + len(g)])
    # Sliding minimum of (hash, position) by doubling; positions break ties to the left.
    best = np.arange(len(g))
    width = 1
    while width < span:
        shift = min(width, span - width)
        a, b = best[: len(best) - shift], best[shift:]
        best = np.where(g[b] < g[a], b, a)
        width += shift
    doc = np.repeat(np.arange(len(n)), n)[: len(best)]
    inside = np.arange(len(best)) + least <= first[1:][doc]
    w, least_at, doc = np.flatnonzero(inside), best[inside], doc[inside]
    if not len(w):
        return empty, empty.astype(np.uint64), empty, empty, empty
    new = np.ones(len(w), dtype=bool)
    new[1:] = (least_at[1:] != least_at[:-1]) | (doc[1:] != doc[:-1])
    at = np.flatnonzero(new)
    last = np.append(at[1:], len(w)) - 1
    d = doc[at]
    return d, g[least_at[at]], w[at] - first[d], w[last] - first[d], least_at[at] - first[d]


def _word_hashes(batch: pa.RecordBatch, column: int) -> tuple[np.ndarray, np.ndarray]:
    import pyarrow.compute as pc

    data, offsets = text_buffers(pc.utf8_lower(batch.column(column)))
    start, end, first = words(data, offsets)
    return span_hashes(data, start, end), first


def _emit_anchors(least: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_batches(whole, "text", 1 << 20):
                h, first = _word_hashes(batch, 1)
                d, f, lo, hi, at = anchors(h, first, least, gram)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(d)), pa.array(f.view(np.int64)), *(pa.array(x.astype(np.int32)) for x in (lo, hi, at))], names=["row", "anchor", "lo", "hi", "at"])

    return run


def split_hot(row: np.ndarray, anchor: np.ndarray, lo: np.ndarray, hi: np.ndarray, at: np.ndarray, h: np.ndarray, first: np.ndarray, least: int, offsets: int) -> tuple[np.ndarray, ...]:
    """(row, anchor, lo, hi) of the same windows, under anchors that also know the words that windows of neighbouring offsets share.

    Equal windows have their least gram at equal offsets, so they stay together; windows that merely have
    the gram in common part, unless least - offsets + 1 words around it are the same.
    """
    out = []
    for group in range(-(-least // offsets)):
        near, far = group * offsets, min(least, (group + 1) * offsets) - 1
        # Windows whose offset of the gram is near..far.
        a, b = np.maximum(lo, at - far), np.minimum(hi, at - near)
        on = np.flatnonzero(a <= b)
        if not len(on):
            continue
        begin, size = first[row[on]] + at[on] - near, least - (far - near)
        key = anchor[on].view(np.uint64) + np.uint64(group + 1)
        for j in range(size):
            key = mix64((key ^ h[begin + j]) * np.uint64(0xD6E8FEB86659FD93))
        out.append((row[on], key.view(np.int64), a[on], b[on]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def merged_contexts(row: np.ndarray, anchor: np.ndarray, lo: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, ...]:
    """(row, anchor, lo, end) with those of one row and anchor that overlap or touch made one; end is exclusive."""
    order = np.lexsort((lo, anchor, row))
    row, anchor, lo, end = row[order], anchor[order], lo[order], end[order]
    new = np.ones(len(row), dtype=bool)
    new[1:] = (row[1:] != row[:-1]) | (anchor[1:] != anchor[:-1]) | (lo[1:] > end[:-1])
    start = np.flatnonzero(new)
    return row[start], anchor[start], lo[start], end[np.append(start[1:], len(row)) - 1] if len(row) else end


def _emit_contexts(least: int, offsets: int = OFFSETS):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_batches(whole, "text", 1 << 20):
                h, first = _word_hashes(batch, 1)
                small = (h >> np.uint64(32)).astype(np.uint32).view(np.int32)
                lists = batch.column(2)
                flat = lists.flatten()
                row = np.repeat(np.arange(batch.num_rows), np.diff(lists.offsets.to_numpy()))
                lo, hi, at = (flat.field(k).to_numpy().astype(np.int64) for k in ("lo", "hi", "at"))
                anchor, hot = flat.field("anchor").to_numpy(), flat.field("hot").to_numpy(zero_copy_only=False)
                if hot.any():
                    some = split_hot(row[hot], anchor[hot], lo[hot], hi[hot], at[hot], h, first, least, offsets)
                    row, anchor, lo, hi = (np.concatenate([x[~hot], y]) for x, y in zip((row, anchor, lo, hi), some, strict=True))
                # A text that repeats itself has a context at each of its words; as one they are no longer than it is.
                row, anchor, lo, end = merged_contexts(row, anchor, lo, hi + least)
                count = end - lo
                total = np.concatenate([[0], np.cumsum(count)])
                i = 0
                while i < len(row):
                    j = max(i + 1, int(np.searchsorted(total, total[i] + BATCH_WORDS, side="right")) - 1)
                    off = total[i : j + 1] - total[i]
                    index = np.repeat(first[row[i:j]] + lo[i:j] - off[:-1], count[i:j]) + np.arange(off[-1])
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(anchor[i:j]), batch.column(0).take(pa.array(row[i:j])), pa.array(lo[i:j].astype(np.int32)), pa.ListArray.from_arrays(off.astype(np.int32), small[index])],
                        names=["anchor", "row", "lo", "words"],
                    )
                    i = j

    return run


def _shards(least: int, shard_words: int):
    def solve(held: list[tuple[int, bytes, list[tuple[bytes, int]]]]) -> Iterator[tuple[bytes, int, int]]:
        contexts = [np.frombuffer(w, dtype=np.int32) for _, w, _ in held]
        number: dict[bytes, int] = {}
        owners = []
        for k, (_, _, places) in enumerate(held):
            rows = {r for r, _ in places}
            # A context that several documents hold is foreign to every other.
            owners.append(number.setdefault(places[0][0], len(number)) if len(rows) == 1 else -1 - k)
        for (_, w, places), owner, starts in zip(held, owners, repeated_starts(contexts, owners, least), strict=True):
            size = len(w) // 4
            if owner < 0:
                for row, lo in places:
                    yield row, lo, lo + size
            elif len(starts):
                cut = np.flatnonzero(np.diff(starts) > 1)
                for a, b in zip(starts[np.r_[0, cut + 1]].tolist(), starts[np.r_[cut, len(starts) - 1]].tolist(), strict=True):
                    for row, lo in places:
                        yield row, lo + a, lo + b + least

    def table(found: list[tuple[bytes, int, int]]) -> pa.RecordBatch:
        r, a, b = zip(*found, strict=True)
        return pa.RecordBatch.from_arrays([pa.array(r, pa.binary()), pa.array(a, pa.int32()), pa.array(b, pa.int32())], names=["row", "start_word", "end_word"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, group, current = [], 0, {}, None
        for batch in batches:
            anchor, rows, los = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()
            lists = batch.column(3)
            offsets, values = lists.offsets.to_numpy(), lists.values.to_numpy()
            for i, f in enumerate(anchor):
                if f != current:
                    held += [(current, w, p) for w, p in group.items()] if len(group) > 1 or any(len(p) > 1 for p in group.values()) else []
                    size += sum(len(w) for w in group) // 4
                    group, current = {}, f
                    if size >= shard_words:
                        if found := list(solve(held)):
                            yield table(found)
                        held, size = [], 0
                group.setdefault(values[offsets[i] : offsets[i + 1]].tobytes(), []).append((rows[i], los[i]))
        held += [(current, w, p) for w, p in group.items()]
        if held and (found := list(solve(held))):
            yield table(found)

    return run


def repeated_passages(docs: DataFrame, min_words: int = MIN_WORDS, gram: int = GRAM, shard_words: int = SHARD_WORDS, hot: int = HOT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start_word, end_word): the maximal stretches of words of which every min_words are in another document, too.

    Words are runs of letters and digits, lower-cased and counted from 0; end_word is exclusive.  Each window
    of min_words is known by its least hashed gram, its anchor, so equal windows meet at one anchor
    wherever they stand.  Anchors of a single document are dropped; the contexts of the others - all windows of an
    anchor, overlapping ones of a document as one - are gathered by anchor, identical ones of them once, and laid
    end to end in shards.  Anchors of more than `hot` contexts are cut into finer ones, which know the words
    that windows of nearly one offset have in common, too, so that no task gathers what only shares a phrase.  A shard's
    suffix array is built by induced sorting (types, leftmost-smaller substrings, recursion on their names, two
    linear scans), the common prefixes in text order; suffixes that share min_words with one of another
    document give the result.  Exact but for hash collisions; no passage, document or anchor is capped.

    Rows with equal id and text are one document; null and empty texts and those under min_words hold no
    passage; null ids are reported as null; repeats inside one document alone don't count; an empty table gives
    an empty result.  What stays in one task are ever different surroundings of the same 43 words or more.
    """
    rows = slim(docs, id_col, text_col).where("text IS NOT NULL").withColumn("row", F.unhex(row_key()))
    every = safe_checkpoint(rows.select("row", "text").mapInArrow(_emit_anchors(min_words, gram), "row binary, anchor long, lo int, hi int, at int"))
    shared = every.groupBy("anchor").agg(F.min(F.xxhash64("row")).alias("a"), F.max(F.xxhash64("row")).alias("b"), F.count("*").alias("n")).where("a <> b").select("anchor", (F.col("n") > hot).alias("hot"))
    wanted = every.join(shared, "anchor").groupBy("row").agg(F.collect_set(F.struct("lo", "hi", "anchor", "at", "hot")).alias("places"))
    texts = rows.select("row", "text").join(wanted, "row").dropDuplicates(["row"])
    contexts = texts.select("row", "text", "places").mapInArrow(_emit_contexts(min_words), "anchor long, row binary, lo int, words array<int>")
    found = contexts.repartition("anchor").sortWithinPartitions("anchor").mapInArrow(_shards(min_words, shard_words), "row binary, start_word int, end_word int")
    order = Window.partitionBy("row").orderBy("start_word", "end_word")
    reach = F.max("end_word").over(order.rowsBetween(Window.unboundedPreceding, -1))
    merged = (
        found.withColumn("new", F.when(F.col("start_word") <= reach, 0).otherwise(1))
        .withColumn("island", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
        .groupBy("row", "island").agg(F.min("start_word").alias("start_word"), F.max("end_word").alias("end_word"))
    )
    ids = rows.select("row", "doc_id").distinct()
    return merged.join(ids, "row").select("doc_id", "start_word", "end_word")
