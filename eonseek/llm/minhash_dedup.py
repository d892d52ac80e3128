"""MinHash near-duplicates by an inverted join over signature coordinates."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._text import byte_batches, mix64, row_key, safe_checkpoint, slim, span_hashes, text_buffers, words

COORDINATES, MIN_MATCHES, SHINGLE = 64, 28, 3
_ODD = 0xD6E8FEB86659FD93


def shingles(data: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(hashes, first): of each document the hashes of its runs of k words; of shorter ones of all their words."""
    start, end, first = words(data, offsets)
    h = span_hashes(data, start, end)
    n = np.diff(first)
    count = np.where(n >= k, n - k + 1, np.minimum(n, 1))
    at = np.concatenate([[0], np.cumsum(count)])
    begin = np.repeat(first[:-1] - at[:-1], count) + np.arange(at[-1])
    stop = np.minimum(begin + k, np.repeat(first[1:], count))
    out = np.zeros(len(begin), dtype=np.uint64)
    for j in range(k):
        has = begin + j < stop
        out[has] = mix64(out[has] * np.uint64(_ODD) + h[begin[has] + j])
    return out, at


def signatures(data: np.ndarray, offsets: np.ndarray, coordinates: int = COORDINATES, k: int = SHINGLE) -> np.ndarray:
    """A row of 32-bit coordinates for each document; zeros where it has no word."""
    h, first = shingles(data, offsets, k)
    full = np.flatnonzero(np.diff(first) > 0)
    out = np.zeros((len(offsets) - 1, coordinates), dtype=np.int32)
    if not len(full):
        return out
    seeds = mix64(np.arange(1, 2 * coordinates + 1, dtype=np.uint64))
    for c in range(coordinates):
        v = h * (seeds[2 * c] | np.uint64(1)) + seeds[2 * c + 1]
        v ^= v >> np.uint64(32)
        v *= np.uint64(_ODD)
        out[full, c] = (np.minimum.reduceat(v, first[full]) >> np.uint64(32)).astype(np.uint32).view(np.int32)
    return out


def sign(docs: DataFrame, coordinates: int = COORDINATES, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, sig) of the (doc_id, text) rows that have a word; text is lower-cased, doc_id of any type."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        for whole in batches:
            for batch in byte_batches(whole, "text", 1 << 20):
                data, offsets = text_buffers(pc.utf8_lower(batch.column(1)))
                first = words(data, offsets)[2]
                has = np.diff(first) > 0
                sig = signatures(data, offsets, coordinates, shingle)[has]
                lists = pa.ListArray.from_arrays(np.arange(0, sig.size + 1, coordinates, dtype=np.int32), sig.ravel())
                yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(has)), lists], names=["doc_id", "sig"])

    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, sig array<int>")


def near_pairs(docs: DataFrame, coordinates: int = COORDINATES, min_matches: int = MIN_MATCHES, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_a, doc_b, matches, class_a, class_b), doc_a < doc_b: documents whose signatures agree in at least min_matches coordinates.

    Documents with equal signatures are one class, shown by the pairs of its least id with each other member
    (class_a == class_b); pairs between classes are those of the least ids that differ.  class_a and class_b
    number the classes of this result, so membership is part of it and expand_pairs() lists every pair of
    documents, while thousands of copies take thousands of rows.

    Documents without a word (null, empty, marks only) are in no pair; null ids are left out; rows with the
    same id are one document, which is in the class of each of its texts, has a row for each two classes it
    links and never pairs with itself; an empty table gives no pair.
    """
    members, links = _classes(slim(docs, id_col, text_col).where("doc_id IS NOT NULL AND text IS NOT NULL"), coordinates, min_matches, shingle)
    others = members.where("NOT first")
    same = others.select(F.col("rep").alias("doc_a"), F.col("doc_id").alias("doc_b"), F.lit(coordinates).alias("matches"), F.col("cls").alias("class_a"), F.col("cls").alias("class_b"))
    reps = members.where("first").select("cls", "rep").join(others.groupBy("cls").agg(F.min("doc_id").alias("next")), "cls", "left")
    side = lambda c: reps.select(F.col("cls").alias(c), F.struct(F.col("rep").alias("doc"), F.col("cls").alias("class")).alias(f"x_{c}"), F.struct(F.col("next").alias("doc"), F.col("cls").alias("class")).alias(f"y_{c}"))
    # An id with several texts may be the least of both classes: then the next of one stands for it, and where there is none, the two are one document.
    shown = "CASE WHEN x_a.doc <> x_b.doc THEN array(x_a, x_b) WHEN y_b.doc IS NOT NULL THEN array(x_a, y_b) WHEN y_a.doc IS NOT NULL THEN array(y_a, x_b) END"
    across = (
        links.join(side("a"), "a").join(side("b"), "b").withColumn("two", F.array_sort(F.expr(shown))).where("two IS NOT NULL")
        .select(F.expr("two[0].doc").alias("doc_a"), F.expr("two[1].doc").alias("doc_b"), "matches", F.expr("two[0].class").alias("class_a"), F.expr("two[1].class").alias("class_b"))
    )
    return same.unionByName(across)


def _classes(rows: DataFrame, coordinates: int, min_matches: int, shingle: int) -> tuple[DataFrame, DataFrame]:
    """Members (doc_id, cls, rep, first) and links (a, b, matches), a < b, of the classes of equal signatures of (doc_id, text) rows.

    rows have no nulls; ids are of any type that has an order.  A class has a number of its own, cls, and
    each id once, the least of which is rep (first: whether the row is that one's); links are the pairs of classes
    that agree in at least min_matches coordinates, all of them.

    The classes are posted under each coordinate-value pair.  A value that only one class has can't collide,
    and is never looked at again.  Of the other lists a class takes part in those of its prefix only: its
    coordinates - min_matches + 1 rarest values, of which the unshared ones count, as two classes with
    min_matches common values have one in both prefixes.  Prefix lists are joined, the long lists behind are
    skipped, and the candidates' collisions are counted over the whole signatures.  A class with too few shared
    values is dropped before.  Exact for signatures: nothing is capped.
    """
    signed = sign(rows, coordinates, shingle).select("doc_id", "sig", F.xxhash64("sig").alias("hash"), F.monotonically_increasing_id().alias("n"))
    # Whole signatures make the classes, the hash only speeds up the sort; a row's number names a class, as hashes of two might be equal.
    own = Window.partitionBy("hash", "sig").orderBy("doc_id")
    placed = signed.select("doc_id", "sig", F.first("n").over(own).alias("cls"), F.first("doc_id").over(own).alias("rep"), F.lag("doc_id").over(own).alias("last"))
    kept = safe_checkpoint(placed.where("NOT last <=> doc_id").select("doc_id", "cls", "rep", F.col("last").isNull().alias("first"), F.expr("IF(last IS NULL, sig, NULL)").alias("sig")))
    members, classes = kept.drop("sig"), kept.where("first").select("cls", "sig")

    token = F.posexplode("sig").alias("at", "value")
    posts = classes.select("cls", token).select("cls", F.expr("CAST(at AS LONG) << 32 | (value & 4294967295L)").alias("token"))
    # A window keeps rows as rows, and on disk where they are many: the list of a value that all boilerplate has is never gathered.
    shared = safe_checkpoint(posts.withColumn("freq", F.count("*").over(Window.partitionBy("token"))).where("freq > 1").select("token", F.col("freq").cast("int").alias("freq"), "cls"))
    prefix = coordinates - min_matches + 1
    mine = (
        shared.groupBy("cls")
        .agg(F.array_sort(F.collect_list(F.struct("freq", "token"))).alias("t"))
        .where(F.size("t") >= min_matches)
        .select("cls", F.explode(F.expr(f"slice(t, 1, {prefix} - ({coordinates} - size(t)))")).alias("x"))
        .select("cls", F.col("x.token").alias("token"))
    )
    candidates = mine.alias("l").join(mine.alias("r"), F.col("l.token") == F.col("r.token")).where("l.cls < r.cls").select(F.col("l.cls").alias("a"), F.col("r.cls").alias("b")).distinct()
    side = lambda c: classes.select(F.col("cls").alias(c), F.col("sig").alias(f"sig_{c}"))
    matches = " + ".join(f"IF(sig_a[{i}] = sig_b[{i}], 1, 0)" for i in range(coordinates))
    links = candidates.join(side("a"), "a").join(side("b"), "b").select("a", "b", F.expr(matches).alias("matches")).where(F.col("matches") >= min_matches)
    return members, safe_checkpoint(links)


def expand_pairs(pairs: DataFrame, coordinates: int = COORDINATES) -> DataFrame:
    """Every pair of documents that near_pairs() stands for, with the most matches of their texts; grows with the square of the groups of copies."""
    one = lambda side: pairs.select(F.col(f"class_{side}").alias("cls"), F.col(f"doc_{side}").alias("doc"))
    own = one("a").unionByName(one("b")).distinct()
    inside = own.alias("x").join(own.alias("y"), "cls").where("x.doc < y.doc").select(F.col("x.doc").alias("doc_a"), F.col("y.doc").alias("doc_b"), F.lit(coordinates).alias("matches"))
    across = pairs.where("class_a <> class_b").select("class_a", "class_b", "matches")
    across = across.join(own.select(F.col("cls").alias("class_a"), F.col("doc").alias("da")), "class_a").join(own.select(F.col("cls").alias("class_b"), F.col("doc").alias("db")), "class_b")
    return inside.unionByName(across.select(F.least("da", "db").alias("doc_a"), F.greatest("da", "db").alias("doc_b"), "matches")).where("doc_a <> doc_b").groupBy("doc_a", "doc_b").agg(F.max("matches").alias("matches"))


def groups(pairs: DataFrame) -> DataFrame:
    """(doc_id, group_id): connected components of the pairs, named by their least id.

    Each round links every node's larger neighbours, then its smaller ones, to the least of its
    neighbourhood; edges never multiply, no neighbourhood is gathered in memory, and the rounds needed grow
    with the logarithm of the largest component.
    """
    edges = safe_checkpoint(pairs.select(F.col("doc_a").alias("u"), F.col("doc_b").alias("v")).distinct())

    def stars(e: DataFrame, large: bool) -> DataFrame:
        both = e.select("u", "v").unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        if not large:
            both = both.where("v < u")
        low = both.groupBy("u").agg(F.min("v").alias("least")).select("u", F.least("u", "least").alias("least"))
        joined = both.join(low, "u")
        if large:
            return joined.where("v > u").select(F.col("v").alias("u"), F.col("least").alias("v")).where("u <> v").distinct()
        linked = joined.select(F.col("v").alias("u"), F.col("least").alias("v"))
        return linked.unionByName(low.select("u", F.col("least").alias("v"))).where("u <> v").distinct()

    digest = lambda e: e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
    before = None
    while True:
        edges = safe_checkpoint(stars(stars(edges, True), False))
        now = digest(edges)
        if now == before:
            break
        before = now
    return edges.select(F.col("u").alias("doc_id"), F.col("v").alias("group_id")).unionByName(edges.select(F.col("v").alias("doc_id"), F.col("v").alias("group_id"))).distinct()


def _grouped(members: DataFrame, links: DataFrame) -> DataFrame:
    """members with least: the least id of the classes that links connect with theirs."""
    names = groups(links.select(F.col("a").alias("doc_a"), F.col("b").alias("doc_b"))).select(F.col("doc_id").alias("cls"), "group_id")
    named = members.join(names, "cls", "left").withColumn("group_id", F.coalesce("group_id", "cls"))
    return named.join(named.groupBy("group_id").agg(F.min("rep").alias("least")), "group_id").drop("group_id")


def near_classes(docs: DataFrame, coordinates: int = COORDINATES, min_matches: int = MIN_MATCHES, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, class_id, links): a row for each document, with the least id of its near-duplicates' group and its number of links.

    links counts the other documents whose signatures agree with the document's in at least min_matches
    coordinates: all pairs of near_pairs(), expanded.  Groups are connected by links; a document without a
    link is a group of its own, also one without a word.  So rows grow as documents do, however large the groups.

    Rows with the same id are one document, linked by any of its texts; null ids are left out.
    """
    rows = slim(docs, id_col, text_col).where("doc_id IS NOT NULL")
    members, links = _classes(rows.where("text IS NOT NULL"), coordinates, min_matches, shingle)
    size = members.groupBy("cls").agg(F.count("*").alias("links"))
    near = links.select(F.col("a").alias("key"), F.col("b").alias("cls")).unionByName(links.select(F.col("b").alias("key"), F.col("a").alias("cls"))).unionByName(members.where("first").select(F.col("cls").alias("key"), "cls"))
    several = members.groupBy("doc_id").agg(F.count("*").alias("n"), F.min("cls").alias("b")).where("n > 1").select("doc_id", "b")
    if several.isEmpty():
        reached = near.join(size, "cls").groupBy("key").agg(F.sum("links").alias("links"))
        counted = members.join(reached.withColumnRenamed("key", "cls"), "cls").select("doc_id", "links")
    else:
        # An id in several classes joins them, and counts once wherever more than one of them is reached.
        several = safe_checkpoint(members.join(several, "doc_id").select("doc_id", "cls", "b"))
        links = links.select("a", "b").unionByName(several.where("cls <> b").select(F.col("cls").alias("a"), "b"))
        one = members.join(several.select("doc_id").distinct(), "doc_id", "left_anti")
        size = one.groupBy("cls").agg(F.count("*").alias("links"))

        def reach(near: DataFrame) -> DataFrame:
            twice = near.join(several.select(F.col("doc_id").alias("other"), "cls"), "cls").groupBy("key").agg(F.count_distinct("other").alias("links"))
            return near.join(size, "cls").groupBy("key").agg(F.sum("links").alias("links")).unionByName(twice).groupBy("key").agg(F.sum("links").alias("links"))

        alone = one.join(reach(near).withColumnRenamed("key", "cls"), "cls").select("doc_id", "links")
        own = several.select("doc_id", F.col("cls").alias("key")).join(near, "key").select(F.col("doc_id").alias("key"), "cls").distinct()
        counted = alone.unionByName(reach(own).select(F.col("key").alias("doc_id"), "links"))
    least = _grouped(members, links).groupBy("doc_id").agg(F.min("least").alias("class_id"))
    found = least.join(counted, "doc_id").withColumn("links", F.col("links") - 1)
    return rows.select("doc_id").distinct().join(found, "doc_id", "left").select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("links", F.lit(0).cast("long")).alias("links"))


def drop_near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", coordinates: int = COORDINATES, min_matches: int = MIN_MATCHES, shingle: int = SHINGLE) -> DataFrame:
    """docs without the near-duplicates: of each group the document with the least id stays, once.

    Documents are told apart by id and text: of rows with one id but several texts each is in the groups of
    its own text.  Rows that repeat both are one document, of which one row stays.  Rows with a null id, or
    without a word, are in no group and stay.
    """
    key = F.struct(F.col("doc_id").alias("id"), F.xxhash64("text").alias("hash"))
    rows = slim(docs, id_col, text_col).where("doc_id IS NOT NULL AND text IS NOT NULL").select(key.alias("doc_id"), "text")
    members, links = _classes(rows, coordinates, min_matches, shingle)
    gone = _grouped(members, links).where("doc_id <> least").select(F.col("doc_id.id").alias("_id"), F.col("doc_id.hash").alias("_hash"))
    # The row travels in a struct, so that no column of docs can clash with the keys.
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col(id_col).try_cast("long").alias("_id"), F.xxhash64(F.col(text_col).cast("string")).alias("_hash"), row_key(id_col, text_col).alias("_key"))
    return keyed.join(gone, ["_id", "_hash"], "left_anti").dropDuplicates(["_key"]).select("row.*")
