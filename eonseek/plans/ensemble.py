"""Building and searching a configuration: routing, split with reference values, refinement along ranks."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.storage import cut, kept
from ..functions.time import domain
from ..operators import layouts
from ..operators.dictionary import boundary
from ..operators.layouts import Index
from ..operators.partition import by_rank, by_time, first_leaf
from ..operators.search import count_all, encode, probe
from .config import Configuration

#: Behind every element id.
BEHIND = 1 << 62


@dataclass
class Ensemble:
    config: Configuration
    dictionary: DataFrame
    leaves: list[Index]
    ranges: list[tuple[int, int]]
    objects: DataFrame | None = None
    #: The same over the lists of (element, eid) alone.
    over: Callable[[DataFrame], Ensemble] | None = None


def time_ranges(config: Configuration, lo: int, hi: int) -> list[tuple[int, int]]:
    """Closed ranges in ticks; neighbours share no tick unless their edges overlap."""
    width = hi - lo + 1
    at = lambda x: lo + int(x * width)
    return [(at(x.start), hi if x.end >= 1 else max(at(x.start), at(x.end) - 1)) for x in config.leaves]


def rank_ranges(config: Configuration, size: int) -> list[tuple[int, int]]:
    """Half-open ranges of ranks from the leaves' exponents of the dictionary's size."""
    ends = [0, *(boundary(size, x.end) for x in config.leaves[:-1]), max(1, size)]
    return [(a, max(a, b)) for a, b in zip(ends, ends[1:], strict=False)]


def rank_bounds(config: Configuration, dictionary: DataFrame) -> list[tuple[int, int]]:
    """Half-open ranges of element ids: those of the elements at the leaves' rank edges, which hold with gaps between
    ids too; ids that are given out later fall into the range around them, those behind the last into the last leaf."""
    size = (dictionary.agg(F.max("rank")).first()[0] or 0) + 1
    edges = [a for a, _ in rank_ranges(config, size)[1:]]
    ids = {r["rank"]: r["eid"] for r in dictionary.where(F.col("rank").isin(edges)).select("rank", "eid").collect()}
    ends = [0, *(ids.get(e, BEHIND) for e in edges), BEHIND]
    return [(a, max(a, b)) for a, b in zip(ends, ends[1:], strict=False)]


def build(config: Configuration, objects: DataFrame, dictionary: DataFrame, ranges: list[tuple[int, int]] | None = None, lists: DataFrame | None = None) -> Ensemble:
    """Leaves over their share of the collection; each is a plan of its own, so they are built side by side.

    ranges routes by given edges, as a batch goes to the leaves that are there; lists are those that are built, all
    of the dictionary's if it isn't given.
    """
    config.validate()
    lo, hi = domain(objects)
    if config.fanout == "by_time":
        ranges = ranges or time_ranges(config, lo, hi)
    elif config.fanout == "by_rank":
        ranges = ranges or rank_bounds(config, dictionary)
    over = lambda few: build(config, objects, dictionary, ranges, few)
    if config.fanout == "single":
        leaf = config.leaves[0]
        return Ensemble(config, dictionary, [layouts.build(leaf.layout, objects, dictionary, lists=lists, **leaf.arguments())], [(lo, hi)], objects, over)
    if config.fanout == "by_time":
        parted = by_time(objects, ranges)
        leaves = [layouts.build(x.layout, parted.where(F.col("leaf") == i).drop("leaf"), dictionary, lists=lists, **x.arguments()) for i, x in enumerate(config.leaves)]
        return Ensemble(config, dictionary, leaves, ranges, objects, over)
    parted = by_rank(layouts.postings(objects, dictionary) if lists is None else kept(layouts.postings(objects, lists)), ranges)
    leaves = []
    for i, x in enumerate(config.leaves):
        own = parted.where(F.col("leaf") == i).drop("leaf")
        if x.layout == "time_first":
            # A hierarchy over the objects of the leaf, in it only the leaf's elements.
            leaves.append(layouts.hierarchy_of_postings(own, dictionary, x.arguments()["m"], lo, hi))
        else:
            leaves.append(layouts.BUILD[x.layout](own, dictionary, **x.arguments()))
    return Ensemble(config, dictionary, leaves, ranges, objects, over)


def narrowed(ensemble: Ensemble, enc: DataFrame) -> Ensemble:
    """The ensemble over the lists that an encoded workload reads, each as it is in the whole; leaves are plans, so the others
    are never built.  Stored ensembles, and those begun with a built index, stay as they are."""
    return ensemble if ensemble.over is None else ensemble.over(layouts.asked(ensemble.dictionary, enc))


def route(ensemble: Ensemble, queries: DataFrame) -> DataFrame:
    """(qid, leaf): the leaves that a query has to ask."""
    if ensemble.config.fanout == "by_rank":
        enc = encode(queries, ensemble.dictionary)
        return by_rank(enc, ensemble.ranges).select("qid", "leaf").distinct()
    touched = F.filter(F.array(*[F.struct(F.lit(i).alias("leaf"), F.lit(a).alias("a"), F.lit(b).alias("b")) for i, (a, b) in enumerate(ensemble.ranges)]), lambda r: (F.col("q_start") <= r["b"]) & (F.col("q_end") >= r["a"]))
    return queries.select("qid", F.explode(touched).alias("r")).select("qid", F.col("r.leaf").alias("leaf"))


def _split(ensemble: Ensemble, whole: DataFrame, dedupe: str) -> DataFrame:
    out = None
    for i, (index, (a, b)) in enumerate(zip(ensemble.leaves, ensemble.ranges, strict=True)):
        enc = whole.where((F.col("q_start") <= b) & (F.col("q_end") >= a))
        c = layouts.candidates(layouts.pruned(index, enc), enc)
        if dedupe == "reference":
            # Elements of an object agree in their lifespan, so a pair is decided by one leaf as a whole.
            c = c.join(enc.where("pos = 0").select("qid", "q_start"), "qid").where(first_leaf(F.col("t_start"), F.col("q_start"), ensemble.ranges) == i)
        found = count_all(c)
        out = found if out is None else out.unionByName(found)
    return out if dedupe == "reference" else out.dropDuplicates(["qid", "oid"])


def _steps(ensemble: Ensemble, encoded: DataFrame) -> Iterator[tuple[Index, DataFrame, DataFrame]]:
    """From the leaf of the rarest elements on: (leaf, encoded elements of the queries that begin there, (qid, eids) of the
    others that have elements there)."""
    enc = cut(by_rank(encoded, ensemble.ranges).withColumn("begins", F.max("leaf").over(Window.partitionBy("qid"))))
    for i in range(len(ensemble.leaves) - 1, -1, -1):
        mine = enc.where(F.col("leaf") == i)
        yield ensemble.leaves[i], mine.where(F.col("begins") == i).drop("leaf", "begins"), mine.where(F.col("begins") > i).groupBy("qid").agg(F.collect_list("eid").alias("eids"))


def _begin(index: Index, fresh: DataFrame) -> DataFrame:
    """(qid, oid) that a leaf's own elements leave of the queries that begin in it."""
    here = fresh.groupBy("qid").agg(F.count("*").alias("here"))
    return layouts.candidates(layouts.pruned(index, fresh), fresh).groupBy("qid", "oid").agg(F.count("*").alias("c")).join(here, "qid").where("c = here").select("qid", "oid")


def _refine(ensemble: Ensemble, encoded: DataFrame) -> DataFrame:
    """A query begins in the leaf of its rarest elements; in each leaf of more frequent ones its candidates are looked up
    by (list, object), so that a common leaf costs what the rare ones leave, and queries without elements there nothing."""
    current = None
    for index, fresh, wanted in _steps(ensemble, encoded):
        found = _begin(index, fresh)
        current = found if current is None else probe(current, wanted, layouts.originals(index)).unionByName(found)
    return current


def search(ensemble: Ensemble, queries: DataFrame, dedupe: str = "reference", enc: DataFrame | None = None) -> DataFrame:
    """(qid, oid) of the whole configuration.  enc: the queries as encoded before, by a dictionary that knows more than the ensemble's."""
    if ensemble.config.fanout == "single":
        return layouts.search(ensemble.leaves[0], queries, enc=enc)
    if ensemble.config.fanout == "by_rank":
        return _refine(ensemble, encode(queries, ensemble.dictionary) if enc is None else enc)
    return _split(ensemble, cut(encode(queries, ensemble.dictionary)) if enc is None else enc, dedupe)


def work(ensemble: Ensemble, queries: DataFrame) -> DataFrame:
    """(qid, read) summed over the leaves that a query asks: entries looked at, and probes of candidates in later leaves."""
    out = None
    add = lambda w: w if out is None else out.unionByName(w)
    if ensemble.config.fanout == "by_rank":
        current = None
        for index, fresh, wanted in _steps(ensemble, encode(queries, ensemble.dictionary)):
            out = add(layouts.work_encoded(index, fresh))
            found = _begin(index, fresh)
            if current is not None:
                out = add(current.join(wanted, "qid").groupBy("qid").agg(F.sum(F.size("eids").cast("long")).alias("read")))
                current = probe(current, wanted, layouts.originals(index)).unionByName(found)
            else:
                current = found
    else:
        for index, (a, b) in zip(ensemble.leaves, ensemble.ranges, strict=True):
            mine = queries if ensemble.config.fanout == "single" else queries.where((F.col("q_start") <= b) & (F.col("q_end") >= a))
            out = add(layouts.work(index, mine))
    return out.groupBy("qid").agg(F.sum("read").alias("read"))


def store(ensemble: Ensemble, path: str) -> None:
    """Writes the leaves as stored layouts, each clustered for itself, with the configuration and its edges beside."""
    for i, index in enumerate(ensemble.leaves):
        layouts.store(index, f"{path}/{i}")
    meta = json.dumps({"config": ensemble.config.dump(), "ranges": ensemble.ranges})
    ensemble.dictionary.sparkSession.createDataFrame([(meta,)], "meta string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")


def open_stored(spark: SparkSession, path: str) -> Ensemble:
    """A stored ensemble; its leaves share the first one's dictionary."""
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    config = Configuration.parse(meta["config"])
    leaves = [layouts.open_stored(spark, f"{path}/{i}") for i in range(len(config.leaves))]
    return Ensemble(config, leaves[0].dictionary, leaves, [tuple(r) for r in meta["ranges"]])
