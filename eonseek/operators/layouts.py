"""The physical layouts: plain, sliced, sharded and hierarchical postings, and the time-first hierarchy.

A layout is built from postings (or objects) and answers encoded queries with candidates: rows
(qid, n_el, pos, oid), each query-element-object once, of entries whose lifespan overlaps the query.
"""

from __future__ import annotations

import json
from bisect import bisect_right
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import tuning
from ..functions.storage import cut, kept
from ..functions.time import cell, domain
from .dictionary import list_stats
from .search import count_all, encode, oid_bucket, probe, rarest_first

RESIDUAL = "t_start <= q_end AND q_start <= t_end"
#: Entries that the staircase's greedy takes at once; longer lists are cut by start.
SHARD_CHUNK = 1_000_000
QUANTILES = 1_000
#: Lists that are sent to all executors at most, when a collection is searched for them; more are joined by a shuffle.
FEW_LISTS = 100_000
#: Later cells of a height that a query names one by one; more are read as blocks, of which a height has 2 ** BLOCK_BITS.
NEAR_CELLS, BLOCK_BITS = 32, 6


@dataclass
class Index:
    """Tables of a built layout with what its queries need to know."""

    layout: str
    entries: DataFrame
    dictionary: DataFrame
    stats: DataFrame | None = None
    params: dict = field(default_factory=dict)
    extra: dict[str, DataFrame] = field(default_factory=dict)


def postings(objects: DataFrame, dictionary: DataFrame) -> DataFrame:
    """(eid, oid, t_start, t_end): one entry an element and object."""
    flat = objects.select("oid", "t_start", "t_end", F.explode("psi").alias("element"))
    return flat.join(dictionary.select("element", "eid"), "element").select("eid", "oid", "t_start", "t_end")


def asked(dictionary: DataFrame, enc: DataFrame) -> DataFrame:
    """(element, eid) of the lists that an encoded workload reads."""
    eids = cut(enc.select("eid").distinct())
    near = F.broadcast if eids.count() <= FEW_LISTS else lambda x: x
    return near(cut(dictionary.select("element", "eid").join(near(eids), "eid", "left_semi")))


# ---------------------------------------------------------------- plain


def build_base(post: DataFrame, dictionary: DataFrame, **_) -> Index:
    return Index("base", post, dictionary)


def base_candidates(index: Index, enc: DataFrame) -> DataFrame:
    return index.entries.join(enc, "eid").where(RESIDUAL).select("qid", "n_el", "pos", "oid", "t_start", "t_end")


# ---------------------------------------------------------------- sliced


def _sized(post: DataFrame, name: str, expression: str) -> DataFrame:
    return list_stats(post).withColumn(name, F.expr(expression))


def build_sliced(post: DataFrame, dictionary: DataFrame, p: int | None = None, alpha: float = 0.5, beta: float = 1.0, boundaries: DataFrame | None = None, **_) -> Index:
    """Each list's domain in p equal slices (of its length by alpha and beta if p isn't given); an entry is in each slice that it touches."""
    stats = _sized(post, "p", f"CAST({p} AS LONG)" if p else tuning.slices("n", alpha, beta))
    touched = F.expr(f"sequence({cell('t_start', 'lo', 'hi', 'p')}, {cell('t_end', 'lo', 'hi', 'p')})")
    entries = post.join(stats.select("eid", "lo", "hi", "p"), "eid").withColumn("slice", F.explode(touched))
    if boundaries is not None:
        entries = entries.join(boundaries, ["eid", "slice"]).drop("slice").withColumnRenamed("merged", "slice").dropDuplicates(["eid", "slice", "oid"])
    return Index("sliced", entries.select("eid", "slice", "oid", "t_start", "t_end", "lo", "hi", "p"), dictionary, stats, {"p": p, "alpha": alpha, "beta": beta}, {} if boundaries is None else {"boundaries": boundaries})


def sliced_candidates(index: Index, enc: DataFrame, dedupe: str = "reference") -> DataFrame:
    """Only the slices that a query touches.  reference: an entry counts in the slice of the later of both starts,
    so nothing is shuffled to drop replicas; hash: replicas are dropped by a shuffle."""
    s = index.stats.select("eid", "lo", "hi", "p")
    inside = enc.join(s, "eid").where("q_start <= hi AND lo <= q_end")
    touched = inside.withColumn("slice", F.explode(F.expr(f"sequence({cell('q_start', 'lo', 'hi', 'p')}, {cell('q_end', 'lo', 'hi', 'p')})"))).drop("lo", "hi", "p")
    merged = index.extra.get("boundaries")
    if merged is not None:
        touched = touched.join(merged, ["eid", "slice"]).drop("slice").withColumnRenamed("merged", "slice").distinct()
    hits = index.entries.join(touched, ["eid", "slice"]).where(RESIDUAL)
    if dedupe == "reference" and merged is None:
        own = cell("greatest(t_start, q_start)", "lo", "hi", "p")
        return hits.where(F.expr(f"slice = {own}")).select("qid", "n_el", "pos", "oid", "t_start", "t_end")
    return hits.select("qid", "n_el", "pos", "oid", "t_start", "t_end").dropDuplicates(["qid", "pos", "oid"])


def merge_slices(index: Index, max_growth: float = 1.5) -> DataFrame:
    """(eid, slice, merged): neighbouring slices joined, those that spare the most replicas for the least extra
    scanning first, until a list has at most max_growth entries an original one.  Lists are dealt with one by one,
    from the entries and replicas counted for each slice."""
    counted = index.entries.withColumn("starts", F.expr(f"IF(slice = {cell('t_start', 'lo', 'hi', 'p')}, 1, 0)")).groupBy("eid", "slice", "p").agg(F.count("*").alias("entries"), F.sum("starts").alias("starts"))

    def greedy(frame: pd.DataFrame) -> pd.DataFrame:
        p = int(frame["p"].iloc[0])
        entries, starts = np.zeros(p), np.zeros(p)
        entries[frame["slice"]], starts[frame["slice"]] = frame["entries"], frame["starts"]
        groups = [[k] for k in range(p)]
        size, orig = entries.tolist(), starts.tolist()
        budget = max_growth * sum(orig)
        while len(groups) > 1 and sum(size) > budget:
            # Entries of the right group that didn't start there are replicas of the left one's.
            gain = [(size[i + 1] - orig[i + 1]) / (1 + size[i] + orig[i + 1]) for i in range(len(groups) - 1)]
            i = int(np.argmax(gain))
            groups[i] += groups.pop(i + 1)
            size[i] += orig[i + 1]
            orig[i] += orig[i + 1]
            size.pop(i + 1)
            orig.pop(i + 1)
        rows = [(int(frame["eid"].iloc[0]), s, g[0]) for g in groups for s in g]
        return pd.DataFrame(rows, columns=["eid", "slice", "merged"])

    return counted.groupBy("eid").applyInPandas(greedy, "eid long, slice long, merged long")


# ---------------------------------------------------------------- sharded


def staircase(end: list[int], slack: float) -> tuple[list[int], list[int]]:
    """(shard, running greatest end) of entries in order of start: inside a shard no end is more than the slack below one before.

    An entry goes to the shard with the greatest end so far that still admits it, which without slack gives the
    fewest shards.
    """
    tops: list[int] = []  # ascending greatest ends
    ids: list[int] = []
    shards, running = [], []
    for e in end:
        k = bisect_right(tops, e + slack) - 1
        if k < 0:
            shard, top, at = len(ids), e, 0
        else:
            shard, top = ids.pop(k), max(e, tops.pop(k))
            at = bisect_right(tops, top)
        tops.insert(at, top)
        ids.insert(at, shard)
        shards.append(shard)
        running.append(top)
    return shards, running


def _assign_shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by list and start, with their list's slack last: shard and running end instead of it."""
    held: list[pa.RecordBatch] = []

    def solve(table: pa.Table) -> Iterator[pa.RecordBatch]:
        if not table.num_rows:
            return
        eid, part, end, slack = (table.column(c).to_numpy() for c in ("eid", "part", "t_end", "slack"))
        cut = np.flatnonzero((np.diff(eid) != 0) | (np.diff(part) != 0)) + 1
        shard, running = np.zeros(len(eid), dtype=np.int32), end.copy()
        ends = end.tolist()
        for a, b in zip([0, *cut.tolist()], [*cut.tolist(), len(eid)], strict=True):
            if b - a == 1:
                continue
            if np.isinf(slack[a]):
                running[a:b] = np.maximum.accumulate(end[a:b])
            else:
                shard[a:b], running[a:b] = staircase(ends[a:b], float(slack[a]))
        out = table.drop_columns(["slack"]).append_column("shard", pa.array(shard)).append_column("run_max_end", pa.array(running))
        yield from out.combine_chunks().to_batches()

    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        if (batch.column(0)[0], batch.column(1)[0]) == (batch.column(0)[-1], batch.column(1)[-1]) and len(held) < 64:
            continue  # still inside one list, which the chunk bound keeps small
        table = pa.Table.from_batches(held)
        eid, part = table.column("eid").to_numpy(), table.column("part").to_numpy()
        last = int(np.flatnonzero((eid != eid[-1]) | (part != part[-1]))[-1]) + 1 if ((eid != eid[-1]) | (part != part[-1])).any() else 0
        yield from solve(table.slice(0, last))
        held = table.slice(last).combine_chunks().to_batches()
    if held:
        yield from solve(pa.Table.from_batches(held))


def build_sharded(post: DataFrame, dictionary: DataFrame, r: float | None = None, alpha: float = 0.7, beta: float = 1.0, chunk: int = SHARD_CHUNK, **_) -> Index:
    """Each list in staircase shards: r of 0 is the ideal, 1 a single shard; by alpha and beta if r isn't given.

    Lists above `chunk` entries are cut at quantiles of their starts first, into ranges of nearly equal size, each a run of
    shards of its own; a single start that more than a chunk of entries share stays in one.
    """
    stats = _sized(post, "r", f"CAST({float(r)} AS DOUBLE)" if r is not None else tuning.relaxation("n", alpha, beta))
    # Quantiles are taken of the few lists that need them alone; every k-th bounds a part.
    at = F.percentile_approx("t_start", [i / QUANTILES for i in range(1, QUANTILES)], 100_000).alias("at")
    long = post.join(stats.where(F.col("n") > chunk).select("eid", "n"), "eid").groupBy("eid").agg(at, F.first("n").alias("size"))
    every = f"greatest(1, CAST(floor({QUANTILES}.0D / ceil(size / {float(chunk)})) AS INT))"
    edges = long.select("eid", F.expr(f"filter(at, (x, i) -> (i + 1) % {every} = 0)").alias("edges"))
    cut = post.join(stats, "eid").join(edges, "eid", "left").withColumn("part", F.expr("CAST(coalesce(size(filter(edges, x -> x <= t_start)), 0) AS LONG)"))

    slack = F.expr("IF(r >= 1, double('infinity'), r * (hi - lo))")
    rows = cut.select("eid", "part", "oid", "t_start", "t_end", slack.alias("slack")).repartition("eid", "part").sortWithinPartitions("eid", "part", "t_start", "t_end", "oid")
    entries = rows.mapInArrow(_assign_shards, "eid long, part long, oid long, t_start long, t_end long, shard int, run_max_end long")
    return Index("sharded", entries, dictionary, stats, {"r": r, "alpha": alpha, "beta": beta})


def sharded_candidates(index: Index, enc: DataFrame) -> DataFrame:
    """Of each shard the run from the first entry whose running end reaches the query to the last start in it."""
    return index.entries.join(enc, "eid").where("run_max_end >= q_start AND t_start <= q_end AND t_end >= q_start").select("qid", "n_el", "pos", "oid", "t_start", "t_end")


# ---------------------------------------------------------------- hierarchy


def assign_cells(df: DataFrame, lo: str, hi: str, m: str, start: str = "t_start", end: str = "t_end") -> DataFrame:
    """df with (height, part, is_orig): the smallest set of dyadic partitions covering each interval.

    At height k above the leaves the covered run a..b of aligned partitions gives its first if it is odd and its
    last if it is even; the one with the interval's start is the original.  At most two rows a height, by
    shifts and an explode alone, inside code generation.
    """
    cells = f"(1L << CAST({m} AS INT))"
    d = df.withColumn("_s", F.expr(cell(start, lo, hi, cells))).withColumn("_e", F.expr(cell(end, lo, hi, cells))).withColumn("height", F.explode(F.expr(f"sequence(0, CAST({m} AS INT))")))
    d = d.withColumn("_a", F.expr("(_s + (1L << height) - 1) >> height")).withColumn("_b", F.expr("((_e + 1) >> height) - 1")).where("_a <= _b")
    picked = F.expr(f"filter(array(IF(_a % 2 = 1 OR height = CAST({m} AS INT), _a, NULL), IF(_b % 2 = 0 AND height < CAST({m} AS INT), _b, NULL)), x -> x IS NOT NULL)")
    return d.withColumn("part", F.explode(F.array_distinct(picked))).withColumn("is_orig", F.expr("part = (_s >> height)")).drop("_s", "_e", "_a", "_b")


def _block(height: str, part: str, m: str) -> str:
    """SQL of the coarse block of a partition: at most 2 ** BLOCK_BITS at each height."""
    return f"({part} >> CAST(greatest(0, {m} - {height} - {BLOCK_BITS}) AS INT))"


def with_blocks(entries: DataFrame, m: str) -> DataFrame:
    return entries.withColumn("block", F.expr(_block("height", "part", m)))


def _reach(enc: DataFrame, lo: str, hi: str, m: str) -> DataFrame:
    """enc with a row for each height and the first and last partition (_a, _z) that the query touches there."""
    cells = f"(1L << CAST({m} AS INT))"
    d = enc.where(F.expr(f"q_start <= {hi} AND {lo} <= q_end"))
    d = d.withColumn("_s", F.expr(cell("q_start", lo, hi, cells))).withColumn("_e", F.expr(cell("q_end", lo, hi, cells))).withColumn("height", F.explode(F.expr(f"sequence(0, CAST({m} AS INT))")))
    return d.withColumn("_a", F.expr("_s >> height")).withColumn("_z", F.expr("_e >> height")).drop("_s", "_e")


def access_cells(enc: DataFrame, lo: str, hi: str, m: str) -> DataFrame:
    """Query rows with (height, part, whole): the first partition of each height with replicas, and up to NEAR_CELLS later ones, originals only."""
    last = f"IF(_z - _a <= {NEAR_CELLS}, _z, _a)"
    return _reach(enc, lo, hi, m).withColumn("part", F.explode(F.expr(f"sequence(_a, {last})"))).withColumn("whole", F.expr("part = _a")).drop("_a", "_z")


def access_blocks(enc: DataFrame, lo: str, hi: str, m: str) -> DataFrame:
    """Query rows with (height, block, _a, _z): where a query touches more, the originals of partitions _a + 1 .. _z, block by block."""
    wide = _reach(enc, lo, hi, m).where(f"_z - _a > {NEAR_CELLS}")
    return wide.withColumn("block", F.explode(F.expr(f"sequence({_block('height', '_a + 1', m)}, {_block('height', '_z', m)})")))


def cell_hits(entries: DataFrame, enc: DataFrame, keys: list[str], lo: str, hi: str, m: str, drop: tuple[str, ...] = ()) -> DataFrame:
    """Entries joined with the queries that read their partition: replicas in a query's first one, originals in all.

    A query's rows grow with the number of heights, never with that of partitions.
    """
    near = entries.join(access_cells(enc, lo, hi, m).drop(*drop), [*keys, "height", "part"]).where("whole OR is_orig").drop("whole")
    wide = entries.join(access_blocks(enc, lo, hi, m).drop(*drop), [*keys, "height", "block"]).where("is_orig AND part > _a AND part <= _z").drop("_a", "_z")
    return near.unionByName(wide)


def build_hierarchy(objects: DataFrame, m: int, lo: int, hi: int) -> DataFrame:
    """One hierarchy over whole objects: (height, part, block, is_orig, oid, t_start, t_end)."""
    return assign_cells(objects.select("oid", "t_start", "t_end"), f"{lo}L", f"{hi}L", str(m)).withColumn("block", F.expr(_block("height", "part", str(m))))


def overlap_join(hier: DataFrame, queries: DataFrame, m: int, lo: int, hi: int) -> DataFrame:
    """(qid, oid) of overlapping lifespans, each once, without an element and without deduplication."""
    return cell_hits(hier, queries.select("qid", "q_start", "q_end"), [], f"{lo}L", f"{hi}L", str(m)).where(RESIDUAL).select("qid", "oid")


def build_hier_postings(post: DataFrame, dictionary: DataFrame, objects: DataFrame | None = None, m: int | None = None, alpha: float = 2.0, beta: float = 1.0, **_) -> Index:
    """A hierarchy for each list, of m levels below its root (by alpha and beta if m isn't given)."""
    stats = _sized(post, "m", f"CAST({m} AS LONG)" if m is not None else tuning.levels("n", alpha, beta))
    entries = assign_cells(post.join(stats.select("eid", "lo", "hi", "m"), "eid"), "lo", "hi", "m").withColumn("block", F.expr(_block("height", "part", "m")))
    return Index("hier_postings", entries.select("eid", "height", "part", "block", "is_orig", "oid", "t_start", "t_end"), dictionary, stats, {"m": m, "alpha": alpha, "beta": beta}, {"objects": objects} if objects is not None else {})


def _hier_hits(index: Index, enc: DataFrame) -> DataFrame:
    return cell_hits(index.entries, enc.join(index.stats.select("eid", "lo", "hi", "m"), "eid"), ["eid"], "lo", "hi", "m", ("lo", "hi", "m"))


def hier_candidates(index: Index, enc: DataFrame) -> DataFrame:
    return _hier_hits(index, enc).where(RESIDUAL).select("qid", "n_el", "pos", "oid", "t_start", "t_end")


# ---------------------------------------------------------------- time first


def build_time_first(objects: DataFrame, dictionary: DataFrame, m: int = 10, variant: str = "fast", lo: int | None = None, hi: int | None = None, lists: DataFrame | None = None, **_) -> Index:
    """One hierarchy over all objects.  fast: a time-aware inverted file in each partition; compact: lifespans once in
    each partition and plain lists beside."""
    if lo is None or hi is None:
        lo, hi = domain(objects)
    cells = assign_cells(objects, f"{lo}L", f"{hi}L", str(m)).withColumn("block", F.expr(_block("height", "part", str(m))))
    lists = cells.withColumn("element", F.explode("psi")).drop("psi").join((dictionary if lists is None else lists).select("element", "eid"), "element").drop("element")
    params = {"m": m, "variant": variant, "lo": lo, "hi": hi}
    if variant == "fast":
        return Index("time_first", lists.select("height", "part", "block", "eid", "is_orig", "oid", "t_start", "t_end"), dictionary, None, params)
    return Index("time_first", cells.select("height", "part", "block", "is_orig", "oid", "t_start", "t_end"), dictionary, None, params, {"lists": lists.select("height", "part", "block", "eid", "is_orig", "oid")})


def _bounds(index: Index) -> tuple[str, str, str]:
    p = index.params
    return f"{p['lo']}L", f"{p['hi']}L", str(p["m"])


def time_first_candidates(index: Index, enc: DataFrame) -> DataFrame:
    if index.params["variant"] == "fast":
        return cell_hits(index.entries, enc, ["eid"], *_bounds(index)).where(RESIDUAL).select("qid", "n_el", "pos", "oid", "t_start", "t_end", "height", "part")
    spans = enc.where("pos = 0").select("qid", "q_start", "q_end")
    alive = cell_hits(index.entries, spans, [], *_bounds(index)).where(RESIDUAL).select("qid", "height", "part", "oid", "t_start", "t_end")
    listed = cell_hits(index.extra["lists"], enc, ["eid"], *_bounds(index)).select("qid", "n_el", "pos", "height", "part", "oid")
    return listed.join(alive, ["qid", "height", "part", "oid"])


def time_first_search(index: Index, enc: DataFrame) -> DataFrame:
    """The conjunction inside each partition; an object is found in one partition only, so nothing is deduplicated."""
    c = time_first_candidates(index, enc)
    return c.groupBy("qid", "height", "part", "oid").agg(F.count("*").alias("c"), F.first("n_el").alias("n_el")).where("c = n_el").select("qid", "oid")


def hierarchy_of_postings(post: DataFrame, dictionary: DataFrame, m: int, lo: int, hi: int) -> Index:
    """The fast time-first index of a share of the postings, as a leaf of ranks holds it."""
    cells = assign_cells(post, f"{lo}L", f"{hi}L", str(m)).withColumn("block", F.expr(_block("height", "part", str(m))))
    return Index("time_first", cells.select("height", "part", "block", "eid", "is_orig", "oid", "t_start", "t_end"), dictionary, None, {"m": m, "variant": "fast", "lo": lo, "hi": hi})


# ---------------------------------------------------------------- one entrance

BUILD = {"base": build_base, "sliced": build_sliced, "sharded": build_sharded, "hier_postings": build_hier_postings, "time_first": build_time_first}
CANDIDATES = {"base": base_candidates, "sliced": sliced_candidates, "sharded": sharded_candidates, "hier_postings": hier_candidates, "time_first": time_first_candidates}


def build(layout: str, objects: DataFrame, dictionary: DataFrame, lists: DataFrame | None = None, **params) -> Index:
    """lists: (element, eid) of those whose lists are built, each whole, by one pass over the objects; without it all are."""
    if layout == "time_first":
        if lists is None or params.get("variant", "fast") != "fast":
            return build_time_first(objects, dictionary, lists=lists, **params)
        lo, hi = (params["lo"], params["hi"]) if params.get("lo") is not None and params.get("hi") is not None else domain(objects)
        return hierarchy_of_postings(kept(postings(objects, lists)), dictionary, params.get("m", 10), lo, hi)
    post = postings(objects, dictionary) if lists is None else kept(postings(objects, lists))
    if layout == "hier_postings":
        return build_hier_postings(post, dictionary, objects=objects, **params)
    return BUILD[layout](post, dictionary, **params)


def candidates(index: Index, enc: DataFrame) -> DataFrame:
    return CANDIDATES[index.layout](index, enc).select("qid", "n_el", "pos", "oid", "t_start", "t_end")


def originals(index: Index) -> DataFrame:
    """(eid, oid): each entry once, without its replicas."""
    if index.layout == "sliced":
        own = cell("t_start", "lo", "hi", "p")
        rows = index.entries.dropDuplicates(["eid", "oid"]) if "boundaries" in index.extra else index.entries.where(F.expr(f"slice = {own}"))
    elif index.layout in ("hier_postings", "time_first"):
        rows = index.extra.get("lists", index.entries).where("is_orig")
    else:
        rows = index.entries
    return rows.select("eid", "oid")


def search(index: Index, queries: DataFrame, strategy: str = "count", dedupe: str = "reference", max_elements: int | None = None, enc: DataFrame | None = None) -> DataFrame:
    """(qid, oid).  strategy: count (one aggregation over all lists), chain (the rarest list's entries, narrowed list by
    list by probes), binary and merge (the same with hash probes, or by merging lists sorted on object ids), and
    for hier_postings verify (the rarest list's entries, verified in the objects)."""
    enc = cut(encode(queries, index.dictionary)) if enc is None else enc
    index = pruned(index, enc)
    if index.layout == "time_first" and strategy == "count":
        return time_first_search(index, enc)
    if strategy == "verify":
        found = candidates(index, enc.where("pos = 0")).select("qid", "oid")
        wanted = queries.select("qid", F.col("psi").alias("q_psi"))
        return found.join(wanted, "qid").join(index.extra["objects"].select("oid", "psi"), "oid").where(F.expr("forall(q_psi, e -> array_contains(psi, e))")).select("qid", "oid")
    if strategy == "count":
        return count_all(sliced_candidates(index, enc, dedupe).select("qid", "n_el", "pos", "oid") if index.layout == "sliced" else candidates(index, enc))
    longest = max_elements or queries.agg(F.max(F.size("psi"))).first()[0] or 1
    return rarest_first(candidates(index, enc.where("pos = 0")), enc, originals(index), longest, {"binary": "shuffle_hash", "merge": "merge"}.get(strategy))


def describe(index: Index) -> DataFrame:
    """(layout, entries, objects, replication): rows and their growth over single entries."""
    keys = ["eid", "oid"] if "eid" in index.entries.columns else ["oid"]
    return index.entries.agg(F.count("*").alias("entries"), F.count_distinct(*keys).alias("originals")).select(F.lit(index.layout).alias("layout"), "entries", "originals", (F.col("entries") / F.col("originals")).alias("replication"))


def _looked_at(index: Index, enc: DataFrame) -> DataFrame:
    """Entries that the lists, slices, shards or cells of encoded queries make a search look at."""
    if index.layout == "base":
        return index.entries.join(enc, "eid")
    if index.layout == "sliced":
        s = enc.join(index.stats.select("eid", "lo", "hi", "p"), "eid").where("q_start <= hi AND lo <= q_end")
        s = s.withColumn("slice", F.explode(F.expr(f"sequence({cell('q_start', 'lo', 'hi', 'p')}, {cell('q_end', 'lo', 'hi', 'p')})"))).drop("lo", "hi", "p")
        return index.entries.join(s, ["eid", "slice"])
    if index.layout == "sharded":
        return index.entries.join(enc, "eid").where("run_max_end >= q_start AND t_start <= q_end")
    if index.layout == "hier_postings":
        return _hier_hits(index, enc)
    return cell_hits(index.entries if index.params["variant"] == "fast" else index.extra["lists"], enc, ["eid"], *_bounds(index))


def work_encoded(index: Index, enc: DataFrame, strategy: str = "count") -> DataFrame:
    """(qid, read): entries looked at before exact overlap is tested; of a chain the first list's, and a probe for each candidate and step."""
    if strategy == "count":
        return _looked_at(index, enc).groupBy("qid").agg(F.count("*").alias("read"))
    first = enc.where("pos = 0")
    read = _looked_at(index, first).groupBy("qid").agg(F.count("*").alias("read"))
    longest = enc.agg(F.max("n_el")).first()[0] or 1
    current, held = candidates(index, first).select("qid", "oid"), originals(index)
    for p in range(1, longest):
        wanted = enc.where(F.col("pos") == p).select("qid", F.array("eid").alias("eids"))
        read = read.unionByName(current.join(wanted, "qid").groupBy("qid").agg(F.count("*").alias("read")))
        current = probe(current, wanted, held)
    return read.groupBy("qid").agg(F.sum("read").alias("read"))


def work(index: Index, queries: DataFrame, strategy: str = "count") -> DataFrame:
    """(qid, read) of a workload; see work_encoded."""
    return work_encoded(index, cut(encode(queries, index.dictionary)), strategy)


def clustered(index: Index) -> DataFrame:
    """Entries as they are stored: cut by object bucket, so that no task owns a frequent list, and sorted by the columns that searches prune on."""
    first = [c for c in ("height", "part", "eid", "slice", "shard") if c in index.entries.columns]
    return index.entries.withColumn("oid_bucket", oid_bucket()).repartition("oid_bucket").sortWithinPartitions(*first, "t_start")


# ---------------------------------------------------------------- on disk


def store(index: Index, path: str) -> None:
    """Writes an index once: entries and lists clustered, dictionary and statistics beside, parameters as JSON."""
    spark = index.entries.sparkSession
    clustered(index).write.mode("overwrite").parquet(f"{path}/entries")
    for name, table in (("dictionary", index.dictionary), ("stats", index.stats), *((f"extra_{k}", v) for k, v in index.extra.items())):
        if table is None:
            continue
        sort = [c for c in ("height", "part", "eid", "slice", "element", "oid") if c in table.columns]
        table.repartitionByRange(*sort).sortWithinPartitions(*sort).write.mode("overwrite").parquet(f"{path}/{name}")
    meta = {"layout": index.layout, "params": index.params, "stats": index.stats is not None, "extra": sorted(index.extra)}
    spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")


def open_stored(spark: SparkSession, path: str) -> Index:
    """A stored index, whose searches read its files; nothing is built again."""
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    read = lambda name: spark.read.parquet(f"{path}/{name}")
    return Index(meta["layout"], read("entries").drop("oid_bucket"), read("dictionary"), read("stats") if meta["stats"] else None, meta["params"] | {"stored": True}, {k: read(f"extra_{k}") for k in meta["extra"]})


def pruned(index: Index, enc: DataFrame) -> Index:
    """A stored index with the workload's bounds on lists and times as filters that reach the scan, where row groups whose
    minima and maxima lie beyond are skipped.  One row reaches the driver; indexes in memory stay as they are."""
    if not index.params.get("stored"):
        return index
    b = enc.agg(F.min("eid").alias("e0"), F.max("eid").alias("e1"), F.min("q_start").alias("q0"), F.max("q_end").alias("q1")).first()
    if b["e0"] is None:
        return replace(index, entries=index.entries.where("false"))

    def cut(table: DataFrame) -> DataFrame:
        bounds = [("eid", f"eid BETWEEN {b['e0']} AND {b['e1']}"), ("t_start", f"t_start <= {b['q1']}"), ("run_max_end", f"run_max_end >= {b['q0']}"), ("t_end", f"t_end >= {b['q0']}")]
        for column, text in bounds:
            if column in table.columns:
                table = table.where(text)
        return table

    return replace(index, entries=cut(index.entries), extra={k: cut(v) if k == "lists" else v for k, v in index.extra.items()})
