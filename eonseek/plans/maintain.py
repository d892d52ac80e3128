"""Upkeep of a built index: inserts, wider domains, unseen elements, lazy deletion, compaction.

An index is kept as parts: the one it began with, and one for each batch, laid out and routed alike.  An
object is in one part as a whole, so each part answers by itself.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.storage import cut
from ..functions.time import domain
from ..operators import dictionary as dic
from ..operators import layouts
from ..operators.layouts import Index
from ..operators.search import encode
from . import ensemble as en
from .config import Configuration
from .ensemble import Ensemble

#: Batches beside the main part from which on compact_if_due() rebuilds.
MANY_PARTS = 8


@dataclass
class Maintained:
    """Parts in the order of their arrival; a tombstone (oid, upto) hides an object in the parts before number `upto`."""

    config: Configuration
    parts: list[Ensemble]
    fresh: list[DataFrame] = field(default_factory=list)  # unseen elements of each batch
    gap: int = 1
    tombstones: DataFrame | None = None

    @property
    def dictionary(self) -> DataFrame:
        """The first dictionary with the batches' unseen elements beside: a union, nothing of it is written anew.

        Frequencies of known elements are brought up to date when parts are compacted.
        """
        d = self.parts[0].dictionary.select("element", "eid", "freq", "rank")
        for f in self.fresh:
            d = d.unionByName(f)
        return d


def start(config: Configuration | Index, objects: DataFrame | None = None, dictionary: DataFrame | None = None, gap: int = 1) -> Maintained:
    """Begins with a configuration built over objects, or with an index that is built already.

    gap is that of the dictionary's ids.
    """
    if isinstance(config, Index):
        p = {k: v for k, v in config.params.items() if k not in ("lo", "hi", "variant", "stored") and v is not None}
        single = Configuration.single(config.layout, variant=config.params.get("variant", "fast"), **p)
        return Maintained(single, [Ensemble(single, config.dictionary, [config], [(0, 0)], objects)], gap=gap)
    d = dic.build(objects, gap) if dictionary is None else dictionary
    return Maintained(config, [en.build(config, objects, d)], gap=gap)


def _place(m: Maintained, counts: DataFrame, known: DataFrame) -> DataFrame:
    """(element, eid, freq, rank) of the batch's unseen elements.

    With gaps, an unseen element goes right behind a known one of the batch that is as frequent there, if that one's gap is free:
    the k-th new one of a frequency behind the k-th known one.  The others go behind the last id.  Only the
    batch's elements are ordered.
    """
    fresh = counts.join(known.select("element"), "element", "left_anti")
    if m.gap > 1:
        taken = m.fresh[0].select("eid") if m.fresh else None
        for f in m.fresh[1:]:
            taken = taken.unionByName(f.select("eid"))
        hosts = known.join(counts, "element").where(F.pmod(F.col("eid"), F.lit(m.gap)) == 0).withColumn("slot", F.col("eid") + 1)
        hosts = hosts.join(taken.select(F.col("eid").alias("slot")), "slot", "left_anti") if taken is not None else hosts
        by = lambda c: F.row_number().over(Window.partitionBy("more").orderBy(c))
        hosts = hosts.withColumn("k", by("eid")).select("more", "k", "slot", F.col("rank").alias("near"))
        fresh = fresh.withColumn("k", by("element")).join(hosts, ["more", "k"], "left").drop("k")
    else:
        fresh = fresh.withColumn("slot", F.lit(None).cast("long")).withColumn("near", F.lit(None).cast("long"))
    last = m.dictionary.agg(F.coalesce(F.max("eid"), F.lit(-1)).alias("last"), F.coalesce(F.max("rank"), F.lit(-1)).alias("lr")).first()
    # Gaps behind the last id are kept, too.
    behind = F.col("k") * m.gap + (last["last"] // m.gap + 1) * m.gap
    tail = dic.positions(fresh.where("slot IS NULL").select("element", "more"), [F.col("more").desc(), F.col("element")], "k")
    tail = tail.select("element", behind.cast("long").alias("eid"), F.col("more").alias("freq"), (F.col("k") + last["lr"] + 1).cast("long").alias("rank"))
    return tail.unionByName(fresh.where("slot IS NOT NULL").select("element", F.col("slot").alias("eid"), F.col("more").alias("freq"), F.col("near").alias("rank")))


def insert(m: Maintained, batch: DataFrame) -> Maintained:
    """Adds a batch as a part of its own, routed to the same leaves; lifespans beyond the domain and unseen elements are welcome.

    By time, the first and the last leaf's edges are moved outwards over the batch's lifespans; by rank, edges are
    element ids and stay.  Known elements are looked up in the dictionary by the batch's distinct ones, so the
    work is that of the batch, and a scan of the dictionary.
    """
    counts = cut(batch.select(F.explode("psi").alias("element")).groupBy("element").agg(F.count("*").alias("more")))
    known = cut(m.dictionary.join(counts.select("element"), "element", "left_semi"))
    fresh = cut(_place(m, counts, known))
    ranges = m.parts[0].ranges
    if m.config.fanout == "by_time":
        lo, hi = domain(batch)
        ranges = [(min(a, lo) if i == 0 else a, max(b, hi) if i == len(ranges) - 1 else b) for i, (a, b) in enumerate(ranges)]
    part = en.build(m.config, batch, known.select("element", "eid", "freq", "rank").unionByName(fresh), None if m.config.fanout == "single" else ranges)
    return replace(m, parts=[*m.parts, part], fresh=[*m.fresh, fresh])


def delete(m: Maintained, oids: DataFrame) -> Maintained:
    """Marks objects as deleted from the parts there are; nothing is rewritten, no boundary moves, and an object of
    the same id that is inserted later is a new one."""
    o = oids.select("oid").distinct().withColumn("upto", F.lit(len(m.parts)))
    return replace(m, tombstones=o if m.tombstones is None else m.tombstones.unionByName(o).groupBy("oid").agg(F.max("upto").alias("upto")))


def _alive(m: Maintained, rows: DataFrame, part: int) -> DataFrame:
    return rows if m.tombstones is None else rows.join(m.tombstones.where(F.col("upto") > part).select("oid"), "oid", "left_anti")


def search(m: Maintained, queries: DataFrame) -> DataFrame:
    """(qid, oid) over all parts, each less what was deleted from it; of parts that are plans the workload's lists alone are built."""
    out, enc = None, cut(encode(queries, m.dictionary))
    for i, part in enumerate(m.parts):
        found = _alive(m, en.search(en.narrowed(part, enc), queries, enc=enc), i).select("qid", "oid")
        out = found if out is None else out.unionByName(found)
    return out


def objects(m: Maintained) -> DataFrame:
    """What is left of all that was inserted."""
    out = None
    for i, part in enumerate(m.parts):
        rows = _alive(m, part.objects, i).select("oid", "t_start", "t_end", "psi")
        out = rows if out is None else out.unionByName(rows)
    return out


def compact(m: Maintained) -> Maintained:
    """One part again: rebuilt over what is left, with a dictionary ranked anew and edges by the configuration."""
    rest = cut(objects(m))
    return start(m.config, rest, dic.build(rest, m.gap), m.gap)


def compact_if_due(m: Maintained, most: int = MANY_PARTS) -> Maintained:
    """Compacts once more than `most` batches lie beside the main part, so that a search's plan stays bounded."""
    return compact(m) if len(m.parts) - 1 > most else m


def widen(index: Index, times: int = 1, backward: bool = False) -> Index:
    """A time-first index whose domain is doubled `times` times while its cells keep their width.

    Partitions are known by height above the leaves, so doubling forward leaves every row's partition as it is;
    backward, parts shift by the added cells.  One property makes it sound: the domain was cut into cells of whole ticks.
    """
    p = dict(index.params)
    width = p["hi"] - p["lo"] + 1
    cells = 1 << p["m"]
    if width % cells:
        raise ValueError("the domain must be a whole number of ticks a cell")
    for _ in range(times):
        if backward:
            p["lo"] -= p["hi"] - p["lo"] + 1
        else:
            p["hi"] += p["hi"] - p["lo"] + 1
        p["m"] += 1
    added = (1 << p["m"]) - cells if backward else 0
    move = lambda t: layouts.with_blocks(t.withColumn("part", F.col("part") + F.expr(f"{added}L >> height")), str(p["m"]))
    return replace(index, entries=move(index.entries), params=p, extra={k: move(v) if k == "lists" else v for k, v in index.extra.items()})
