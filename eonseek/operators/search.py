"""Query encoding, intersections and the exact scan that all layouts share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.time import overlaps

#: Lists are cut by object into so many buckets, so no task owns a frequent element's list.
OID_BUCKETS = 64


def oid_bucket(column: str = "oid", buckets: int = OID_BUCKETS) -> Column:
    return F.pmod(F.xxhash64(column), F.lit(buckets)).cast("int")


def scan(objects: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, oid) by definition: lifespans overlap and the description holds every element.  Quadratic; for checks."""
    match = overlaps(F.col("t_start"), F.col("t_end"), F.col("q_start"), F.col("q_end")) & F.expr("forall(q_psi, e -> array_contains(psi, e))")
    q = queries.withColumnRenamed("psi", "q_psi").where(F.size("q_psi") > 0)
    return objects.join(F.broadcast(q), match).select("qid", "oid")


def encode(queries: DataFrame, dictionary: DataFrame) -> DataFrame:
    """(qid, q_start, q_end, n_el, eid, pos): one row an element, the rarest at pos 0.

    Queries with no element, or one that the dictionary lacks, have no answer and are left out at once.  The
    dictionary is reduced to the workload's elements before anything else; it is never broadcast.
    """
    q = queries.select("qid", "q_start", "q_end", F.array_distinct("psi").alias("psi")).where(F.size("psi") > 0).withColumn("n_el", F.size("psi"))
    flat = q.select("qid", "q_start", "q_end", "n_el", F.explode("psi").alias("element"))
    known = dictionary.select("element", "eid", "freq", "rank").join(flat.select("element").distinct(), "element", "left_semi")
    of = Window.partitionBy("qid")
    got = flat.join(known, "element").withColumn("_known", F.count("*").over(of)).where("_known = n_el")
    return got.withColumn("pos", F.row_number().over(of.orderBy("freq", F.col("eid").desc())) - 1).select("qid", "q_start", "q_end", "n_el", "eid", "pos", "freq", "rank")


def count_all(candidates: DataFrame) -> DataFrame:
    """Intersection in one aggregation: an object is an answer if as many lists offer it as the query has elements."""
    return candidates.groupBy("qid", "oid").agg(F.count("*").alias("c"), F.first("n_el").alias("n_el")).where("c = n_el").select("qid", "oid")


def probe(current: DataFrame, wanted: DataFrame, originals: DataFrame, hint: str | None = None) -> DataFrame:
    """The candidates (qid, oid, ...) whose objects are in all lists that `wanted` (qid, eids) names for their query.

    A candidate is looked up by (list, object) in the entries, each original once: no list is joined with the
    queries as a whole, and times need no second look, as an object has one lifespan in all lists.
    Queries that `wanted` lacks keep their candidates.  One reference to `current`, so chains stay linear plans.
    """
    keep = current.columns
    asked = current.join(wanted, "qid", "left").withColumn("eid", F.explode_outer("eids")).drop("eids")
    lists = originals.select("eid", "oid", F.lit(True).alias("held")).join(wanted.select(F.explode("eids").alias("eid")).distinct(), "eid", "left_semi")
    met = asked.join(lists.hint(hint) if hint else lists, ["eid", "oid"], "left").withColumn("missed", F.when(F.col("eid").isNotNull() & F.col("held").isNull(), 1).otherwise(0))
    others = [F.first(c).alias(c) for c in keep if c not in ("qid", "oid")]
    return met.groupBy("qid", "oid").agg(F.sum("missed").alias("missed"), *others).where("missed = 0").select(*keep)


def rarest_first(first: DataFrame, enc: DataFrame, originals: DataFrame, positions: int, hint: str | None = None) -> DataFrame:
    """Intersection list by list: the rarest list's overlapping entries are the candidates, each further list only
    says which of them it holds, so what is looked up shrinks from step to step."""
    current = first.select("qid", "oid")
    for p in range(1, positions):
        current = probe(current, enc.where(F.col("pos") == p).select("qid", F.array("eid").alias("eids")), originals, hint)
    return current
