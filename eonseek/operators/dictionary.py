"""The global dictionary: frequency and rank of every element, and rank boundaries."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.prefix import positions


def build(objects: DataFrame, gap: int = 1) -> DataFrame:
    """(element, eid, freq, rank): rank 0 is the most frequent element, ties in the order of elements.

    One shuffle counts, one lays the elements in ranges of their order, which are cut at sampled quantiles; a rank is
    a place in its range behind the sizes of those before.  A gap of g leaves g-1 free ids behind each
    element for later ones.
    """
    freq = objects.select(F.explode("psi").alias("element")).groupBy("element").agg(F.count("*").alias("freq"))
    return _ranked(freq, gap)


def _ranked(freq: DataFrame, gap: int) -> DataFrame:
    ranked = positions(freq, [F.col("freq").desc(), F.col("element")], "rank")
    return ranked.select("element", (F.col("rank") * gap).alias("eid"), "freq", "rank")


def boundary(size: int, gamma: float) -> int:
    """First rank behind a boundary: the dictionary's size to the power of gamma, rounded up."""
    return 0 if size <= 0 else min(size, math.ceil(round(size**gamma, 9)))


def gamma_of(rank: int, size: int) -> float:
    """The exponent whose boundary is that rank."""
    return math.log(rank) / math.log(size) if rank > 1 and size > 1 else 0.0


def list_stats(postings: DataFrame) -> DataFrame:
    """(eid, n, lo, hi): length and domain of each list."""
    return postings.groupBy("eid").agg(F.count("*").alias("n"), F.min("t_start").alias("lo"), F.max("t_end").alias("hi"))


ORACLE = """SELECT element, count(*) AS freq, (row_number() OVER (ORDER BY count(*) DESC, element) - 1)::BIGINT AS rank
FROM (SELECT unnest(psi) AS element FROM o) GROUP BY element"""
