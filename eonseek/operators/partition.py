"""Splitting a collection: by ranges of time, with copies, or by ranges of element rank."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _ranges(ranges: list[tuple[int, int]]) -> Column:
    return F.array(*[F.struct(F.lit(i).alias("leaf"), F.lit(a).cast("long").alias("a"), F.lit(b).cast("long").alias("b")) for i, (a, b) in enumerate(ranges)])


def by_time(objects: DataFrame, ranges: list[tuple[int, int]]) -> DataFrame:
    """objects with `leaf`: a copy for each closed range that the lifespan touches; ranges may overlap."""
    hit = F.filter(_ranges(ranges), lambda r: (F.col("t_start") <= r["b"]) & (F.col("t_end") >= r["a"]))
    return objects.withColumn("_r", F.explode(hit)).withColumn("leaf", F.col("_r.leaf")).drop("_r")


def by_rank(postings: DataFrame, bounds: list[tuple[int, int]], rank: str = "eid") -> DataFrame:
    """postings with `leaf`: the half-open range of ranks that the element falls in; an object is in every leaf that holds one of its elements."""
    leaf = F.coalesce(*[F.when((F.col(rank) >= a) & (F.col(rank) < b), F.lit(i)) for i, (a, b) in enumerate(bounds)])
    return postings.withColumn("leaf", leaf).where("leaf IS NOT NULL")


def first_leaf(start: Column, q_start: Column, ranges: list[tuple[int, int]]) -> Column:
    """The one leaf that answers for a pair of object and query: the first whose range holds the later start
    (clamped to the ranges), so that split searches need no deduplication."""
    at = F.greatest(F.lit(ranges[0][0]).cast("long"), F.least(F.lit(max(b for _, b in ranges)).cast("long"), F.greatest(start, q_start)))
    return F.coalesce(*[F.when((at >= a) & (at <= b), F.lit(i)) for i, (a, b) in enumerate(ranges)])
