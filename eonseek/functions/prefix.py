"""Ranks and running totals over a whole table without gathering it in one partition."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import cut, kept


def running_total(df: DataFrame, value: Column, order: list[Column], key: str, name: str = "before") -> DataFrame:
    """df with the sum of `value` over all rows that come before, in the order of `order`.

    key is SQL of a bucket number 0.. that never falls along the order.  Rows are ranked inside their
    bucket; the buckets' totals - as many rows as the key has values, which is the caller's to bound - are summed up
    by a window over them alone and joined back.
    """
    rows = df.withColumn("_bucket", F.expr(key).cast("int")).withColumn("_value", value.cast("long"))
    totals = rows.groupBy("_bucket").agg(F.sum("_value").alias("_sum"))
    base = totals.select("_bucket", (F.sum("_sum").over(Window.orderBy("_bucket")) - F.col("_sum")).alias("_base"))
    inside = Window.partitionBy("_bucket").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = rows.withColumn("_run", F.sum("_value").over(inside) - F.col("_value")).join(base, "_bucket")
    return out.withColumn(name, F.col("_base") + F.col("_run")).drop("_bucket", "_value", "_run", "_base")


def by_ranges(df: DataFrame, order: list[Column]) -> DataFrame:
    """df laid out in ranges of an order, with `_range` ascending along it and the row's place in its range, `_place`.

    Ranges are cut at sampled quantiles, so they are even whatever the values; the written table fixes them, as two
    readers of one plan could sample twice.
    """
    laid = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_id", F.monotonically_increasing_id())
    return kept(laid.withColumn("_range", F.shiftright("_id", 33)).withColumn("_place", F.col("_id").bitwiseAND(F.lit((1 << 33) - 1))).drop("_id"))


def positions(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """df with each row's number from 0 on in an order without ties: places in ranges plus the rows of the ranges before."""
    laid = by_ranges(df, order)
    sizes = laid.groupBy("_range").agg(F.count("*").alias("_n"))
    base = sizes.select("_range", (F.sum("_n").over(Window.orderBy("_range")) - F.col("_n")).alias("_base"))
    # One row a range; the join carries them to the rows without moving these.
    return laid.join(F.broadcast(cut(base)), "_range").withColumn(name, F.col("_base") + F.col("_place")).drop("_range", "_place", "_base")


def running_sums(df: DataFrame, order: str, values: list[str]) -> DataFrame:
    """df with, for each of the values, its sum over all rows up to this one in the order of a column without ties, and in all."""
    laid = by_ranges(df, [F.col(order)])
    totals = laid.groupBy("_range").agg(*[F.sum(v).alias(f"_{v}") for v in values])
    before, whole = Window.orderBy("_range"), Window.partitionBy()
    base = totals.select("_range", *[(F.sum(f"_{v}").over(before) - F.col(f"_{v}")).alias(f"_base_{v}") for v in values], *[F.sum(f"_{v}").over(whole).alias(f"{v}_all") for v in values])
    inside = Window.partitionBy("_range").orderBy(order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = laid.join(F.broadcast(base), "_range")
    for v in values:
        out = out.withColumn(f"{v}_sum", F.col(f"_base_{v}") + F.sum(v).over(inside))
    return out.drop("_range", "_place", *[f"_base_{v}" for v in values])
