"""Closed integer intervals: overlap, intersection, cells."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def overlaps(a_start: Column, a_end: Column, b_start: Column, b_end: Column) -> Column:
    """Whether two closed intervals share a point."""
    return (a_start <= b_end) & (b_start <= a_end)


def intersection(a_start: Column, a_end: Column, b_start: Column, b_end: Column) -> tuple[Column, Column]:
    """(start, end) of what two intervals share; both null where that is nothing."""
    some = overlaps(a_start, a_end, b_start, b_end)
    return F.when(some, F.greatest(a_start, b_start)), F.when(some, F.least(a_end, b_end))


def contains(a_start: Column, a_end: Column, b_start: Column, b_end: Column) -> Column:
    return (a_start <= b_start) & (b_end <= a_end)


def before(a_end: Column, b_start: Column) -> Column:
    return a_end < b_start


def meets(a_end: Column, b_start: Column) -> Column:
    return a_end + 1 == b_start


def stabs(start: Column, end: Column, point: Column) -> Column:
    return (start <= point) & (point <= end)


def cell(x: Column | str, lo: Column | str, hi: Column | str, n: Column | str) -> str:
    """SQL of the cell 0..n-1 of x in [lo, hi] cut into n equal cells, in integers; x outside goes to the border."""
    return f"CAST(greatest(0, least({n} - 1, (({x}) - {lo}) * {n} DIV ({hi} - {lo} + 1))) AS LONG)"


def domain(objects: DataFrame) -> tuple[int, int]:
    """(least start, greatest end); (0, 0) of an empty collection.  One row reaches the driver."""
    r = objects.agg(F.min("t_start").alias("lo"), F.max("t_end").alias("hi")).first()
    return (0, 0) if r["lo"] is None else (r["lo"], r["hi"])


def to_ticks(column: Column, unit: str = "second") -> Column:
    """Whole seconds or days of a timestamp or date, free of time zones."""
    if unit == "day":
        return F.datediff(column.cast("date"), F.lit("1970-01-01").cast("date")).cast("long")
    return F.unix_seconds(column.cast("timestamp"))
