"""When to synthesise again: two-sample tests on what describes a workload."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.prefix import running_sums
from .config import COLD_START, Configuration


def ks_two_sample(reference: DataFrame, current: DataFrame, value: str) -> DataFrame:
    """(distance, n, m): greatest distance of two empirical distributions; distinct values alone are ordered, in ranges summed one by one."""
    rows = reference.select(F.col(value).alias("v"), F.lit(1).alias("a"), F.lit(0).alias("b")).unionByName(current.select(F.col(value).alias("v"), F.lit(0).alias("a"), F.lit(1).alias("b")))
    per = rows.groupBy("v").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    cdf = running_sums(per, "v", ["a", "b"])
    return cdf.agg(F.round(F.max(F.abs(F.col("a_sum") / F.col("a_all") - F.col("b_sum") / F.col("b_all"))), 6).alias("distance"), F.max("a_all").alias("n"), F.max("b_all").alias("m"))


def threshold(n: int, m: int, significance: float = 0.01) -> float:
    return math.sqrt(-math.log(significance / 2) / 2) * math.sqrt((n + m) / (n * m))


def should_resynthesise(reference: DataFrame, current: DataFrame, features: list[str], significance: float = 0.01) -> bool:
    """Whether any feature's distribution moved significantly (with the level shared among the features)."""
    for f in features:
        r = ks_two_sample(reference, current, f).first()
        if r["n"] and r["m"] and r["distance"] > threshold(r["n"], r["m"], significance / len(features)):
            return True
    return False


def cold_start() -> Configuration:
    """Without a workload the time-first hierarchy serves until queries have been logged."""
    return COLD_START
