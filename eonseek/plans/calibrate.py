"""Calibration studies: where good variable values lie, and how fine the search has to be."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import synthesis
from .config import CATALOGUE, Template


def ranges(measured: DataFrame, variables: list[str], top: int = 3, share: float = 0.9) -> DataFrame:
    """(variable, lo, hi): the span holding `share` of the values that the `top` cheapest configurations of each study take.

    measured: (study, cost, one column a variable).
    """
    w = Window.partitionBy("study").orderBy("cost")
    best = measured.withColumn("place", F.row_number().over(w)).where(F.col("place") <= top)
    long = best.select(F.explode(F.array(*[F.struct(F.lit(v).alias("variable"), F.col(v).cast("double").alias("value")) for v in variables])).alias("x")).select("x.*")
    edge = (1 - share) / 2
    return long.groupBy("variable").agg(F.percentile_approx("value", edge, 10_000).alias("lo"), F.percentile_approx("value", 1 - edge, 10_000).alias("hi"))


def grid(scorers: list[synthesis.Scorer], gs: tuple[int, ...] = (2, 3, 4), ks: tuple[int, ...] = (3, 5, 10), catalogue: tuple[Template, ...] = CATALOGUE, reference: tuple[int, int] = (5, 20)) -> list[dict]:
    """For each grid size and number of anchors the worst loss against a finer reference search, evaluations and seconds."""
    best = [synthesis.run(s, catalogue, *reference).best.cost for s in scorers]
    out = []
    for g in gs:
        for k in ks:
            at = time.perf_counter()
            found = [synthesis.run(s, catalogue, g, k) for s in scorers]
            took = time.perf_counter() - at
            loss = [(f.best.cost - b) / max(abs(b), 1e-9) for f, b in zip(found, best, strict=True)]
            out.append({"g": g, "k": k, "worst": float(np.max(loss)), "mean": float(np.mean(loss)), "evaluations": int(np.mean([f.evaluations for f in found])), "seconds": took / len(scorers)})
    return out
