"""Accuracy and comparison measures, as aggregates over small tables."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _swaps(x: np.ndarray) -> int:
    """Pairs that are out of order, by merging sorted runs of doubling length: n log n comparisons, a vector at a time."""
    _, x = np.unique(x, return_inverse=True)
    n, width, total = len(x), 1, 0
    size = 1 << max(0, (n - 1).bit_length())
    x = np.concatenate([x, np.arange(n, size) + n]).astype(np.int64)
    while width < size:
        rows = x.reshape(-1, 2, width)
        # Offsets keep the runs of each row apart, so that one search serves all.
        shift = (np.arange(len(rows)) * (2 * size + n + 1))[:, None]
        left, right = (rows[:, 0] + shift).ravel(), (rows[:, 1] + shift).ravel()
        upto = np.searchsorted(left, right, side="right").reshape(-1, width) - (np.arange(len(rows)) * width)[:, None]
        total += int((width - upto).sum())
        x = np.sort(rows.reshape(-1, 2 * width), axis=1).ravel()
        width *= 2
    return total


def _tied(*columns: np.ndarray) -> int:
    """Pairs that are equal in all columns."""
    _, n = np.unique(np.stack(columns, axis=1), axis=0, return_counts=True)
    return int((n * (n - 1) // 2).sum())


def tau(a: np.ndarray, b: np.ndarray) -> float:
    """Tau-b of two arrays: ordered by one, the swaps that order them by the other are the discordant pairs."""
    n = len(a)
    order = np.lexsort((b, a))
    a, b = np.asarray(a)[order], np.asarray(b)[order]
    pairs = n * (n - 1) // 2
    ta, tb, both = _tied(a), _tied(b), _tied(a, b)
    den = math.sqrt((pairs - ta) * (pairs - tb))
    return (pairs - ta - tb + both - 2 * _swaps(b)) / den if den else 0.0


def kendall_tau(df: DataFrame, predicted: str, measured: str, group: str) -> DataFrame:
    """(group, tau): tau-b of two orders in each group, in n log n; a group's two columns are in one task's memory."""
    kind = df.schema[group].dataType.simpleString()

    def solve(frame: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({group: [frame[group].iloc[0]], "tau": [round(tau(frame["p"].to_numpy(), frame["m"].to_numpy()), 6)]})

    return df.select(group, F.col(predicted).cast("double").alias("p"), F.col(measured).cast("double").alias("m")).groupBy(group).applyInPandas(solve, f"`{group}` {kind}, tau double")


def top1(df: DataFrame, predicted: str, measured: str, group: str) -> DataFrame:
    """(group, hit): 1 if the candidate with the highest prediction is measured highest, too."""
    return df.groupBy(group).agg(F.max_by(measured, predicted).alias("m"), F.max(measured).alias("best")).select(group, F.when(F.col("m") >= F.col("best"), 1).otherwise(0).alias("hit"))


def mae_log(df: DataFrame, predicted: str, measured: str) -> DataFrame:
    return df.where((F.col(predicted) > 0) & (F.col(measured) > 0)).agg(F.round(F.avg(F.abs(F.log(predicted) - F.log(measured))), 6).alias("mae_log"))


def weighted_mse(df: DataFrame, pairs: list[tuple[str, str, float]]) -> DataFrame:
    """Mean weighted sum of squared differences of (predicted, measured, weight) columns: the training loss, over a table."""
    total = sum((w * (F.col(p) - F.col(m)) * (F.col(p) - F.col(m)) for p, m, w in pairs), F.lit(0.0))
    return df.agg(F.round(F.avg(total), 6).alias("loss"))


def distinct_candidates(predicted: list[float], most: int = 5, within: float = 0.5, apart: float = 0.08) -> list[int]:
    """Indices of up to `most` candidates, best first, within a share of the best and pairwise apart by another."""
    order = sorted(range(len(predicted)), key=lambda i: -predicted[i])
    out: list[int] = []
    for i in order:
        if len(out) == most or predicted[i] < (1 - within) * predicted[order[0]]:
            break
        if all(abs(predicted[i] - predicted[j]) >= apart * max(predicted[i], predicted[j]) for j in out):
            out.append(i)
    return out


def noise_floor(df: DataFrame, value: str, group: str) -> DataFrame:
    """Mean coefficient of variation of repeated measurements of a configuration."""
    per = df.groupBy(group).agg((F.stddev_samp(value) / F.avg(value)).alias("cv"))
    return per.agg(F.round(F.avg("cv"), 6).alias("noise"))


def gain_over_best_single(df: DataFrame, singles: list[str]) -> DataFrame:
    """(workload, gain): throughput of `synth` over the best single layout, minus 1."""
    per = df.groupBy("workload").agg(F.max(F.when(F.col("layout").isin(singles), F.col("throughput"))).alias("single"), F.max(F.when(F.col("layout") == "synth", F.col("throughput"))).alias("synth"))
    return per.select("workload", F.round(F.col("synth") / F.col("single") - 1, 6).alias("gain"))


def worst_degradation(df: DataFrame, value: str, reference: str) -> DataFrame:
    return df.agg(F.round(F.max(1 - F.col(value) / F.col(reference)), 6).alias("worst"))


def rollup_gains(df: DataFrame) -> DataFrame:
    """Mean gains by (collection, workload), by collection and over all."""
    return df.rollup("collection", "workload").agg(F.round(F.avg("gain"), 4).alias("gain"), F.count("*").alias("n"))


def gain_matrix(df: DataFrame, traits: list[str]) -> DataFrame:
    """The pair mixes' gains as a matrix of first by second trait."""
    return df.groupBy("first").pivot("second", traits).agg(F.round(F.avg("gain"), 4))
