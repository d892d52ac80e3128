"""Synthetic collections and the measurement corpus from which the cost model learns."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.time import domain
from ..operators import dictionary as dic
from ..workloads import TYPES, generate
from . import cost, ensemble, model
from .config import CATALOGUE, Configuration
from .features import BINS, RANKS, collect_stats, encode_config, query_features


@dataclass(frozen=True)
class Shape:
    """Statistics from which a collection is made: by bins of extent and of frequency."""

    n: int
    width: int
    extents: tuple[int, ...]  # greatest extent of each bin, ascending
    means: tuple[float, ...]  # description size of each bin
    deviations: tuple[float, ...]
    ranks: tuple[int, ...]  # upper rank of each frequency bin, ascending

    @property
    def elements(self) -> int:
        return self.ranks[-1]


#: Powers of ten between which statistics are drawn; `n` is far below the published 4 to 6.3 unless it is given, so
#: that a corpus can be measured on one machine.
RANGES = {"n": (2.7, 3.6), "width": (6.0, 8.2), "extent": (0.0, 8.2), "mean": (0.0, 2.7), "deviation": (-1.0, 3.1), "rank": (0.3, 6.0)}
#: Collections of more postings are drawn again, as over-large ones are skipped.
MOST_POSTINGS = 150_000


def sample_shape(seed: int, n: tuple[float, float] = RANGES["n"], most: float = MOST_POSTINGS) -> Shape:
    """A shape drawn evenly on logarithmic scales: cardinality, domain, and each bin's extent, sizes and ranks."""
    r = np.random.default_rng(seed)
    while True:
        log = lambda k, m=None: 10 ** r.uniform(*(n if k == "n" else RANGES[k]), m)
        width = int(log("width"))
        means = log("mean", BINS)
        size = int(log("n"))
        extents = np.sort(np.minimum(log("extent", BINS), width - 1)).astype(int)
        ranks = np.maximum.accumulate(np.sort(log("rank", RANKS)).astype(int) + np.arange(RANKS))
        if size * means.mean() <= most:
            return Shape(size, width, tuple(map(int, extents)), tuple(map(float, means)), tuple(map(float, log("deviation", BINS))), tuple(map(int, ranks)))


def materialise(spark: SparkSession, s: Shape, seed: int) -> DataFrame:
    """Objects of a shape by hashes of their ids: a bin of extent, an extent and a normal size inside it, and each element's rank
    evenly inside a bin of frequency, so that the bins hold equal shares of the postings."""
    unit = 1 << 40
    u = lambda tag, *more: (F.pmod(F.xxhash64(F.col("id"), F.lit(tag), F.lit(seed), *more), F.lit(unit)) + 0.5) / float(unit)
    pick = lambda values, at: F.element_at(F.array(*[F.lit(v) for v in values]), at.cast("int") + 1)
    b = F.floor(u("bin") * len(s.extents))
    low = [0, *s.extents[:-1]]
    extent = F.floor(pick(low, b) + u("x") * (pick(s.extents, b) - pick(low, b)))
    normal = F.sqrt(-2 * F.log(u("s"))) * F.cos(2 * np.pi * u("s2"))
    # A size is bounded by the dictionary, and by what the drawing of distinct elements can hold in a row.
    size = F.greatest(F.lit(1), F.least(F.lit(min(s.elements, 20_000)), F.round(pick(s.means, b) + pick(s.deviations, b) * F.least(F.lit(3.0), normal))).cast("int"))
    o = spark.range(s.n).withColumn("extent", extent.cast("long")).withColumn("size", size).withColumn("t_start", F.floor(u("t") * (F.lit(s.width) - F.col("extent"))).cast("long"))
    slots = o.withColumn("slot", F.explode(F.sequence(F.lit(1), F.col("size"))))
    k = F.floor(u("k", F.col("slot")) * len(s.ranks))
    first = [0, *s.ranks[:-1]]
    rank = F.floor(pick(first, k) + u("r", F.col("slot")) * (pick(s.ranks, k) - pick(first, k)))
    drawn = slots.withColumn("element", F.concat(F.lit("e"), rank.cast("long").cast("string")))
    return drawn.groupBy("id", "t_start", "extent").agg(F.collect_set("element").alias("psi")).select(F.col("id").alias("oid"), "t_start", (F.col("t_start") + F.col("extent")).alias("t_end"), "psi")


def sample_configs(seed: int, per_dimension: dict[int, int] | None = None) -> list[Configuration]:
    """Random points of every template, more where it has more variables."""
    take, r = per_dimension or {0: 1, 1: 2, 2: 4, 3: 7, 4: 10, 5: 10}, np.random.default_rng(seed)
    return [t.fill([r.uniform(lo, hi) for lo, hi in t.ranges]) for t in CATALOGUE for _ in range(take[len(t.ranges)])]


@dataclass
class Corpus:
    """Rows (collection view, config view, query view) with their (throughput, size)."""

    x: np.ndarray
    y: np.ndarray
    group: np.ndarray
    size_columns: int  # leading columns that the size network sees


def measured_labels(objects: DataFrame, dictionary: DataFrame, configs: list[Configuration], queries: DataFrame, threads: int = 6) -> list[dict[int, float] | None]:
    """For each configuration, built and run: entries that each query read (by qid), and under -1 the entries stored.

    Entries read are what separates configurations; wall clock of small tables is the scheduler's.  Several configurations are
    measured side by side, as each keeps few cores busy.
    """

    def one(c: Configuration) -> dict[int, float]:
        e = ensemble.build(c, objects, dictionary)
        out = {r["qid"]: float(r["read"]) for r in ensemble.work(e, queries).collect()}
        return out | {-1: float(sum(ix.entries.count() for ix in e.leaves))}

    with ThreadPoolExecutor(threads) as pool:
        return list(pool.map(one, configs))


def build(spark: SparkSession, collections: int, queries: int = 100, configs: int | None = None, measured: bool = False, seed: int = 11, most: int = 400_000) -> Corpus:
    """Random configurations on synthetic collections with random-type queries, each query a row.

    measured builds and runs every configuration and labels each query with what it read; otherwise the labels are the
    analytic work with 6 percent noise, which keeps tests short.  Of more than `most` rows a random share is kept.
    """
    xs, ys, gs = [], [], []
    rng = np.random.default_rng(seed)
    for c in range(collections):
        o = materialise(spark, sample_shape(seed + c), seed + c).persist()
        d = dic.build(o).persist()
        lo, hi = domain(o)
        w = generate(o, d, TYPES["random"], queries, True).persist()
        seen = query_features(w, d, lo, hi).collect()
        qids, q = [r["qid"] for r in seen], np.array([list(r)[1:] for r in seen], dtype=float)
        stats = collect_stats(o, d)
        chosen = sample_configs(seed + c)
        if configs is not None:
            chosen = [chosen[i] for i in rng.permutation(len(chosen))[:configs]]
        if measured:
            labels = [(np.array([1e6 / (1 + got.get(k, 0.0)) for k in qids]), got[-1]) for got in measured_labels(o, d, chosen, w)]
        else:
            whole, singles = cost.Prepared(stats, q), [cost.Prepared(stats, row[None]) for row in q]
            labels = [(np.array([1e6 / (1 + one.estimate(x)[0]) for one in singles]) * np.exp(rng.normal(0, 0.06, len(q))), max(1.0, whole.estimate(x)[1])) for x in chosen]
        for x, (rate, entries) in zip(chosen, labels, strict=True):
            xs.append(np.hstack([np.tile(np.concatenate([stats.vector(), encode_config(x)]), (len(q), 1)), q]))
            ys.append(np.column_stack([rate, np.full(len(q), entries)]))
            gs.append(np.full(len(q), c))
        for kept in (w, d, o):
            kept.unpersist()
    x, y, g = np.concatenate(xs), np.concatenate(ys), np.concatenate(gs)
    if len(x) > most:
        keep = rng.permutation(len(x))[:most]
        x, y, g = x[keep], y[keep], g[keep]
    return Corpus(x, y, g, x.shape[1] - q.shape[1])


def fit(corpus: Corpus, size: str = "default", joint: bool = False, seed: int = 1) -> model.CostModel:
    """Two networks, for throughput and size, or a joint one."""
    hidden = model.SIZES[size]
    if joint:
        return model.CostModel(model.train(corpus.x, corpus.y, corpus.group, hidden, seed=seed)[0])
    thr = model.train(corpus.x, corpus.y[:, :1], corpus.group, hidden, seed=seed)[0]
    return model.CostModel(thr, model.train(corpus.x[:, : corpus.size_columns], corpus.y[:, 1:], corpus.group, hidden, seed=seed)[0])


def learning_curve(corpus: Corpus, held: Corpus, steps: list[int], noise: float = 0.06) -> list[tuple[int, float]]:
    """(collections, mean absolute error of logarithms on held-out ones) as the corpus grows; ends once the error is down at the noise floor."""
    out = []
    for n in steps:
        on = corpus.group < n
        net = model.train(corpus.x[on], corpus.y[on][:, :1], corpus.group[on])[0]
        out.append((n, float(np.abs(np.log(net.predict(held.x)[:, 0]) - np.log(held.y[:, 0])).mean())))
        if out[-1][1] <= noise:
            break
    return out
