"""What the cost model sees: the collection, the query and the configuration as numbers."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.search import encode
from .config import LAYOUTS, Configuration

RANKS, BINS, TOP = 12, 8, 3
_SCHEMES = ("single", "by_rank", "by_time")


def collection_scale(objects: DataFrame) -> DataFrame:
    """(n, width, postings): objects, length of the domain, total description size, in one pass."""
    return objects.agg(F.count("*").alias("n"), (F.max("t_end") - F.min("t_start") + 1).alias("width"), F.sum(F.size("psi")).alias("postings"))


def rank_frequency(dictionary: DataFrame, k: int = RANKS) -> DataFrame:
    """(bin, rank, freq): frequency at k ranks that are evenly spaced in their logarithm."""
    size = dictionary.agg(F.max("rank").alias("r")).select((F.coalesce("r", F.lit(0)) + 1).alias("size"))
    bins = dictionary.sparkSession.range(k).select(F.col("id").alias("bin"))
    at = bins.crossJoin(F.broadcast(size)).select("bin", F.expr(f"CAST(floor(round(pow(CAST(size AS DOUBLE), bin / {k - 1}.0D), 6)) - 1 AS BIGINT)").alias("rank"))
    return dictionary.select("rank", "freq").join(F.broadcast(at), "rank").select("bin", "rank", "freq")


def extent_profile(objects: DataFrame, j: int = BINS) -> DataFrame:
    """(bin, n, least, greatest, mean, deviation, extent, longest): description sizes and lifespans in j bins of lifespan length, edges by quantiles."""
    o = objects.select((F.col("t_end") - F.col("t_start") + 1).alias("x"), F.size("psi").alias("s"))
    edges = o.agg(F.percentile_approx("x", [i / j for i in range(1, j)], 10_000).alias("e"))
    return o.crossJoin(F.broadcast(edges)).withColumn("bin", F.expr("size(filter(e, y -> y < x))")).groupBy("bin").agg(F.count("*").alias("n"), F.min("s").alias("least"), F.max("s").alias("greatest"), F.round(F.avg("s"), 6).alias("mean"), F.round(F.coalesce(F.stddev_pop(F.log(F.greatest(F.col("s"), F.lit(1)))), F.lit(0.0)), 6).alias("deviation"), F.round(F.avg("x"), 6).alias("extent"), F.max("x").alias("longest"))


def query_features(queries: DataFrame, dictionary: DataFrame, lo: int, hi: int, top: int = TOP) -> DataFrame:
    """(qid, rel_start, rel_end, log_extent, n_el, rank_0..): place, extent (at least a tick) and rarest elements of each query."""
    width = float(hi - lo + 1)
    enc = encode(queries, dictionary)
    # Position 0 is the rarest element, the one with the greatest rank; ranks are relative to the dictionary's size.
    size = dictionary.agg((F.coalesce(F.max("rank"), F.lit(0)) + 1).cast("double").alias("size"))
    enc = enc.crossJoin(F.broadcast(size))
    ranks = [F.max(F.when(F.col("pos") == i, F.log1p(F.col("rank").cast("double")) / F.log1p("size"))).alias(f"rank_{i}") for i in range(top)]
    out = enc.groupBy("qid").agg(F.first("q_start").alias("s"), F.first("q_end").alias("e"), F.first("n_el").alias("n_el"), *ranks)
    cols = [F.round((F.col("s") - lo) / width, 6).alias("rel_start"), F.round((F.col("e") - lo) / width, 6).alias("rel_end"), F.round(F.log(F.greatest(F.col("e") - F.col("s"), F.lit(1)) / width), 6).alias("log_extent")]
    return out.select("qid", *cols, "n_el", *[F.round(F.coalesce(f"rank_{i}", F.lit(-1.0)), 6).alias(f"rank_{i}") for i in range(top)])


@dataclass(frozen=True)
class CollectionStats:
    """Numbers of a collection on the driver: the model's and the analytic cost's view of it."""

    n: int
    width: int
    postings: int
    elements: int
    freqs: tuple[float, ...]  # at RANKS log-spaced ranks
    sizes: tuple[float, ...]  # mean description size in BINS bins of extent
    extents: tuple[float, ...]  # mean extent of the bins, as shares of the domain
    deviations: tuple[float, ...] = (0.0,) * BINS  # of the description size in the bins
    longest: tuple[float, ...] = (1.0,) * BINS  # greatest extent of the bins, as shares of the domain

    def vector(self) -> np.ndarray:
        return np.array([np.log1p(self.n), np.log1p(self.width), np.log1p(self.postings), np.log1p(self.elements), *np.log1p(self.freqs), *np.log1p(self.sizes), *np.log(np.maximum(self.extents, 1e-9)), *np.log1p(self.deviations), *np.log(np.maximum(self.longest, 1e-9))])


def collect_stats(objects: DataFrame, dictionary: DataFrame) -> CollectionStats:
    """Three aggregations; some dozen numbers reach the driver, whatever the collection's size."""
    s = collection_scale(objects).first()
    size = (dictionary.agg(F.max("rank")).first()[0] or 0) + 1
    got = {r["bin"]: r["freq"] for r in rank_frequency(dictionary).collect()}
    freqs, last = [], float(s["n"] or 1)
    for i in range(RANKS):
        last = float(got.get(i, last))
        freqs.append(last)
    o = objects.select((F.col("t_end") - F.col("t_start") + 1).alias("x"), F.size("psi").alias("s"))
    edges = o.agg(F.percentile_approx("x", [i / BINS for i in range(1, BINS)], 10_000).alias("e"))
    rows = {r["b"]: r for r in o.crossJoin(F.broadcast(edges)).withColumn("b", F.expr("size(filter(e, y -> y < x))")).groupBy("b").agg(F.avg("s").alias("s"), F.avg("x").alias("x"), F.stddev_pop("s").alias("d"), F.max("x").alias("m")).collect()}
    width = max(1, s["width"] or 1)
    bins, known = [], (1.0, 1.0, 0.0, 1.0)
    for b in range(BINS):
        if b in rows:
            known = tuple(float(rows[b][c]) for c in ("s", "x", "d", "m"))
        bins.append(known)
    sizes, extents, deviations, longest = zip(*bins, strict=True)
    share = lambda x: tuple(v / width for v in x)
    return CollectionStats(s["n"] or 0, width, s["postings"] or 0, size, tuple(freqs), sizes, share(extents), deviations, share(longest))


def encode_config(c: Configuration, slots: int = 3) -> np.ndarray:
    """Scheme one-hot; of each leaf its edge, one-hot layout, variant and numeric parameters."""
    out = [float(c.fanout == s) for s in _SCHEMES]
    for i in range(slots):
        if i < len(c.leaves):
            leaf = c.leaves[i]
            p = dict(leaf.params)
            out += [leaf.end, *(float(leaf.layout == x) for x in LAYOUTS), float(leaf.variant == "compact"), p.get("alpha", 0.0), p.get("beta", 0.0), p.get("m", 0.0) / 10]
        else:
            out += [0.0] * (1 + len(LAYOUTS) + 4)
    return np.array(out)
