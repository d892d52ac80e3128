"""The experiments: each gives rows of its measures for a folder of tables.

python -m eonseek.experiments NAME FOLDER runs one on a local session.
"""

from __future__ import annotations

import itertools
import sys
import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as W
from .functions.time import domain
from .operators import dictionary as dic
from .operators import layouts
from .plans import calibrate, config, corpus, cost, drift, ensemble, features, maintain, metrics, model, synthesis
from .sources.collections import COLLECTIONS
from .sources.tables import seconds

SINGLES = {"base": {}, "sliced": {"alpha": 0.5, "beta": 1.0}, "sharded": {"alpha": 0.7, "beta": 1.0}, "hier_postings": {"alpha": 2.0, "beta": 1.0}, "time_first": {"m": 8}}


def _base(spark: SparkSession, folder: str, name: str) -> tuple[DataFrame, DataFrame]:
    o = COLLECTIONS[name](spark, folder).persist()
    return o, dic.build(o).persist()


def _read(ix: layouts.Index, q: DataFrame) -> int:
    return layouts.work(ix, q).agg(F.coalesce(F.sum("read"), F.lit(0))).first()[0]


def motivation(spark: SparkSession, folder: str, n: int = 50) -> list[dict]:
    """Entries that each layout reads over classes of frequency and extents."""
    o, d = _base(spark, folder, "doc_versions")
    built = {k: layouts.build(k, o, d, **p) for k, p in SINGLES.items()}
    out = []
    for freq in ((0, 0.1), (0.1, 1), (1, 100)):
        for extent in (0.01, 0.1, 1, 10):
            q = W.generate(o, d, W._one("sweep", elements=(2, 2), freq=freq, extent=(extent, extent)), n).persist()
            out += [{"freq": str(freq), "extent": extent, "layout": k, "read": _read(ix, q)} for k, ix in built.items()]
    return out


def throughput(spark: SparkSession, folder: str, collection: str = "user_sessions", names: tuple[str, ...] = tuple(W.TYPES), n: int = 100, repeats: int = 3) -> list[dict]:
    """Queries a second and entries read of each single layout and the synthesised configuration, for each workload."""
    o, d = _base(spark, folder, collection)
    built = {k: layouts.build(k, o, d, **p) for k, p in SINGLES.items()}
    for ix in built.values():
        ix.entries = ix.entries.persist()
        ix.entries.count()
    out = []
    for name in names:
        q = W.generate(o, d, {**W.TYPES, **W.MIXES}[name], n).persist()
        rows = [{"workload": name, "layout": k, "throughput": n / seconds(layouts.search(ix, q), repeats), "read": _read(ix, q)} for k, ix in built.items()]
        best = synthesis.chosen(synthesis.advise(o, d, q))
        e = ensemble.build(best, o, d)
        for ix in e.leaves:
            ix.entries = ix.entries.persist()
            ix.entries.count()
        read = ensemble.work(e, q).agg(F.coalesce(F.sum("read"), F.lit(0))).first()[0]
        rows.append({"workload": name, "layout": "synth", "throughput": n / seconds(ensemble.search(e, q), repeats), "read": read, "config": best.dump()})
        for ix in e.leaves:
            ix.entries.unpersist()
        least = min(r["read"] for r in rows[:-1])
        out += [r | {"read_gain": round(least / max(1, read) - 1, 3)} for r in rows]
    return out


def pair_mixes(spark: SparkSession, folder: str, n: int = 60, collection: str = "doc_versions") -> list[dict]:
    """Gain in work of the synthesised configuration over the best single template, for all plain and skewed pair mixes."""
    o, d = _base(spark, folder, collection)
    lo, hi = domain(o)
    stats = features.collect_stats(o, d)
    out = []
    for name, mix in W.MIXES.items():
        rows = features.query_features(W.generate(o, d, mix, n), d, lo, hi).drop("qid").collect()
        if not rows:
            out.append({"mix": name, "gain": None})
            continue
        q = np.array([list(r) for r in rows], dtype=float)
        found = synthesis.run(synthesis.analytic_scorer(stats, q, cost.Weights(1.0, 0.0)))
        single = min(found.per_template[t].cost for t in ("T1", "T2", "T3", "T4", "T5"))
        out.append({"mix": name, "gain": round(found.best.cost / single - 1, 4), "template": found.best.config.template})
    return out


def indexing(spark: SparkSession, folder: str, collection: str = "user_sessions") -> list[dict]:
    """Seconds to build, entries and replication of each layout and of the synthesised configuration."""
    o, d = _base(spark, folder, collection)
    out = []
    for k, p in SINGLES.items():
        ix = layouts.build(k, o, d, **p)
        r = layouts.describe(ix).first()
        out.append({"layout": k, "build_s": seconds(layouts.clustered(ix)), "entries": r["entries"], "replication": round(r["replication"], 3)})
    best = synthesis.chosen(synthesis.advise(o, d, W.generate(o, d, W.TYPES["base"], 100)))
    at = time.perf_counter()
    entries = sum(ix.entries.count() for ix in ensemble.build(best, o, d).leaves)
    return [*out, {"layout": "synth", "build_s": time.perf_counter() - at, "entries": entries, "config": best.dump()}]


def upkeep(spark: SparkSession, folder: str, collection: str = "user_sessions") -> list[dict]:
    """Seconds to lay out and to delete batches of 1, 3 and 5 percent."""
    o, d = _base(spark, folder, collection)
    out = []
    for k, p in SINGLES.items():
        for percent in (1, 3, 5):
            cut = F.expr(f"pmod(xxhash64(oid), 100) < {percent}")
            m = maintain.start(layouts.build(k, o.where(~cut), d, **p))
            at = time.perf_counter()
            maintain.insert(m, o.where(cut)).deltas[-1].entries.write.format("noop").mode("overwrite").save()
            mid = time.perf_counter()
            maintain.delete(m, o.where(cut)).tombstones.write.format("noop").mode("overwrite").save()
            out.append({"layout": k, "percent": percent, "insert_s": mid - at, "delete_s": time.perf_counter() - mid})
    return out


def tuning(spark: SparkSession, folder: str, collection: str = "user_sessions", n: int = 100) -> list[dict]:
    """Entries read and stored with one parameter for all lists, and with parameters by list length."""
    o, d = _base(spark, folder, collection)
    q = W.generate(o, d, W.TYPES["base"], n).persist()
    tries = [("sliced", {"p": p}) for p in (2, 8, 32, 128)] + [("sliced", {"alpha": a, "beta": 1.0}) for a in (0.4, 0.8)] + [("sharded", {"r": r}) for r in (0.0, 0.1, 1.0)] + [("sharded", {"alpha": a, "beta": 1.0}) for a in (0.5, 1.0)]
    tries += [("hier_postings", {"m": m}) for m in (2, 5, 8)] + [("hier_postings", {"alpha": a, "beta": 1.0}) for a in (1.5, 3.0)] + [("time_first", {"m": m}) for m in (4, 8, 12)]
    out = []
    for k, p in tries:
        ix = layouts.build(k, o, d, **p)
        out.append({"layout": k, "params": str(p), "read": _read(ix, q), "entries": ix.entries.count()})
    return out


def accuracy(spark: SparkSession, folder: str = "", collections: int = 12, held: int = 4, queries: int = 40) -> list[dict]:
    """Network sizes: tau, top-1 and error of logarithms on held-out collections, parameters, seconds, predictions a second."""
    c, h = corpus.build(spark, collections, queries, configs=25), corpus.build(spark, held, queries, configs=25, seed=900)
    out = []
    for size in model.SIZES:
        at = time.perf_counter()
        m = corpus.fit(c, size)
        took = time.perf_counter() - at
        at = time.perf_counter()
        p = m.throughput.predict(h.x)[:, 0]
        rate = len(p) / (time.perf_counter() - at)
        taus, top = [], []
        for g in np.unique(h.group):
            on = h.group == g
            a, b = p[on].reshape(-1, queries if on.sum() % queries == 0 else 1).mean(1), h.y[on, 0].reshape(-1, queries if on.sum() % queries == 0 else 1).mean(1)
            taus.append(metrics.tau(a, b))
            kept = metrics.distinct_candidates(a.tolist())
            top.append(float(b[kept[0]] >= max(b[i] for i in kept) * 0.999))
        out.append({"size": size, "parameters": m.throughput.parameters, "tau": round(float(np.mean(taus)), 3), "top1": float(np.mean(top)), "mae_log": round(float(np.abs(np.log(p) - np.log(h.y[:, 0])).mean()), 4), "train_s": round(took, 2), "predictions_s": int(rate)})
    out += [{"collections": n, "mae_log": round(e, 4)} for n, e in corpus.learning_curve(c, h, [2, 4, 8, collections])]
    return out


def _ranked(m: model.CostModel, h: corpus.Corpus, queries: int) -> tuple[float, float, float]:
    """(mean tau, top-1, mean absolute error of logarithms) of a model over collections that it hasn't seen."""
    p = m.throughput.predict(h.x)[:, 0]
    taus, top = [], []
    width = h.size_columns
    for g in np.unique(h.group):
        on = h.group == g
        # Rows of one configuration share all columns but the query's.
        _, cfg = np.unique(h.x[on][:, :width], axis=0, return_inverse=True)
        a, b = (np.array([1 / np.mean(1 / v[on][cfg == k]) for k in range(cfg.max() + 1)]) for v in (p, h.y[:, 0]))
        kept = metrics.distinct_candidates(a.tolist())
        taus.append(metrics.tau(a, b))
        top.append(float(b[kept[0]] >= max(b[i] for i in kept) * 0.999))
    return float(np.mean(taus)), float(np.mean(top)), float(np.abs(np.log(p) - np.log(h.y[:, 0])).mean())


def train(spark: SparkSession, folder: str = "", collections: int = 12, held: int = 3, queries: int = 60, configs: int = 24) -> list[dict]:
    """Measures a corpus by building and running, learns the model that synthesis uses, stores it, and ranks held-out collections."""
    at = time.perf_counter()
    c = corpus.build(spark, collections, queries, configs, measured=True)
    mid = time.perf_counter()
    m = corpus.fit(c)
    model.save(m)
    done = time.perf_counter()
    h = corpus.build(spark, held, queries, configs, measured=True, seed=900)
    tau, top1, mae = _ranked(model.load(), h, queries)
    size = float(np.abs(np.log(m.size.predict(h.x[:, : h.size_columns])[:, 0]) - np.log(h.y[:, 1])).mean())
    return [{"collections": collections, "rows": len(c.x), "measure_s": round(mid - at), "train_s": round(done - mid), "tau": round(tau, 3), "top1": round(top1, 3), "mae_log": round(mae, 3), "mae_log_size": round(size, 3)}]


def constituents(spark: SparkSession, folder: str, n: int = 100) -> list[dict]:
    """Mean postings in the lists of a query of each combined type, from which pair mixes are balanced."""
    o, d = _base(spark, folder, "doc_versions")
    base = layouts.build("base", o, d)
    return [{"type": k, "postings": round(_read(base, W.generate(o, d, W.TYPES[k], n, True)) / n, 1)} for k in W.WORK]


def range_calibration(spark: SparkSession, folder: str, collections: int = 6, configs: int = 40) -> list[dict]:
    """Where the three cheapest of random configurations of a time split lie, over synthetic collections: bounds of its edge."""
    t = next(x for x in config.CATALOGUE if x.name == "T6")
    rows, r = [], np.random.default_rng(7)
    for c in range(collections):
        o = corpus.materialise(spark, corpus.sample_shape(40 + c), 40 + c).persist()
        d = dic.build(o).persist()
        f = features.query_features(W.generate(o, d, W.TYPES["hot_cold" if c % 2 else "random"], 40, True), d, *domain(o)).drop("qid").collect()
        score = synthesis.analytic_scorer(features.collect_stats(o, d), np.array([list(x) for x in f], dtype=float))
        points = [[r.uniform(0.05, 0.98), *(r.uniform(a, b) for a, b in t.ranges[1:])] for _ in range(configs)]
        rows += [(c, float(x), float(p[0])) for p, x in zip(points, score([t.fill(p) for p in points]), strict=True)]
        o.unpersist()
    got = calibrate.ranges(spark.createDataFrame(rows, "study int, cost double, edge double"), ["edge"]).collect()
    return [x.asDict() for x in got]


def rates(spark: SparkSession, folder: str = "", sizes: tuple[int, ...] = (100, 1000, 10_000)) -> list[dict]:
    """Configurations that the stored model costs in a second, for workloads of so many queries, and seconds of a search of the whole catalogue."""
    m, r, out = model.load(), np.random.default_rng(3), []
    s = features.CollectionStats(10_000, 10**6, 10**5, 5_000, tuple(float(10_000 / (k + 1)) for k in range(features.RANKS)), (10.0,) * features.BINS, (0.01,) * features.BINS)
    configs = corpus.sample_configs(1)[:40]
    for n in sizes:
        q = np.column_stack([r.uniform(0, 1, n), r.uniform(0, 1, n), r.uniform(-9, 0, n), r.integers(1, 9, n), *r.uniform(0, 1, (3, n))])
        score = synthesis.model_scorer(m, s, q)
        at = time.perf_counter()
        score(configs)
        out.append({"queries": n, "configurations_s": round(len(configs) / (time.perf_counter() - at))})
        if n <= 100:
            at = time.perf_counter()
            found = synthesis.run(score)
            out[-1] |= {"catalogue_s": round(time.perf_counter() - at, 1), "evaluations": found.evaluations}
    return out


def grid_calibration(spark: SparkSession, folder: str, collection: str = "user_sessions") -> list[dict]:
    """Worst loss and time of grid sizes and numbers of anchors, over workloads."""
    o, d = _base(spark, folder, collection)
    lo, hi = domain(o)
    stats, scorers = features.collect_stats(o, d), []
    for name in ("base", "long", "selective_broad"):
        rows = features.query_features(W.generate(o, d, W.TYPES[name], 50), d, lo, hi).drop("qid").collect()
        if rows:
            scorers.append(synthesis.analytic_scorer(stats, np.array([list(r) for r in rows], dtype=float)))
    return calibrate.grid(scorers, catalogue=(next(t for t in config.CATALOGUE if len(t.ranges) == 5),), reference=(5, 3))


def drifts(spark: SparkSession, folder: str, collection: str = "doc_versions") -> list[dict]:
    """Whether a change of workload raises the alarm, and what serves before any query is known."""
    o, d = _base(spark, folder, collection)
    lo, hi = domain(o)
    f = {k: features.query_features(W.generate(o, d, W.TYPES[k], 200), d, lo, hi).persist() for k in ("high", "low", "long")}
    names = ["rank_0", "log_extent"]
    pairs = itertools.product(("high",), ("high", "low", "long"))
    return [{"from": a, "to": b, "alarm": drift.should_resynthesise(f[a], f[b], names)} for a, b in pairs] + [{"from": "nothing", "to": drift.cold_start().dump(), "alarm": False}]


EXPERIMENTS: dict[str, Callable[..., list[dict]]] = {f.__name__: f for f in (motivation, throughput, pair_mixes, indexing, upkeep, tuning, accuracy, train, constituents, range_calibration, rates, grid_calibration, drifts)}

if __name__ == "__main__":
    session = SparkSession.builder.config("spark.ui.enabled", "false").getOrCreate()
    for row in EXPERIMENTS[sys.argv[1]](session, sys.argv[2]):
        print(row)
