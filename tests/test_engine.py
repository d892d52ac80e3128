"""Structures, ensembles, search, model and upkeep against the exact scan and hand-worked cases."""

import math
import random
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from eonseek import registry
from eonseek import workloads as W
from eonseek.functions import tuning
from eonseek.functions.time import domain
from eonseek.operators import dictionary as dic
from eonseek.operators import joins, layouts, partition, search
from eonseek.plans import calibrate, config, corpus, cost, drift, ensemble, features, maintain, metrics, model, synthesis
from eonseek.sources import tables
from eonseek.sources.collections import COLLECTIONS
from eonseek.streaming import sessions


@pytest.fixture(scope="module")
def chats(spark, sf):
    o = COLLECTIONS["user_sessions"](spark, sf).persist()
    d = dic.build(o).persist()
    q = W.generate(o, d, W.TYPES["base"], 40, True).unionByName(W.generate(o, d, W.TYPES["random"], 40, True).withColumn("qid", F.col("qid") + 100)).persist()
    return o, d, q, rows(search.scan(o, q))


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize(
    "layout,params,how",
    [("base", {}, {}), ("sliced", {"p": 7}, {}), ("sliced", {}, {"dedupe": "hash"}), ("sharded", {"r": 0.0}, {}), ("sharded", {"r": 0.1, "chunk": 20}, {}), ("sharded", {"r": 1.0}, {}), ("hier_postings", {"m": 5}, {}), ("hier_postings", {}, {"strategy": "verify"}), ("time_first", {"m": 6}, {}), ("time_first", {"m": 6, "variant": "compact"}, {}), ("time_first", {"m": 0}, {})],
)
def test_layouts_equal_scan(chats, layout, params, how):
    o, d, q, want = chats
    assert want and rows(layouts.search(layouts.build(layout, o, d, **params), q, **how)) == want


@pytest.mark.parametrize("strategy", ["chain", "binary", "merge"])
def test_strategies_equal_scan(chats, strategy):
    o, d, q, _ = chats
    few = q.where("qid < 100")
    assert rows(layouts.search(layouts.build("hier_postings", o, d, m=4), few, strategy=strategy)) == rows(search.scan(o, few))


def test_odd_queries(spark, chats):
    o, d, _, _ = chats
    lo, hi = domain(o)
    common = d.orderBy("rank").first()["element"]
    q = spark.createDataFrame([(1, lo, hi, []), (2, lo, hi, ["missing", common]), (3, hi + 10, hi + 20, [common]), (4, lo - 50, lo - 1, [common]), (5, lo, lo, [common, common]), (6, lo - 9, hi + 9, [common])], tables.QUERIES)
    want = rows(search.scan(o, q))
    for layout, p in (("base", {}), ("sliced", {"p": 9}), ("sharded", {}), ("hier_postings", {}), ("time_first", {"m": 5}), ("time_first", {"m": 5, "variant": "compact"})):
        assert rows(layouts.search(layouts.build(layout, o, d, **p), q)) == want


def test_hierarchy_cells_cover_once():
    def pieces(s, e, m):
        out = []
        for k in range(m + 1):
            a, b = (s + (1 << k) - 1) >> k, ((e + 1) >> k) - 1
            if a <= b:
                out += [(k, x) for x in {a} if a % 2 or k == m] + [(k, b)] * (b % 2 == 0 and k < m)
        return out

    for m in range(5):
        for s in range(1 << m):
            for e in range(s, 1 << m):
                got = pieces(s, e, m)
                cells = [c for k, p in got for c in range(p << k, (p + 1) << k)]
                assert sorted(cells) == list(range(s, e + 1)) and sum(p == s >> k for k, p in got) == 1


def test_hierarchy_rows(spark):
    o = spark.createDataFrame([(i * 100 + j, i, j) for i in range(16) for j in range(i, 16)], "oid long, t_start long, t_end long")
    got = {}
    for r in layouts.build_hierarchy(o, 4, 0, 15).collect():
        got.setdefault((r.t_start, r.t_end), []).append((r.height, r.part, r.is_orig))
    assert len(got) == 136
    for (s, e), parts in got.items():
        assert sorted(c for k, p, _ in parts for c in range(p << k, (p + 1) << k)) == list(range(s, e + 1)) and sum(x for *_, x in parts) == 1
    q = spark.createDataFrame([(i * 100 + j, i, j) for i in range(16) for j in range(i, 16, 3)], "qid long, q_start long, q_end long")
    pairs = layouts.overlap_join(layouts.build_hierarchy(o, 4, 0, 15), q, 4, 0, 15)
    assert rows(pairs) == rows(o.join(q, F.expr("t_start <= q_end AND q_start <= t_end")).select("qid", "oid"))


def test_staircase():
    rng = random.Random(4)
    for _ in range(200):
        end = [rng.randint(0, 30) for _ in range(rng.randint(1, 25))]
        for slack in (0, 3, 7.5):
            shard, run = layouts.staircase(end, slack)
            tops = {}
            for e, s, r in zip(end, shard, run, strict=True):
                assert e >= tops.get(s, e) - slack
                tops[s] = max(e, tops.get(s, e))
                assert r == tops[s]
            if slack == 0:
                longest = [1] * len(end)
                for i in range(len(end)):
                    longest[i] += max((longest[j] for j in range(i) if end[j] > end[i]), default=0)
                assert max(shard) + 1 == max(longest)
        assert max(layouts.staircase(end, math.inf)[0]) == 0


def test_merged_slices(chats):
    o, d, q, want = chats
    first = layouts.build("sliced", o, d, p=12)
    merged = layouts.build("sliced", o, d, p=12, boundaries=layouts.merge_slices(first, 1.1).persist())
    assert rows(layouts.search(merged, q)) == want and merged.entries.count() <= first.entries.count()


def test_adaptive_parameters(spark):
    row = spark.range(1).select(F.expr(tuning.slices("1000", 1, 1)), F.expr(tuning.relaxation("1000", 1, 1)), F.expr(tuning.levels("1000", 1, 1)), F.expr(tuning.slices("5", 1, 1)), F.expr(tuning.relaxation("5", 1, 1)), F.expr(tuning.levels("5", 1, 1))).first()
    assert row[0] == 100 and abs(row[1] - math.exp(-2)) < 1e-12 and row[2] == 2 and list(row)[3:] == [1, 1.0, 0]


def test_dictionary_and_bounds(spark):
    o = spark.createDataFrame([(i, 0, 9, [f"e{j}" for j in range(0, 100, i)]) for i in range(1, 40)], tables.OBJECTS)
    got = [(r.element, r.freq, r.eid) for r in dic.build(o, gap=3).orderBy("rank").collect()]
    counts = {}
    for r in o.collect():
        for e in r.psi:
            counts[e] = counts.get(e, 0) + 1
    assert got == [(e, n, 3 * i) for i, (e, n) in enumerate(sorted(counts.items(), key=lambda x: (-x[1], x[0])))]
    assert [dic.boundary(1000, g) for g in (0, 0.5, 1)] == [1, 32, 1000] and dic.boundary(0, 0.5) == 0
    assert dic.build(o.limit(0)).count() == 0


CONFIGS = [
    config.Configuration("by_time", "split", (config.Leaf(0, 0.7, "time_first", (("m", 6.0),)), config.Leaf(0.7, 1, "sliced", (("alpha", 0.5), ("beta", 1.0))))),
    config.Configuration("by_time", "split", (config.Leaf(0, 0.5, "base"), config.Leaf(0.4, 0.8, "sharded", (("alpha", 0.7), ("beta", 1.0))), config.Leaf(0.8, 1, "hier_postings", (("alpha", 2.0), ("beta", 1.0))))),
    config.Configuration("by_rank", "refine", (config.Leaf(0, 0.5, "time_first", (("m", 6.0),)), config.Leaf(0.5, 1, "base"))),
    config.Configuration("by_rank", "refine", (config.Leaf(0, 0.4, "time_first", (("m", 5.0),)), config.Leaf(0.4, 0.8, "hier_postings", (("alpha", 2.0), ("beta", 1.0))), config.Leaf(0.8, 1, "base"))),
]


@pytest.mark.parametrize("c", CONFIGS)
def test_ensembles_equal_scan(chats, c):
    o, d, q, want = chats
    e = ensemble.build(c, o, d)
    assert rows(ensemble.search(e, q)) == want
    if c.fanout == "by_time":
        assert rows(ensemble.search(e, q, "hash")) == want
    asked = {}
    for qid, leaf in rows(ensemble.route(e, q)):
        asked.setdefault(qid, set()).add(leaf)
    assert all(1 <= len(x) <= len(c.leaves) for x in asked.values())


def test_configuration_documents():
    for c in CONFIGS:
        assert config.Configuration.parse(c.dump()) == c
    for bad in (
        config.Configuration("by_time", "refine", CONFIGS[0].leaves), config.Configuration("by_rank", "split", CONFIGS[2].leaves), config.Configuration(),
        config.Configuration("by_time", "split", (config.Leaf(0, 0.4, "base"), config.Leaf(0.6, 1, "base"))), config.Configuration.single("tree"), config.Configuration.single("sliced", alpha=99.0),
    ):
        with pytest.raises(ValueError):
            bad.validate()
    assert len(config.CATALOGUE) == 15 and max(len(t.ranges) for t in config.CATALOGUE) == 5
    for t in config.CATALOGUE:
        t.fill([lo for lo, _ in t.ranges]).validate()


def test_partition_edges(spark):
    o = spark.createDataFrame([(1, 0, 4), (2, 5, 9), (3, 3, 7)], "oid long, t_start long, t_end long")
    assert rows(partition.by_time(o, [(0, 4), (5, 9)]).select("oid", "leaf")) == [(1, 0), (2, 1), (3, 0), (3, 1)]


def test_grid_and_synthesis(spark):
    assert synthesis.centres([(0, 3), (0, 3)], 3)[:4] == [(0.5, 0.5), (1.5, 0.5), (2.5, 0.5), (0.5, 1.5)]
    assert [tuple(r)[1:] for r in synthesis.grid_centres(spark, [(0, 3), (0, 3)], 3).orderBy("cell").collect()] == synthesis.centres([(0, 3), (0, 3)], 3)
    t = config.Template("X", "single", ("sliced",), (), ((("alpha", 0.0, 1.0), ("beta", 0.0, 4.0)),))
    score = lambda cs: np.array([(dict(c.leaves[0].params)["alpha"] - 0.31) ** 2 + (dict(c.leaves[0].params)["beta"] - 2.7) ** 2 for c in cs])
    costs = [synthesis.refine(t, synthesis.select(t, score, 3, 5), score, 3, 5, r)[0][0].cost for r in range(4)]
    assert costs == sorted(costs, reverse=True) and costs[-1] < 0.01
    for sampler in ("halton", "random"):
        assert synthesis.select(t, score, sampler=sampler, budget=200)[0].cost < 0.1
    assert len(synthesis.halton(5, t.ranges)) == 5


def test_synthesis_never_worse_than_singles(chats):
    o, d, q, want = chats
    out = synthesis.advise(o, d, q, g=3, k=3, rounds=2)
    assert out.best.cost <= min(c.cost for c in out.per_template.values()) and set(out.per_template) == {t.name for t in config.CATALOGUE}
    assert rows(ensemble.search(ensemble.build(out.best.config, o, d), q)) == want
    assert synthesis.chosen(synthesis.advise(o, d, q.limit(0))) == config.COLD_START
    m = cost.measure(o, d, config.Configuration.single("base"), q)
    assert m["entries"] == o.select(F.sum(F.size("psi"))).first()[0] and m["throughput"] > 0 and m["read"] > 0


def test_features(chats):
    o, d, q, _ = chats
    s = features.collect_stats(o, d)
    assert s.n == o.count() and s.elements == d.count() and len(s.freqs) == features.RANKS and list(s.freqs) == sorted(s.freqs, reverse=True)
    assert len({len(features.encode_config(c)) for c in CONFIGS}) == 1
    lo, hi = domain(o)
    for r in features.query_features(q, d, lo, hi).collect():
        assert r.log_extent <= 1 and r.rank_0 >= r.rank_1 >= -1


def test_network_gradient_and_training():
    r = np.random.default_rng(0)
    net = model.CostNet.new(6, 2, (8, 4))
    x, y, w = r.normal(size=(5, 6)), r.normal(size=(5, 2)), np.array([0.7, 0.3])
    _, gw, _ = net.gradients(x, y, w)
    for k in range(3):
        i = np.unravel_index(np.abs(gw[k]).argmax(), gw[k].shape)
        was = net.weights[k][i]
        net.weights[k][i] = was + 1e-6
        up = net.gradients(x, y, w)[0]
        net.weights[k][i] = was - 1e-6
        down = net.gradients(x, y, w)[0]
        net.weights[k][i] = was
        assert abs((up - down) / 2e-6 - gw[k][i]) < 1e-5
    assert {k: model.CostNet.new(57, 2, v).parameters for k, v in model.SIZES.items()} == {"XL": 368914, "L": 124434, "M": 58642, "S": 28626, "default": 18322, "XS": 6354}
    x = r.normal(size=(1500, 5))
    y = np.exp(np.column_stack([x[:, 0] - 0.5 * x[:, 1], x[:, 2]]))
    group = np.repeat(np.arange(15), 100)
    kept = model.split_by_collection(group)
    assert all(len(set(kept[group == g])) == 1 for g in range(15)) and 0 < (~kept).sum() < len(kept)
    net, losses = model.train(np.hstack([x, np.ones((1500, 1))]), y, group, (32, 16))
    assert losses[-1] < 0.2 * losses[0] and len(net.used) == 5
    more, again = model.train(np.hstack([x, np.ones((1500, 1))]), y * 2, group, recipe=model.Recipe(epochs=5), init=net)
    assert again[-1] < again[0] * 1.01 and more.parameters == net.parameters


def test_adamw_step():
    p = np.array([1.0])
    opt = model.AdamW([p], 0.1, 0.01)
    opt.step([np.array([0.5])])
    assert abs(p[0] - (1.0 * (1 - 0.001) - 0.1 * 0.5 / (0.5 + 1e-8))) < 1e-12


def test_learned_model_ranks_configurations(spark):
    c = corpus.build(spark, 4, 20, configs=20)
    m = corpus.fit(c, "XS")
    p = m.throughput.predict(c.x)[:, 0]
    assert metrics.tau(np.log(p[::7]), np.log(c.y[::7, 0])) > 0.6 and len(set(c.group)) == 4
    q = c.x[:3, c.size_columns :]
    view = c.x[0, : c.size_columns - len(features.encode_config(config.COLD_START))]
    f = spark.createDataFrame([(i, features.encode_config(x).tolist(), row.tolist()) for i, x in enumerate(CONFIGS) for row in q], "config_id long, config array<double>, query array<double>")
    got = {r.config_id: r.throughput for r in model.predict_frame(f, m, view, 0).collect()}
    want = m.predict(np.tile(view, (3, 1)), q, np.tile(features.encode_config(CONFIGS[0]), (3, 1)))[:, 0].mean()
    assert abs(got[0] - want) < 1e-6 * want and len(got) == len(CONFIGS)


def test_measures(spark):
    df = spark.createDataFrame([("a", 1.0, 1.0), ("a", 2.0, 2.0), ("a", 3.0, 3.0), ("b", 1.0, 3.0), ("b", 2.0, 2.0), ("b", 3.0, 1.0), ("c", 1.0, 1.0), ("c", 2.0, 3.0), ("c", 3.0, 2.0)], "g string, p double, m double")
    assert rows(metrics.kendall_tau(df, "p", "m", "g")) == [("a", 1.0), ("b", -1.0), ("c", 0.333333)]
    assert rows(metrics.top1(df, "p", "m", "g")) == [("a", 1), ("b", 0), ("c", 0)]
    rng = np.random.default_rng(2)
    for n in (1, 2, 3, 17, 200):
        a, b = rng.integers(0, max(2, n // 3), n), rng.integers(0, max(2, n // 2), n)
        x, y = np.sign(a[:, None] - a[None]), np.sign(b[:, None] - b[None])
        den = math.sqrt((x != 0).sum() * (y != 0).sum())
        assert abs(metrics.tau(a, b) - ((x * y).sum() / den if den else 0.0)) < 1e-12
    assert metrics.distinct_candidates([100, 97, 90, 60, 49, 80]) == [0, 2, 5, 3]
    a, b = spark.range(0, 10).select(F.col("id").alias("v")), spark.range(5, 15).select(F.col("id").alias("v"))
    assert drift.ks_two_sample(a, a, "v").first()[0] == 0 and drift.ks_two_sample(a, b, "v").first()[0] == 0.5 and drift.ks_two_sample(a, spark.range(50, 60).select(F.col("id").alias("v")), "v").first()[0] == 1
    big = spark.range(2000).select(F.rand(1).alias("x"))
    assert not drift.should_resynthesise(big, big, ["x"]) and drift.should_resynthesise(big, big.withColumn("x", F.col("x") + 0.2), ["x"])
    g = spark.createDataFrame([("w", "base", 10.0), ("w", "sliced", 20.0), ("w", "synth", 30.0)], "workload string, layout string, throughput double")
    assert metrics.gain_over_best_single(g, ["base", "sliced"]).first()["gain"] == 0.5
    m = spark.createDataFrame([("a", "b", 0.1), ("a", "b", 0.3), ("b", "a", 0.5)], "first string, second string, gain double")
    assert metrics.gain_matrix(m, ["a", "b"]).where("first = 'a'").first()["b"] == 0.2
    assert rows(calibrate.ranges(spark.createDataFrame([(s, float(c), c / 10) for s in range(3) for c in range(10)], "study int, cost double, x double"), ["x"])) == [("x", 0.0, 0.2)]


def test_sql_surface(spark, chats):
    from eonseek import sql

    o, d, q, want = chats
    sql.register(spark)
    lo, hi = domain(o)
    o.select("oid", "t_start", "t_end").createOrReplaceTempView("lives")
    got = spark.sql(f"SELECT oid, c.height, c.part, c.is_orig FROM lives, LATERAL hierarchy_cells(t_start, t_end, {lo}, {hi}, 6) c")
    assert rows(got) == rows(layouts.build_hierarchy(o, 6, lo, hi).select("oid", "height", "part", "is_orig"))
    assert list(spark.sql("SELECT slices_of(1000, 1, 1), levels_of(1000, 1, 1), relaxation_of(5, 1, 1), overlaps(1, 2, 2, 3), holds_all(array('a', 'b'), array('b')), holds_all(array('a'), array('b'))").first()) == [100, 2, 1.0, True, True, False]
    sql.expose(spark, layouts.build("base", o, d))
    q.createOrReplaceTempView("queries")
    assert rows(spark.sql(sql.search_sql())) == want


def test_interval_predicates(spark):
    from eonseek.functions import time as T

    c = F.col
    df = spark.createDataFrame([(0, 4, 2, 3), (0, 4, 5, 9), (0, 4, 6, 9), (0, 4, 3, 9)], "a long, b long, c long, d long")
    got = df.select(T.contains(c("a"), c("b"), c("c"), c("d")), T.meets(c("b"), c("c")), T.before(c("b"), c("c")), T.stabs(c("a"), c("b"), c("c"))).collect()
    assert [tuple(r) for r in got] == [(True, False, False, True), (False, True, True, False), (False, False, True, False), (False, False, False, True)]


def test_exhaustive_optimum(spark):
    """The search is as good as a lattice of many more points, on a smooth and on the analytic cost."""
    s = features.CollectionStats(20_000, 10**6, 300_000, 5_000, tuple(float(9_000 / (k + 1) ** 2) for k in range(features.RANKS)), (15.0,) * features.BINS, (0.02,) * features.BINS)
    r = np.random.default_rng(1)
    q = np.column_stack([r.uniform(0, 1, 30), r.uniform(0, 1, 30), r.uniform(-8, -2, 30), r.integers(1, 5, 30), *r.uniform(0, 1, (3, 30))])
    score = synthesis.analytic_scorer(s, q)
    few = tuple(t for t in config.CATALOGUE if len(t.ranges) <= 2)
    found, best = synthesis.run(score, few), synthesis.exhaustive(score, few, 20)
    assert found.best.cost <= best.cost + 0.02 * abs(best.cost) and found.evaluations > 100
    with pytest.raises(ValueError):
        synthesis.exhaustive(score, steps=12)


def test_model_is_kept(tmp_path):
    net = model.CostNet.new(6, 1, (8,))
    net.used, net.x_mean, net.x_std, net.y_mean, net.y_std = np.arange(6), np.zeros(6), np.ones(6), np.zeros(1), np.ones(1)
    model.save(model.CostModel(net, net), tmp_path / "m.npz")
    x = np.random.default_rng(0).normal(size=(4, 6))
    assert np.allclose(model.load(tmp_path / "m.npz").size.predict(x), net.predict(x), rtol=1e-4)


def test_upkeep(spark, chats):
    o, d, q, want = chats
    cut = F.expr("oid % 10 = 3")
    old = o.where(~cut)
    for c, gap in ((CONFIGS[0], 1), (CONFIGS[2], 4)):
        m = maintain.insert(maintain.start(c, old, dic.build(old, gap).persist(), gap), o.where(cut))
        assert rows(maintain.search(m, q)) == want
        gone = maintain.delete(m, o.where("oid % 10 = 5").select("oid"))
        left = [r for r in want if r[1] % 10 != 5]
        assert len(left) < len(want) and rows(maintain.search(gone, q)) == left
    # What was deleted and comes again is found again, and only as it is now.
    back = maintain.insert(gone, o.where("oid % 10 = 5"))
    assert rows(maintain.search(back, q)) == want
    ids = [r.eid for r in back.dictionary.select("eid").collect()]
    assert len(ids) == len(set(ids)) and maintain.compact_if_due(back) is back
    packed = maintain.compact_if_due(gone, 0)
    assert rows(maintain.search(packed, q)) == left and len(packed.parts) == 1


def test_gaps_are_used_and_edges_move(spark):
    old = spark.createDataFrame([(i, i, i + 5, ["a", "b"] if i % 2 else ["a", f"r{i}"]) for i in range(0, 60)], tables.OBJECTS)
    new = spark.createDataFrame([(100 + i, 90 + i, 95 + i, ["a", "r2", "fresh"]) for i in range(2)] + [(200, -40, -30, ["b", "x", "y"])], tables.OBJECTS)
    m = maintain.insert(maintain.start(CONFIGS[0], old, dic.build(old, 8), 8), new)
    got = {r.element: r.eid for r in m.dictionary.collect()}
    assert got["fresh"] % 8 == 1 and len(set(got.values())) == len(got)
    assert m.parts[1].ranges[0][0] == -40 and m.parts[1].ranges[-1][1] == 96 and m.parts[0].ranges[0][0] == 0
    q = spark.createDataFrame([(1, -100, 200, ["a"]), (2, 92, 300, ["a", "fresh"]), (3, -35, -33, ["b", "y"]), (4, 0, 3, ["fresh"])], tables.QUERIES)
    assert rows(maintain.search(m, q)) == rows(search.scan(old.unionByName(new), q))


def test_rank_edges_with_gaps(spark, chats):
    o, d, q, want = chats
    wide = dic.build(o, 3).persist()
    assert [(3 * a, 3 * b) for a, b in ensemble.rank_bounds(CONFIGS[3], d)][:2] == ensemble.rank_bounds(CONFIGS[3], wide)[:2]
    e = ensemble.build(CONFIGS[3], o, wide)
    assert rows(ensemble.search(e, q)) == want


def test_narrowing_reads_less(chats):
    """A chain and a refinement look at fewer entries than reading all lists, and find the same."""
    o, d, q, want = chats
    total = lambda w: w.agg(F.sum("read")).first()[0]
    q = q.where("qid < 100").persist()
    ix = layouts.build("base", o, d)
    assert total(layouts.work(ix, q, "chain")) < total(layouts.work(ix, q))
    assert rows(layouts.search(ix, q, strategy="chain")) == [r for r in want if r[0] < 100]
    flat = config.Configuration("by_rank", "refine", (config.Leaf(0, 0.5, "base"), config.Leaf(0.5, 1, "base")))
    assert total(ensemble.work(ensemble.build(flat, o, d), q)) < total(layouts.work(layouts.build("base", o, d), q))


def test_query_rows_grow_with_heights_alone(spark, chats):
    """A query over the whole domain names at most a bounded number of cells and blocks of each height."""
    for m in (4, 10, 16, 20):
        q = spark.createDataFrame([(1, 0, (1 << 24) - 1), (2, 5, 6), (3, 100, 1 << 22)], "qid long, q_start long, q_end long")
        for df in (layouts.access_cells(q, "0L", f"{(1 << 24) - 1}L", str(m)), layouts.access_blocks(q, "0L", f"{(1 << 24) - 1}L", str(m))):
            assert df.groupBy("qid").count().agg(F.coalesce(F.max("count"), F.lit(0))).first()[0] <= 66 * (m + 1)
    o, d, q, want = chats
    for m in (9, 12):
        for variant in ("fast", "compact"):
            assert rows(layouts.search(layouts.build("time_first", o, d, m=m, variant=variant), q)) == want
    assert rows(layouts.search(layouts.build("hier_postings", o, d, m=11), q)) == want


def test_stored_indexes(spark, chats, tmp_path):
    """Built once, searched from files, with the workload's bounds pushed down to the scan."""
    o, d, q, want = chats
    for layout, p in (("base", {}), ("sliced", {}), ("sharded", {}), ("hier_postings", {}), ("time_first", {"m": 6, "variant": "compact"})):
        path = str(tmp_path / f"{layout}{len(p)}")
        layouts.store(layouts.build(layout, o, d, **p), path)
        ix = layouts.open_stored(spark, path)
        found = layouts.search(ix, q)
        assert rows(found) == want
        text = found._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
        assert "LessThanOrEqual(t_start" in text and ("GreaterThanOrEqual(eid" in text or p.get("variant") == "compact")
    for i in (0, 2):
        ensemble.store(ensemble.build(CONFIGS[i], o, d), str(tmp_path / f"e{i}"))
        back = ensemble.open_stored(spark, str(tmp_path / f"e{i}"))
        assert back.config == CONFIGS[i] and rows(ensemble.search(back, q)) == want


def test_wider_domain(spark):
    o = spark.createDataFrame([(i, i % 30, min(31, i % 30 + i % 7), ["a"] + ["b"] * (i % 2)) for i in range(200)], tables.OBJECTS).withColumn("psi", F.array_distinct("psi"))
    d = dic.build(o)
    q = spark.createDataFrame([(1, 0, 3, ["a"]), (2, 20, 40, ["a", "b"]), (3, -10, 2, ["b"])], tables.QUERIES)
    ix = layouts.build("time_first", o, d, m=3, lo=0, hi=31)
    for wide in (maintain.widen(ix), maintain.widen(ix, 2), maintain.widen(ix, 1, True)):
        assert rows(layouts.search(wide, q)) == rows(search.scan(o, q))
    with pytest.raises(ValueError):
        maintain.widen(layouts.build("time_first", o, d, m=3, lo=0, hi=30))


def test_joins(spark):
    rng = random.Random(5)
    spans = [(i, a, a + rng.randint(0, 40)) for i in range(80) for a in [rng.randint(0, 300)]]
    left = spark.createDataFrame(spans, "i long, l_start long, l_end long")
    right = spark.createDataFrame(spans[::2], "j long, r_start long, r_end long")
    got = rows(joins.interval_join(left, right, 0, 340, 16).select("i", "j"))
    assert got == sorted((a[0], b[0]) for a in spans for b in spans[::2] if a[1] <= b[2] and b[1] <= a[2])
    facts = spark.createDataFrame([("k", 5), ("k", 1), ("z", 9)], "key string, t int")
    versions = spark.createDataFrame([("k", 2, "x"), ("k", 5, "y"), ("k", 7, "w")], "key string, v int, value string")
    assert rows(joins.as_of(facts, versions, "key", "t", "v", "value").fillna("-")) == [("k", 1, "-"), ("k", 5, "y"), ("z", 9, "-")]


def test_sources(spark, tmp_path, chats):
    o, _, q, _ = chats
    bad = spark.createDataFrame([(1, 5, 3, ["a"]), (None, 1, 2, ["a"]), (2, 1, 2, None), (3, 1, 1, ["a", "a"])], "oid long, t_start long, t_end long, psi array<string>")
    ok, rejected = tables.validate_objects(bad)
    assert rows(ok) == [(2, 1, 2, []), (3, 1, 1, ["a"])] and rejected.count() == 2
    tables.write_index(o.select("oid", "t_start", "t_end"), str(tmp_path / "i"), ["t_start"], ranges=4)
    assert spark.read.parquet(str(tmp_path / "i")).count() == o.count()
    tables.append_query_log(q, str(tmp_path / "log"))
    tables.append_query_log(q, str(tmp_path / "log"))
    assert spark.read.parquet(str(tmp_path / "log")).count() == 2 * q.count()
    tables.write_configurations(spark, [{"a": 1}], str(tmp_path / "c"))
    assert tables.read(spark, str(tmp_path / "c"), "json", "config_id int, doc string").first()["doc"] == '{"a": 1}'
    assert tables.seconds(o, 3) > 0


def test_streams(spark, sf, tmp_path):
    e = spark.read.parquet(f"{sf}/events.parquet")
    e.orderBy("ts").coalesce(1).write.parquet(str(tmp_path / "e"))
    far = e.limit(1).withColumn("ts", F.expr("ts + interval 400 days")).withColumn("user_id", F.lit(-1).cast("long"))
    far.write.mode("append").parquet(str(tmp_path / "e"))
    stream = sessions.sessions(sessions.event_stream(spark, str(tmp_path / "e")))
    got = []
    w = sessions.upkeep(stream, lambda batch, i: got.extend(batch.collect()), str(tmp_path / "ck"))
    w.awaitTermination(120)
    want = {(r.user_id, r.t_start, r.t_end, r.n_events) for r in sessions.sessions(e).collect()}
    assert {(r.user_id, r.t_start, r.t_end, r.n_events) for r in got if r.user_id >= 0} == want
    # Micro-batches of sessions go into an index, each once.
    first = e.where("user_id < 0")
    keeper = sessions.IndexKeeper(maintain.start(config.Configuration.single("base"), spark.createDataFrame([(0, 0, 1, ["none"])], tables.OBJECTS)))
    table = sessions.sessions(e).select((F.col("user_id") * 1000 + F.pmod("t_start", F.lit(1000))).alias("oid"), "t_start", "t_end", "psi")
    table.repartition(2).write.parquet(str(tmp_path / "s"))
    arriving = spark.readStream.schema(table.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "s"))
    sessions.upkeep(arriving, keeper, str(tmp_path / "ck2")).awaitTermination(200)
    keeper(table, 0)
    assert len(keeper.maintained.parts) == 3 and first.isEmpty()
    asked = spark.createDataFrame([(1, 0, 1 << 40, ["click"])], tables.QUERIES)
    assert rows(maintain.search(keeper.maintained, asked)) == rows(search.scan(table, asked))
    # State of each user across micro-batches.
    w = sessions.activity(sessions.event_stream(spark, str(tmp_path / "e")).where("user_id >= 0")).writeStream.outputMode("update").foreachBatch(lambda b, i: got.extend(b.collect())).option("checkpointLocation", str(tmp_path / "ck3")).trigger(availableNow=True).start()
    got.clear()
    w.awaitTermination(200)
    counts = {r.user_id: r.n for r in e.groupBy("user_id").agg(F.count("*").alias("n")).collect()}
    last = {r.user_id: r for r in got}
    assert {k: r.n_events for k, r in last.items()} == counts and sessions.late_counts(w) == 0
    batch = sessions.sessions(e).withColumn("oid", F.col("user_id"))
    lo = batch.agg(F.min("t_start")).first()[0]
    q = spark.createDataFrame([(1, lo, lo + 10**6, ["click"]), (2, lo, lo + 10**7, ["click", "nothing"])], tables.QUERIES)
    assert sessions.matches(batch, q).select("qid").distinct().collect()[0].qid == 1
    assert sessions.deduplicated(e.unionByName(e)).count() == e.count()


def test_session_pauses_are_whole_seconds(spark, tmp_path):
    """A pause of less than the gap in microseconds, but not between whole seconds, parts sessions as in the SQL, and so does one of just the gap."""
    import duckdb

    at = ["2024-01-01 00:00:00.9", "2024-01-01 12:00:00.1", "2024-01-01 23:59:59.95", "2024-01-02 11:59:58.99", "2024-01-02 23:59:58.99"]
    e = spark.createDataFrame([(i, 7, t, "click", 1.5, '{"k": 1}') for i, t in enumerate(at)], "event_id long, user_id long, ts string, event_type string, value double, props string")
    e.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    want = sorted(con.sql(registry.ORACLES["sessions_window"]).fetchall())
    assert len(want) == 3 and rows(registry.QUERIES["sessions_window"](spark, str(tmp_path))) == want


@pytest.mark.parametrize("name", ["dictionary_doc_versions", "workload_hot_cold", "answers_selective_broad", "hier_cells", "interval_join", "as_of_orders", "rank_partition_sizes", "feat_query", "ks_two_sample", "rollup_gains", "delete_3pct", "sliding_detection", "work_chain", "replication", "feat_extent", "dictionary_gaps", "kendall_tau"])
def test_registered_queries_match_sql(spark, sf, duck, name):
    def plain(table):
        table = table[sorted(table.columns)]
        return sorted(tuple("-" if v is None or v != v else round(float(v), 5) if isinstance(v, (float, np.floating)) else str(v) for v in r) for r in table.itertuples(index=False))

    assert plain(registry.QUERIES[name](spark, sf).toPandas()) == plain(duck.sql(registry.ORACLES[name]).df())


def test_query_sets_differ_and_have_answers(sf):
    """No two of the 19 types and 56 mixes ask the same, and each has answers; on the smallest tables extents of 0.1 percent are less than a tick."""
    import duckdb

    duck, seen = duckdb.connect(), {}
    for p in (Path(sf).parent / "sf0.01").glob("*.parquet"):
        duck.sql(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    for name in {**W.TYPES, **W.MIXES}:
        sql = registry.ORACLES[f"answers_{name}"].removesuffix(W.ANSWERS_SQL)
        asked = tuple(duck.sql(sql + "SELECT qid, q_start, q_end, array_to_string(psi, ' ') FROM q ORDER BY qid").fetchall())
        assert len(asked) == registry.N_QUERIES and asked not in seen, (name, seen.get(asked))
        seen[asked] = name
        assert duck.sql(f"SELECT count(*) FROM ({registry.ORACLES[f'answers_{name}']})").fetchall()[0][0] > 0, name


@pytest.mark.parametrize("anchored", [True, False])
@pytest.mark.parametrize("name", ["low", "high", "mls", "hot_cold", "skew_mls_fhl"])
def test_registered_answers_keep_class_and_window(duck, name, anchored):
    w = {**W.TYPES, **W.MIXES}[name]
    sql = W.answers_sql(registry.SQL[registry.DOCS], w, registry.N_QUERIES, anchored)
    assert not anchored or sql == registry.ORACLES[f"answers_{name}"]
    assert sql.endswith(W.ANSWERS_SQL)
    seen = duck.sql(sql.removesuffix(W.ANSWERS_SQL) + "SELECT q.qid, any_value((q_start - lo) / (hi - lo + 1)) AS at, any_value(m.n) AS n, list(freq) FILTER (freq IS NOT NULL) AS freq FROM q CROSS JOIN m LEFT JOIN (SELECT qid, unnest(psi) AS element FROM q) z ON z.qid = q.qid LEFT JOIN d ON d.element = z.element GROUP BY q.qid").fetchall()
    assert len(seen) == registry.N_QUERIES and any(x[3] for x in seen)
    for qid, at, n, freq in seen:
        edge = 0
        for t, weight in w.parts:
            edge += weight
            if qid % w.weight < edge:
                break
        low = math.ceil(round(t.freq[0] / 100 * n, 9)) if t.freq[0] else 0
        assert all(low < f <= max(1, math.ceil(round(t.freq[1] / 100 * n, 9))) for f in freq or [])
        assert t.start[0] / 100 - 1 / n <= at <= t.start[1] / 100


def test_every_workload_is_answered_as_drawn():
    names = [f"answers_{n}" for n in {**W.TYPES, **W.MIXES}] + [f"answers_{n}_plain_draw" for n in W.TYPES]
    assert all(n in registry.QUERIES and n in registry.ORACLES for n in names)
    assert registry.ORACLES["answers_low_plain_draw"] != registry.ORACLES["answers_high_plain_draw"]


@pytest.mark.parametrize("name", ["answers_few_plain_draw", "answers_fls_plain_draw", "answers_hot_cold_plain_draw", "answers_random_plain_draw", "answers_mls", "answers_hot_cold", "answers_skew_mls_fhl", "answers_mix_mhs_fls", "insert_rank_ensemble_5pct", "delete_time_ensemble_5pct", "domain_extend_time_ensemble", "reinsert_rank_ensemble"])
def test_plain_draws_match_sql(spark, sf, duck, name):
    assert rows(registry.QUERIES[name](spark, sf).select("qid", "oid")) == sorted(duck.sql(registry.ORACLES[name]).fetchall())


def test_least_hashes_by_bounds(spark, monkeypatch):
    """The same rows as a sort of all, whether many objects qualify or so few that the bound is raised up to all of them."""
    monkeypatch.setattr(W, "FIRST_LOOK", 2)
    o = spark.range(3000).select(F.col("id").alias("oid"), F.expr("md5(cast(id as string))").alias("hash"))
    for kept, n in (("true", 5), ("oid % 3 = 0", 20), ("oid % 200 = 7", 10), ("oid % 1000 = 1", 10), ("false", 3)):
        seen = []
        got = W._least(o, lambda below, c=kept, s=seen: s.append(below.count()) or below.where(c), n)
        assert [r.oid for r in got.orderBy("hash").collect()] == [r.oid for r in o.where(kept).orderBy("hash").limit(n).collect()]
        assert seen[0] < 100 and (kept != "false" or seen[-1] == 3000)


ASKED_LISTS = ["answers_mix_fhs_fls", "domain_extend_rank_ensemble", "answers_skew_fhl_fls", "answers_skew_mls_fll", "reinsert_rank_ensemble", "insert_rank_ensemble_3pct", "answers_mix_fls_fll", "answers_skew_fhs_fhl", "answers_skew_mls_fls", "answers_mix_mhs_fhl", "answers_mix_mhs_mls", "answers_mix_mll_fll"]


@pytest.mark.parametrize("name", ASKED_LISTS)
def test_only_asked_lists_are_built(spark, sf, duck, monkeypatch, name):
    """Postings are made of the lists that the queries ask for, each whole, and of no others; the answers are those of SQL."""
    lists, made = [], []
    asked = layouts.asked
    monkeypatch.setattr(layouts, "asked", lambda d, enc: lists.append(asked(d, enc)) or lists[-1])
    for at in (layouts, ensemble):
        monkeypatch.setattr(at, "kept", lambda df: made.append(df) or df)
    got = rows(registry.QUERIES[name](spark, sf).select("qid", "oid"))
    assert got and got == sorted(duck.sql(registry.ORACLES[name]).fetchall()) and len(made) == len(lists) > 0
    whole = layouts.postings(*registry.collection(spark, sf, registry.DOCS)).count()
    assert sum(p.count() for p in made) < whole / 2
    for p, eids in zip(made, lists, strict=True):
        assert {r.eid for r in p.select("eid").distinct().collect()} <= {r.eid for r in eids.collect()}


def test_whole_interval_join(spark, sf):
    """Brute force over all pairs of sessions, of one user and of any two."""
    o = [(r.oid, r.t_start, r.t_end) for r in registry.COLLECTIONS[registry.SESSIONS](spark, sf).collect()]
    want = []
    for oid, a, b in o:
        shared = [min(b, y) - max(a, x) for _, x, y in o if x <= b and a <= y]
        want.append((oid, len(shared), sum(shared)))
    assert rows(registry.QUERIES["interval_join_all"](spark, sf).select("oid", "n", "shared")) == sorted(want)


def test_plans(chats):
    """No Cartesian product in indexed searches, and no exchange to drop replicas by reference values."""
    o, d, q, _ = chats
    for layout in ("base", "sliced", "sharded", "hier_postings", "time_first"):
        text = layouts.search(layouts.build(layout, o, d), q)._jdf.queryExecution().explainString(o.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("simple"))
        assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
