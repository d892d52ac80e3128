"""Driver queries of the engine with their SQL: one entry a method, variant, baseline, measure or workload."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as W
from .functions import tuning
from .functions.storage import cut, kept
from .functions.time import cell, domain, intersection
from .operators import dictionary as dic
from .operators import joins, layouts, partition, search
from .plans import config as cfg
from .plans import cost, drift, ensemble, features, maintain, metrics, model, synthesis
from .sources.collections import COLLECTIONS, SQL
from .streaming import sessions

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
FLAGSHIP = "timefirst_fast_base"
N_QUERIES = 100
DOCS, SESSIONS, ORDERS = "doc_versions", "user_sessions", "order_lives"


def register(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def collection(spark: SparkSession, folder: str, name: str) -> tuple[DataFrame, DataFrame]:
    """(objects, dictionary), kept on disk for the several passes of a query: statistics, workload, build."""
    o = kept(COLLECTIONS[name](spark, folder))
    return o, dic.build(o)


def workload(o: DataFrame, d: DataFrame, name: str, anchored: bool) -> DataFrame:
    return W.generate(o, d, {**W.TYPES, **W.MIXES}[name], N_QUERIES, anchored).persist()


def _answers(name: str, where: str, what: str, anchored: bool, run: Callable[[DataFrame, DataFrame, DataFrame], DataFrame]) -> None:
    def query(spark: SparkSession, folder: str) -> DataFrame:
        o, d = collection(spark, folder, where)
        return run(o, d, workload(o, d, what, anchored))

    register(name, W.answers_sql(SQL[where], {**W.TYPES, **W.MIXES}[what], N_QUERIES, anchored))(query)


def _layout(layout: str, how: dict | None = None, **params):
    """Answers from the lists that the workload asks for, each built whole."""

    def run(o: DataFrame, d: DataFrame, q: DataFrame) -> DataFrame:
        enc = cut(search.encode(q, d))
        return layouts.search(layouts.build(layout, o, d, lists=layouts.asked(d, enc), **params), q, enc=enc, **(how or {}))

    return run


def _config(c: cfg.Configuration, dedupe: str = "reference"):
    def run(o: DataFrame, d: DataFrame, q: DataFrame) -> DataFrame:
        enc = cut(search.encode(q, d))
        return ensemble.search(ensemble.narrowed(ensemble.build(c, o, d), enc), q, dedupe, enc)

    return run


def _synthesised(scorer: str):
    """A tenth of the workload chooses the configuration - with the learned model, at the published grid, candidates and rounds -,
    which then answers the rest."""

    def run(o: DataFrame, d: DataFrame, q: DataFrame) -> DataFrame:
        seen, rest = synthesis.representative(q)
        best = synthesis.chosen(synthesis.advise(o, d, seen, model.load() if scorer == "model" else scorer, g=3, k=10, rounds=3))
        return ensemble.search(ensemble.build(best, o, d), rest)

    return run


# ---------------------------------------------------------------- collections and dictionaries

for _name in COLLECTIONS:
    register(f"objects_{_name}", f"WITH o AS ({SQL[_name]}) SELECT oid, t_start, t_end, len(psi) AS n_el, md5(array_to_string(list_sort(psi), ' ')) AS psi_md5 FROM o")(
        lambda spark, folder, n=_name: COLLECTIONS[n](spark, folder).select("oid", "t_start", "t_end", F.size("psi").cast("long").alias("n_el"), F.md5(F.concat_ws(" ", F.array_sort("psi"))).alias("psi_md5"))
    )
for _name in (DOCS, SESSIONS, ORDERS):
    register(f"dictionary_{_name}", f"WITH o AS ({SQL[_name]}) {dic.ORACLE}")(lambda spark, folder, n=_name: collection(spark, folder, n)[1].select("element", "freq", "rank"))
    register(
        f"dataset_stats_{_name}",
        f"""WITH o AS ({SQL[_name]}), f AS (SELECT element, count(*) AS freq FROM (SELECT unnest(psi) AS element FROM o) GROUP BY element)
        SELECT count(*) AS objects, max(t_end) - min(t_start) + 1 AS width, min(t_end - t_start) AS least_extent, max(t_end - t_start) AS greatest_extent, round(avg(t_end - t_start), 6) AS mean_extent,
        min(len(psi)) AS least_size, max(len(psi)) AS greatest_size, round(avg(len(psi)), 6) AS mean_size, (SELECT count(*) FROM f) AS elements, (SELECT min(freq) FROM f) AS least_freq, (SELECT max(freq) FROM f) AS greatest_freq, (SELECT round(avg(freq), 6) FROM f) AS mean_freq FROM o""",
    )(lambda spark, folder, n=_name: dataset_stats(*collection(spark, folder, n)))


def dataset_stats(o: DataFrame, d: DataFrame) -> DataFrame:
    """One row of a collection's statistics."""
    x, s = F.col("t_end") - F.col("t_start"), F.size("psi").cast("long")
    a = o.agg(F.count("*").alias("objects"), (F.max("t_end") - F.min("t_start") + 1).alias("width"), F.min(x).alias("least_extent"), F.max(x).alias("greatest_extent"), F.round(F.avg(x), 6).alias("mean_extent"), F.min(s).alias("least_size"), F.max(s).alias("greatest_size"), F.round(F.avg(s), 6).alias("mean_size"))
    b = d.agg(F.count("*").alias("elements"), F.min("freq").alias("least_freq"), F.max("freq").alias("greatest_freq"), F.round(F.avg("freq"), 6).alias("mean_freq"))
    return a.crossJoin(b)


# ---------------------------------------------------------------- workloads and their answers

for _name in W.TYPES:
    register(f"workload_{_name}", f"WITH {W.queries_sql(SQL[DOCS], W.TYPES[_name], N_QUERIES)} SELECT qid, q_start, q_end, array_to_string(psi, ' ') AS psi FROM q")(
        lambda spark, folder, n=_name: (lambda od: W.generate(*od, W.TYPES[n], N_QUERIES).select("qid", "q_start", "q_end", F.concat_ws(" ", "psi").alias("psi")))(collection(spark, folder, DOCS))
    )
    _answers(f"answers_{_name}", DOCS, _name, True, _layout("base"))
_answers("answers_plain_draw", SESSIONS, "random", False, _layout("base"))
for _name in W.MIXES:
    _answers(f"answers_{_name}", DOCS, _name, True, _layout("hier_postings"))
# Anchored draws have answers; plain ones, whose elements are independent, often have none.
for _name in W.TYPES:
    _answers(f"answers_{_name}_plain_draw", DOCS, _name, False, _layout("base"))

# ---------------------------------------------------------------- layouts, strategies, ensembles

for _suffix, _where, _what in (("base", SESSIONS, "base"), ("random", DOCS, "random")):
    _answers(f"scan_{_suffix}", _where, _what, True, lambda o, d, q: search.scan(o, q))
    _answers(f"base_count_{_suffix}", _where, _what, True, _layout("base"))
    _answers(f"sliced_hash_{_suffix}", _where, _what, True, _layout("sliced", {"dedupe": "hash"}, p=16))
    _answers(f"sliced_reference_{_suffix}", _where, _what, True, _layout("sliced"))
    _answers(f"sharded_ideal_{_suffix}", _where, _what, True, _layout("sharded", r=0.0))
    _answers(f"sharded_relaxed_{_suffix}", _where, _what, True, _layout("sharded"))
    _answers(f"hier_count_{_suffix}", _where, _what, True, _layout("hier_postings"))
    _answers(f"hier_verify_{_suffix}", _where, _what, True, _layout("hier_postings", {"strategy": "verify"}))
    _answers(f"timefirst_fast_{_suffix}", _where, _what, True, _layout("time_first", m=8))
    _answers(f"timefirst_compact_{_suffix}", _where, _what, True, _layout("time_first", m=8, variant="compact"))
    for _t, _c in (
        ("time", cfg.Configuration("by_time", "split", (cfg.Leaf(0, 0.7, "time_first", (("m", 8.0),)), cfg.Leaf(0.7, 1, "sliced", (("alpha", 0.5), ("beta", 1.0)))))),
        ("dict2", cfg.Configuration("by_rank", "refine", (cfg.Leaf(0, 0.5, "time_first", (("m", 8.0),)), cfg.Leaf(0.5, 1, "base")))),
        ("dict3", cfg.Configuration("by_rank", "refine", (cfg.Leaf(0, 0.4, "time_first", (("m", 8.0),)), cfg.Leaf(0.4, 0.8, "hier_postings", (("alpha", 2.0), ("beta", 1.0))), cfg.Leaf(0.8, 1, "base")))),
    ):
        _answers(f"ensemble_{_t}_{_suffix}", _where, _what, True, _config(_c))
    for _scorer in ("model", "analytic"):
        _name = f"synth_{_suffix}" if _scorer == "model" else f"synth_analytic_{_suffix}"
        _answers(_name, _where, _what, True, _synthesised(_scorer))
        ORACLES[_name] = f"SELECT * FROM ({ORACLES[_name]}) WHERE qid % 10 <> 0"
_answers("base_chain_base", SESSIONS, "base", True, _layout("base", {"strategy": "chain"}))
_answers("hier_binary_base", SESSIONS, "base", True, _layout("hier_postings", {"strategy": "binary"}, m=4))
_answers("hier_merge_base", SESSIONS, "base", True, _layout("hier_postings", {"strategy": "merge"}, m=4))
_answers("ensemble_time_hash_base", SESSIONS, "base", True, _config(cfg.Configuration("by_time", "split", (cfg.Leaf(0, 0.6, "hier_postings", (("alpha", 2.0), ("beta", 1.0))), cfg.Leaf(0.5, 1, "base"))), "hash"))
_answers("timefirst_fast_orders", ORDERS, "base", True, _layout("time_first", m=6))


def _sliced_merged(o: DataFrame, d: DataFrame, q: DataFrame) -> DataFrame:
    first = layouts.build("sliced", o, d, p=16)
    return layouts.search(layouts.build("sliced", o, d, p=16, boundaries=layouts.merge_slices(first, 1.3)), q)


_answers("sliced_merged_base", SESSIONS, "base", True, _sliced_merged)

# ---------------------------------------------------------------- parts of the structures

_POST = "p AS (SELECT element, oid, t_start, t_end FROM (SELECT oid, t_start, t_end, unnest(psi) AS element FROM o))"
_STATS = "s AS (SELECT element, count(*) AS n, min(t_start) AS lo, max(t_end) AS hi FROM p GROUP BY element)"


def _lists(spark: SparkSession, folder: str) -> tuple[DataFrame, DataFrame]:
    o, d = collection(spark, folder, SESSIONS)
    return layouts.postings(o, d), d


def _per_list(name: str, expression: Callable[[str, float, float], str], alpha: float, beta: float) -> None:
    e = expression("n", alpha, beta)
    register(name, f"WITH o AS ({SQL[SESSIONS]}), {_POST}, {_STATS} SELECT element, n, round({e}, 6) AS value FROM s")(
        lambda spark, folder: (lambda pd: dic.list_stats(pd[0]).join(pd[1].select("eid", "element"), "eid").select("element", "n", F.round(F.expr(e), 6).alias("value")))(_lists(spark, folder))
    )


_per_list("slices_adaptive", tuning.slices, 0.8, 1.0)
_per_list("relaxation_adaptive", tuning.relaxation, 0.7, 1.0)
_per_list("levels_adaptive", tuning.levels, 2.0, 1.0)


@register("slice_entries", f"WITH o AS ({SQL[SESSIONS]}), {_POST}, {_STATS}, e AS (SELECT p.element, unnest(range((t_start - lo) * 8 // (hi - lo + 1), (t_end - lo) * 8 // (hi - lo + 1) + 1)) AS slice FROM p JOIN s USING (element)) SELECT element, slice, count(*) AS entries FROM e GROUP BY element, slice")
def slice_entries(spark: SparkSession, folder: str) -> DataFrame:
    post, d = _lists(spark, folder)
    return layouts.build_sliced(post, d, p=8).entries.groupBy("eid", "slice").agg(F.count("*").alias("entries")).join(d.select("eid", "element"), "eid").select("element", "slice", "entries")


_CELLS = """x AS (SELECT oid, least(63, (t_start - lo) * 64 // (hi - lo + 1)) AS s, least(63, (t_end - lo) * 64 // (hi - lo + 1)) AS e FROM o, (SELECT min(t_start) AS lo, max(t_end) AS hi FROM o)),
h AS (SELECT *, (s + (1 << k) - 1) >> k AS a, ((e + 1) >> k) - 1 AS b FROM x, (SELECT unnest(range(7)) AS k))"""


@register("hier_cells", f"WITH o AS ({SQL[SESSIONS]}), {_CELLS} SELECT oid, k::INTEGER AS height, a AS part, a = (s >> k) AS is_orig FROM h WHERE a <= b AND (a % 2 = 1 OR k = 6) UNION SELECT oid, k::INTEGER, b, b = (s >> k) FROM h WHERE a <= b AND b % 2 = 0 AND k < 6")
def hier_cells(spark: SparkSession, folder: str) -> DataFrame:
    o, _ = collection(spark, folder, SESSIONS)
    return layouts.build_hierarchy(o, 6, *domain(o)).select("oid", "height", "part", "is_orig")


@register("interval_overlap", f"WITH o AS ({SQL[SESSIONS]}), q AS (SELECT oid AS qid, t_start AS q_start, t_start + 3600 AS q_end FROM o) SELECT q.qid, count(*) AS n FROM q JOIN o ON t_start <= q_end AND q_start <= t_end GROUP BY q.qid")
def interval_overlap(spark: SparkSession, folder: str) -> DataFrame:
    """Lifespans alone through the hierarchy: every object's first hour as a query."""
    o, _ = collection(spark, folder, SESSIONS)
    lo, hi = domain(o)
    q = o.select(F.col("oid").alias("qid"), F.col("t_start").alias("q_start"), (F.col("t_start") + 3600).alias("q_end"))
    return layouts.overlap_join(layouts.build_hierarchy(o, 10, lo, hi), q, 10, lo, hi).groupBy("qid").agg(F.count("*").alias("n"))


@register("interval_join", f"WITH a AS ({SQL[SESSIONS]}) SELECT l.oid AS l_oid, r.oid AS r_oid, greatest(l.t_start, r.t_start) AS start, least(l.t_end, r.t_end) AS stop FROM a l JOIN a r ON l.t_start <= r.t_end AND r.t_start <= l.t_end AND l.oid < r.oid AND l.oid // 100000 = r.oid // 100000 + 1 OR l.t_start <= r.t_end AND r.t_start <= l.t_end AND l.oid // 100000 + 1 = r.oid // 100000")
def interval_join(spark: SparkSession, folder: str) -> DataFrame:
    """Overlapping sessions of users with neighbouring ids, by the cell join."""
    o, _ = collection(spark, folder, SESSIONS)
    left = o.select(F.col("oid").alias("l_oid"), F.col("t_start").alias("l_start"), F.col("t_end").alias("l_end"))
    right = o.select(F.col("oid").alias("r_oid"), F.col("t_start").alias("r_start"), F.col("t_end").alias("r_end"))
    start, stop = intersection(F.col("l_start"), F.col("l_end"), F.col("r_start"), F.col("r_end"))
    return joins.interval_join(left, right, *domain(o), 512).where(F.expr("l_oid DIV 100000 + 1 = r_oid DIV 100000")).select("l_oid", "r_oid", start.alias("start"), stop.alias("stop"))


@register("interval_join_all", f"WITH a AS ({SQL[SESSIONS]}) SELECT l.oid AS oid, count(*) AS n, sum(least(l.t_end, r.t_end) - greatest(l.t_start, r.t_start))::BIGINT AS shared FROM a l JOIN a r ON l.t_start <= r.t_end AND r.t_start <= l.t_end GROUP BY l.oid")
def interval_join_all(spark: SparkSession, folder: str) -> DataFrame:
    """Of each session the sessions that overlap it, whosever they are and itself too, and the seconds shared, over all pairs of the cell join."""
    o, _ = collection(spark, folder, SESSIONS)
    left = o.select(F.col("oid").alias("l_oid"), F.col("t_start").alias("l_start"), F.col("t_end").alias("l_end"))
    right = o.select(F.col("oid").alias("r_oid"), F.col("t_start").alias("r_start"), F.col("t_end").alias("r_end"))
    start, stop = intersection(F.col("l_start"), F.col("l_end"), F.col("r_start"), F.col("r_end"))
    return joins.interval_join(left, right, *domain(o), 512).groupBy(F.col("l_oid").alias("oid")).agg(F.count("*").alias("n"), F.sum(stop - start).alias("shared"))


@register("as_of_orders", "SELECT o_orderkey, o_custkey, (SELECT max_by(p.o_totalprice, p.o_orderkey) FROM orders p WHERE p.o_custkey = o.o_custkey AND p.o_orderkey < o.o_orderkey) AS previous_price FROM orders o")
def as_of_orders(spark: SparkSession, folder: str) -> DataFrame:
    """Each order with the price of its customer's order before, by the as-of join on order keys."""
    o = spark.read.parquet(f"{folder}/orders.parquet").select("o_orderkey", "o_custkey", "o_totalprice")
    facts = o.select("o_orderkey", "o_custkey", (F.col("o_orderkey") - 1).alias("at"))
    versions = o.select("o_custkey", "o_orderkey", F.col("o_totalprice").alias("previous_price"))
    return joins.as_of(facts, versions, "o_custkey", "at", "o_orderkey", "previous_price").select("o_orderkey", "o_custkey", "previous_price")


_T3 = "(SELECT 0 AS leaf, lo AS a, lo + (hi - lo + 1) * 3 // 5 - 1 AS b FROM m UNION ALL SELECT 1, lo + (hi - lo + 1) * 3 // 5, hi FROM m)"


@register("time_partition_sizes", f"WITH o AS ({SQL[SESSIONS]}), m AS (SELECT min(t_start) AS lo, max(t_end) AS hi FROM o) SELECT leaf::INTEGER AS leaf, count(*) AS n FROM o JOIN {_T3} r ON t_start <= b AND t_end >= a GROUP BY leaf")
def time_partition_sizes(spark: SparkSession, folder: str) -> DataFrame:
    o, _ = collection(spark, folder, SESSIONS)
    lo, hi = domain(o)
    mid = lo + (hi - lo + 1) * 3 // 5
    return partition.by_time(o, [(lo, mid - 1), (mid, hi)]).groupBy("leaf").agg(F.count("*").alias("n"))


@register("dictionary_gaps", f"WITH o AS ({SQL[SESSIONS]}), d AS ({dic.ORACLE}) SELECT element, freq, rank * 5 AS eid FROM d")
def dictionary_gaps(spark: SparkSession, folder: str) -> DataFrame:
    """Element ids with four free ones behind each."""
    return dic.build(collection(spark, folder, SESSIONS)[0], gap=5).select("element", "freq", "eid")


@register("rank_partition_sizes", f"""WITH o AS ({SQL[SESSIONS]}), d AS ({dic.ORACLE}), z AS (SELECT count(*) AS n FROM d), b AS (SELECT ceil(round(pow(n::DOUBLE, 0.4), 9))::BIGINT AS b1, ceil(round(pow(n::DOUBLE, 0.8), 9))::BIGINT AS b2 FROM z)
SELECT (CASE WHEN rank < b1 THEN 0 WHEN rank < b2 THEN 1 ELSE 2 END)::INTEGER AS leaf, count(*) AS entries, count(DISTINCT oid) AS objects FROM (SELECT oid, unnest(psi) AS element FROM o) JOIN d USING (element), b GROUP BY 1""")
def rank_partition_sizes(spark: SparkSession, folder: str) -> DataFrame:
    post, d = _lists(spark, folder)
    n = d.count()
    b1, b2 = dic.boundary(n, 0.4), dic.boundary(n, 0.8)
    return partition.by_rank(post, [(0, b1), (b1, b2), (b2, n)]).groupBy("leaf").agg(F.count("*").alias("entries"), F.count_distinct("oid").alias("objects"))


@register("work_counters", f"WITH {W.queries_sql(SQL[SESSIONS], W.TYPES['base'], N_QUERIES, True)}, p AS (SELECT unnest(psi) AS element FROM o), f AS (SELECT element, count(*) AS freq FROM p GROUP BY element) SELECT qid, sum(freq)::BIGINT AS read FROM (SELECT qid, unnest(psi) AS element FROM q) JOIN f USING (element) GROUP BY qid")
def work_counters(spark: SparkSession, folder: str) -> DataFrame:
    """Entries of the plain layout that each query reads."""
    o, d = collection(spark, folder, SESSIONS)
    return layouts.work(layouts.build("base", o, d), workload(o, d, "base", True))


def _work_of(name: str, strategy: str):
    def query(spark: SparkSession, folder: str) -> DataFrame:
        o, d = collection(spark, folder, SESSIONS)
        return layouts.work(layouts.build("base", o, d), workload(o, d, "base", True), strategy)

    register(name, f"""WITH {W.queries_sql(SQL[SESSIONS], W.TYPES["base"], N_QUERIES, True)},
p AS (SELECT oid, t_start, t_end, unnest(psi) AS element FROM o),
zz AS (SELECT qid, q_start, q_end, element, row_number() OVER (PARTITION BY qid ORDER BY freq, rank DESC) - 1 AS pos FROM (SELECT qid, q_start, q_end, unnest(psi) AS element FROM q) JOIN d USING (element)),
cc AS (SELECT zz.qid, p.oid, zz.q_start, zz.q_end, t_start, t_end FROM zz JOIN p ON p.element = zz.element AND pos = 0),
hh AS (SELECT DISTINCT c.qid, c.oid, zz.pos FROM cc c JOIN zz ON zz.qid = c.qid JOIN p ON p.element = zz.element AND p.oid = c.oid WHERE c.t_start <= c.q_end AND c.q_start <= c.t_end),
nn AS (SELECT qid, max(pos) AS last FROM zz GROUP BY qid),
ss AS (SELECT hh.qid, nn.last, least(nn.last, coalesce(min(g.pos), nn.last)) AS steps FROM hh JOIN nn USING (qid) LEFT JOIN (SELECT x.qid, x.oid, zz.pos FROM (SELECT DISTINCT qid, oid FROM hh) x JOIN zz USING (qid) ANTI JOIN hh y ON y.qid = x.qid AND y.oid = x.oid AND y.pos = zz.pos) g ON g.qid = hh.qid AND g.oid = hh.oid WHERE hh.pos = 0 GROUP BY hh.qid, hh.oid, nn.last)
SELECT qid, sum(read)::BIGINT AS read FROM (SELECT qid, count(*) AS read FROM cc GROUP BY qid UNION ALL SELECT qid, sum(steps) FROM ss GROUP BY qid) GROUP BY qid""")(query)


_work_of("work_chain", "chain")

_PLACED = "x AS (SELECT element, oid, m, least((1::BIGINT << m) - 1, (t_start - lo) * (1::BIGINT << m) // (hi - lo + 1)) AS s, least((1::BIGINT << m) - 1, (t_end - lo) * (1::BIGINT << m) // (hi - lo + 1)) AS e FROM {src}), y AS (SELECT *, (s + (1::BIGINT << k) - 1) >> k AS a, ((e + 1) >> k) - 1 AS b FROM (SELECT *, unnest(range(m + 1)) AS k FROM x)) SELECT count(*) FILTER (a <= b AND (a % 2 = 1 OR k = m)) + count(*) FILTER (a <= b AND b % 2 = 0 AND k < m) AS n FROM y"
_LEVELS = tuning.levels("n", 2.0, 1.0)


@register("replication", f"""WITH o AS ({SQL[SESSIONS]}), {_POST}, {_STATS}, z AS (SELECT count(*) AS n FROM p),
e AS (SELECT 'base' AS layout, n AS entries, n AS originals FROM z UNION ALL SELECT 'sharded', n, n FROM z
UNION ALL SELECT 'sliced', (SELECT sum((t_end - lo) * 16 // (hi - lo + 1) - (t_start - lo) * 16 // (hi - lo + 1) + 1)::BIGINT FROM p JOIN s USING (element)), n FROM z
UNION ALL SELECT 'hier_postings', (WITH l AS (SELECT p.*, s.lo, s.hi, {_LEVELS} AS m FROM p JOIN s USING (element)), {_PLACED.format(src="l")}), n FROM z
UNION ALL SELECT 'time_first', (WITH l AS (SELECT p.*, (SELECT min(t_start) FROM o) AS lo, (SELECT max(t_end) FROM o) AS hi, 8 AS m FROM p), {_PLACED.format(src="l")}), n FROM z)
SELECT layout, entries, originals, round(entries / originals::DOUBLE, 6) AS replication FROM e""")
def replication(spark: SparkSession, folder: str) -> DataFrame:
    """(layout, entries, originals, replication) of every layout."""
    o, d = collection(spark, folder, SESSIONS)
    built = [layouts.build(x, o, d, **p) for x, p in (("base", {}), ("sliced", {"p": 16}), ("sharded", {}), ("hier_postings", {}), ("time_first", {"m": 8}))]
    out = layouts.describe(built[0])
    for b in built[1:]:
        out = out.unionByName(layouts.describe(b))
    return out.withColumn("replication", F.round("replication", 6))


# ---------------------------------------------------------------- features, search, measures


@register("feat_collection", f"WITH o AS ({SQL[DOCS]}) SELECT count(*) AS n, max(t_end) - min(t_start) + 1 AS width, sum(len(psi))::BIGINT AS postings FROM o")
def feat_collection(spark: SparkSession, folder: str) -> DataFrame:
    return features.collection_scale(COLLECTIONS[DOCS](spark, folder))


@register("feat_rank_frequency", f"WITH o AS ({SQL[DOCS]}), d AS ({dic.ORACLE}), k AS (SELECT b AS bin, (floor(round(pow((SELECT count(*) FROM d)::DOUBLE, b / 11.0::DOUBLE), 6)) - 1)::BIGINT AS rank FROM (SELECT unnest(range(12)) AS b)) SELECT bin, rank, freq FROM k JOIN d USING (rank)")
def feat_rank_frequency(spark: SparkSession, folder: str) -> DataFrame:
    return features.rank_frequency(collection(spark, folder, DOCS)[1])


_X = "SELECT t_end - t_start + 1 AS x, len(psi) AS s FROM o"


@register("feat_extent", f"""WITH o AS ({SQL[ORDERS]}), v AS ({_X}), r AS (SELECT x, s, row_number() OVER (ORDER BY x) AS i, count(*) OVER () AS n FROM v),
e AS (SELECT k, min(x) AS edge FROM r, (SELECT unnest(range(1, {features.BINS})) AS k) WHERE i >= k / {features.BINS}.0 * n GROUP BY k)
SELECT bin, count(*) AS n, min(s)::INTEGER AS least, max(s)::INTEGER AS greatest, round(avg(s), 6) AS mean, round(coalesce(stddev_pop(ln(greatest(s, 1))), 0), 6) AS deviation, round(avg(x), 6) AS extent, max(x) AS longest FROM (SELECT x, s, (SELECT count(*) FROM e WHERE edge < x)::INTEGER AS bin FROM v) GROUP BY bin""")
def feat_extent(spark: SparkSession, folder: str) -> DataFrame:
    return features.extent_profile(COLLECTIONS[ORDERS](spark, folder))


@register("feat_query", f"""WITH {W.queries_sql(SQL[SESSIONS], W.TYPES['base'], N_QUERIES, True)}, w AS (SELECT min(t_start) AS lo, (max(t_end) - min(t_start) + 1)::DOUBLE AS width FROM o),
e AS (SELECT qid, rank, row_number() OVER (PARTITION BY qid ORDER BY freq, rank DESC) - 1 AS pos FROM (SELECT qid, unnest(psi) AS element FROM q) JOIN d USING (element)), ll AS (SELECT ln(1 + count(*)) AS size FROM d),
tops AS (SELECT qid, round(coalesce(max(CASE WHEN pos = 0 THEN ln(1 + rank) / size END), -1), 6) AS rank_0, round(coalesce(max(CASE WHEN pos = 1 THEN ln(1 + rank) / size END), -1), 6) AS rank_1, round(coalesce(max(CASE WHEN pos = 2 THEN ln(1 + rank) / size END), -1), 6) AS rank_2 FROM e, ll GROUP BY qid)
SELECT q.qid, round((q_start - lo) / width, 6) AS rel_start, round((q_end - lo) / width, 6) AS rel_end, round(ln(greatest(q_end - q_start, 1) / width), 6) AS log_extent, len(psi)::INTEGER AS n_el, rank_0, rank_1, rank_2 FROM q JOIN tops USING (qid), w""")
def feat_query(spark: SparkSession, folder: str) -> DataFrame:
    o, d = collection(spark, folder, SESSIONS)
    return features.query_features(workload(o, d, "base", True), d, *domain(o))


@register("rank_bounds", f"WITH o AS ({SQL[DOCS]}), z AS (SELECT count(DISTINCT element)::DOUBLE AS n FROM (SELECT unnest(psi) AS element FROM o)) SELECT g / 10.0::DOUBLE AS gamma, ceil(round(pow(n, g / 10.0::DOUBLE), 9))::BIGINT AS bound FROM z, (SELECT unnest(range(11)) AS g)")
def rank_bounds(spark: SparkSession, folder: str) -> DataFrame:
    d = collection(spark, folder, DOCS)[1]
    n = d.count()
    return spark.createDataFrame([(g / 10.0, dic.boundary(n, g / 10.0)) for g in range(11)], "gamma double, bound long")


@register("grid_centres", "SELECT id AS cell, round(0.55 + (id % 3 + 0.5) * (0.4 / 3), 9) AS x_0, round(4.0 + (id // 3 % 3 + 0.5) * (10.0 / 3), 9) AS x_1 FROM (SELECT unnest(range(9)) AS id)")
def grid_centres(spark: SparkSession, folder: str) -> DataFrame:
    return synthesis.grid_centres(spark, [(0.55, 0.95), (4.0, 14.0)], 3)


def _template_costs(spark: SparkSession, folder: str, scorer) -> DataFrame:
    o, d = collection(spark, folder, SESSIONS)
    out = synthesis.advise(o, d, synthesis.representative(workload(o, d, "selective_broad", True))[0], scorer)
    return spark.createDataFrame([(t, float(c.cost), c.config.dump()) for t, c in out.per_template.items()], "template string, cost double, document string")


@register("synthesis_costs")
def synthesis_costs(spark: SparkSession, folder: str) -> DataFrame:
    """(template, cost, document) of the best configuration of each template for a workload, by the learned model."""
    return _template_costs(spark, folder, model.load())


@register("synthesis_costs_analytic")
def synthesis_costs_analytic(spark: SparkSession, folder: str) -> DataFrame:
    """The same by the closed form, the baseline of the model."""
    return _template_costs(spark, folder, "analytic")


@register("weighted_loss", "SELECT round(avg(0.7 * (p - m) * (p - m) + 0.3 * (q - s) * (q - s)), 6) AS loss FROM (SELECT ln(l_extendedprice) AS p, ln(l_quantity * 1500) AS m, l_discount AS q, l_tax AS s FROM lineitem)")
def weighted_loss(spark: SparkSession, folder: str) -> DataFrame:
    """The network's training loss over stored predictions: rough prices against exact ones, in logarithms, and a second measure."""
    li = spark.read.parquet(f"{folder}/lineitem.parquet")
    rows = li.select(F.log("l_extendedprice").alias("p"), F.log(F.col("l_quantity") * 1500).alias("m"), F.col("l_discount").alias("q"), F.col("l_tax").alias("s"))
    return metrics.weighted_mse(rows, [("p", "m", 0.7), ("q", "s", 0.3)])


@register("noise_floor", "SELECT round(avg(cv), 6) AS noise FROM (SELECT stddev_samp(l_extendedprice) / avg(l_extendedprice) AS cv FROM lineitem GROUP BY l_orderkey)")
def noise_floor(spark: SparkSession, folder: str) -> DataFrame:
    """Mean coefficient of variation of repeated measurements, here prices of an order's lines."""
    return metrics.noise_floor(spark.read.parquet(f"{folder}/lineitem.parquet").select("l_orderkey", "l_extendedprice"), "l_extendedprice", "l_orderkey")


@register("worst_degradation", "SELECT round(max(1 - l_quantity / 50.0), 6) AS worst FROM lineitem")
def worst_degradation(spark: SparkSession, folder: str) -> DataFrame:
    return metrics.worst_degradation(spark.read.parquet(f"{folder}/lineitem.parquet").select("l_quantity", F.lit(50.0).alias("best")), "l_quantity", "best")


@register("cost_combine", "SELECT l_linenumber AS k, round(0.1 * sum(l_quantity) / 1000 - 0.9 * avg(l_extendedprice) / 30000, 6) AS cost FROM lineitem GROUP BY l_linenumber")
def cost_combine(spark: SparkSession, folder: str) -> DataFrame:
    """The weighted cost over two measures of groups of lines, as a column expression."""
    per = spark.read.parquet(f"{folder}/lineitem.parquet").groupBy(F.col("l_linenumber").alias("k")).agg(F.sum("l_quantity").alias("s"), F.avg("l_extendedprice").alias("t"))
    return per.select("k", F.round(cost.combine(F.col("t"), F.col("s"), F.lit(30000.0), F.lit(1000.0)), 6).alias("cost"))


@register("ks_two_sample", """WITH r AS (SELECT DISTINCT value AS v FROM events), c AS (SELECT v, (SELECT count(*) FROM events WHERE event_type = 'click' AND value <= v) AS a, (SELECT count(*) FROM events WHERE event_type <> 'click' AND value <= v) AS b FROM r),
t AS (SELECT count(*) FILTER (event_type = 'click') AS n, count(*) FILTER (event_type <> 'click') AS m FROM events) SELECT round(max(abs(a / n::DOUBLE - b / m::DOUBLE)), 6) AS distance, any_value(n) AS n, any_value(m) AS m FROM c, t""")
def ks_two_sample(spark: SparkSession, folder: str) -> DataFrame:
    e = spark.read.parquet(f"{folder}/events.parquet").select("event_type", "value")
    return drift.ks_two_sample(e.where("event_type = 'click'"), e.where("event_type <> 'click'"), "value")


_ALL_CUSTOMERS = "SELECT n_name AS nation, c_custkey, c_acctbal AS p, coalesce(s, 0) AS m FROM customer JOIN nation ON c_nationkey = n_nationkey LEFT JOIN (SELECT o_custkey, sum(o_totalprice) AS s FROM orders GROUP BY o_custkey) ON o_custkey = c_custkey"


def _customers(spark: SparkSession, folder: str) -> DataFrame:
    c, n, o = (spark.read.parquet(f"{folder}/{t}.parquet") for t in ("customer", "nation", "orders"))
    s = o.groupBy("o_custkey").agg(F.sum("o_totalprice").alias("s"))
    return c.join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(s, F.col("o_custkey") == F.col("c_custkey"), "left").select(F.col("n_name").alias("nation"), "c_custkey", F.col("c_acctbal").alias("p"), F.coalesce("s", F.lit(0.0)).alias("m"))


@register("kendall_tau", f"WITH x AS ({_ALL_CUSTOMERS}), g AS (SELECT a.nation, sign(a.p - b.p) AS x, sign(a.m - b.m) AS y FROM x a JOIN x b ON a.nation = b.nation AND a.c_custkey < b.c_custkey) SELECT nation, round(sum(x * y) / sqrt(sum(abs(x)) * sum(abs(y))), 6) AS tau FROM g GROUP BY nation")
def kendall_tau(spark: SparkSession, folder: str) -> DataFrame:
    return metrics.kendall_tau(_customers(spark, folder), "p", "m", "nation")


@register("top1", f"WITH x AS ({_ALL_CUSTOMERS}) SELECT nation, CASE WHEN max_by(m, p) >= max(m) THEN 1 ELSE 0 END AS hit FROM x GROUP BY nation")
def top1(spark: SparkSession, folder: str) -> DataFrame:
    return metrics.top1(_customers(spark, folder), "p", "m", "nation")


@register("mae_log", f"WITH x AS ({_ALL_CUSTOMERS}) SELECT round(avg(abs(ln(p) - ln(m))), 6) AS mae_log FROM x WHERE p > 0 AND m > 0")
def mae_log(spark: SparkSession, folder: str) -> DataFrame:
    return metrics.mae_log(_customers(spark, folder), "p", "m")


@register("rollup_gains", "SELECT l_returnflag AS collection, l_linestatus AS workload, round(avg(l_discount), 4) AS gain, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rollup_gains(spark: SparkSession, folder: str) -> DataFrame:
    return metrics.rollup_gains(spark.read.parquet(f"{folder}/lineitem.parquet").select(F.col("l_returnflag").alias("collection"), F.col("l_linestatus").alias("workload"), F.col("l_discount").alias("gain")))


# ---------------------------------------------------------------- upkeep and streams


TIME_ENSEMBLE = cfg.Configuration("by_time", "split", (cfg.Leaf(0, 0.7, "time_first", (("m", 7.0),)), cfg.Leaf(0.7, 1, "sliced", (("alpha", 0.5), ("beta", 1.0)))))
RANK_ENSEMBLE = cfg.Configuration("by_rank", "refine", (cfg.Leaf(0, 0.4, "time_first", (("m", 7.0),)), cfg.Leaf(0.4, 0.8, "hier_postings", (("alpha", 2.0), ("beta", 1.0))), cfg.Leaf(0.8, 1, "base")))


def _maintained(name: str, c: cfg.Configuration, batch: str, what: str = "insert", gap: int = 1) -> None:
    """insert: the batch comes later; delete: it goes; reinsert: it goes and comes again."""

    def run(o: DataFrame, d: DataFrame, q: DataFrame) -> DataFrame:
        some, old = F.expr(batch), o
        if what == "insert":
            old = o.where(~some)
            m = maintain.insert(maintain.start(c, old, dic.build(old, gap), gap), o.where(some))
        else:
            m = maintain.delete(maintain.start(c, o, d), o.where(some).select("oid"))
            m = maintain.insert(m, o.where(some)) if what == "reinsert" else m
        return maintain.search(m, q)

    _answers(name, DOCS, "base", True, run)
    if what == "delete":
        ORACLES[name] = f"SELECT * FROM ({ORACLES[name]}) WHERE NOT ({batch})"


for _p in (1, 3, 5):
    _maintained(f"insert_{_p}pct", cfg.Configuration.single("base"), f"(oid % 100) < {_p}")
    _maintained(f"delete_{_p}pct", cfg.Configuration.single("base"), f"(oid % 100) < {_p}", "delete")
    _maintained(f"insert_time_ensemble_{_p}pct", TIME_ENSEMBLE, f"(oid % 100) < {_p}")
    _maintained(f"insert_rank_ensemble_{_p}pct", RANK_ENSEMBLE, f"(oid % 100) < {_p}", gap=4)
_maintained("delete_time_ensemble_5pct", TIME_ENSEMBLE, "(oid % 100) < 5", "delete")
_maintained("delete_rank_ensemble_5pct", RANK_ENSEMBLE, "(oid % 100) < 5", "delete")
_maintained("insert_sliced_5pct", cfg.Configuration.single("sliced", alpha=0.5, beta=1.0), "(oid % 100) < 5")
_maintained("insert_sharded_5pct", cfg.Configuration.single("sharded", alpha=0.7, beta=1.0), "(oid % 100) < 5")
_maintained("insert_hier_5pct", cfg.Configuration.single("hier_postings", alpha=2.0, beta=1.0), "(oid % 100) < 5")
_maintained("insert_timefirst_5pct", cfg.Configuration.single("time_first", m=7), "(oid % 100) < 5")
_maintained("reinsert_rank_ensemble", RANK_ENSEMBLE, "(oid % 100) < 5", "reinsert")
_maintained("reinsert_base", cfg.Configuration.single("base"), "(oid % 100) < 5", "reinsert")


def _extended(c: cfg.Configuration):
    def run(o: DataFrame, d: DataFrame, q: DataFrame) -> DataFrame:
        """The later fifth of the time domain arrives as a batch, with elements that the index has never seen."""
        lo, hi = domain(o)
        edge = F.col("t_start") > lo + (hi - lo) * 4 // 5
        old = o.where(~edge)
        return maintain.search(maintain.insert(maintain.start(c, old, dic.build(old, 3), 3), o.where(edge)), q)

    return run


_answers("domain_extend", DOCS, "base", True, _extended(cfg.Configuration.single("time_first", m=7)))
_answers("domain_extend_time_ensemble", DOCS, "base", True, _extended(TIME_ENSEMBLE))
_answers("domain_extend_rank_ensemble", DOCS, "base", True, _extended(RANK_ENSEMBLE))


@register("sessions_window", f"WITH o AS ({SQL[SESSIONS]}) SELECT oid // 100000 AS user_id, t_start, t_end, len(psi) AS n_el FROM o")
def sessions_window(spark: SparkSession, folder: str) -> DataFrame:
    """Sessions by Spark's session windows, as the stream builds them."""
    s = sessions.sessions(spark.read.parquet(f"{folder}/events.parquet"))
    return s.select("user_id", "t_start", "t_end", F.size("psi").cast("long").alias("n_el"))


@register("sliding_detection", """WITH e AS (SELECT floor(epoch(ts))::BIGINT AS t, event_type FROM events), w AS (SELECT unnest(range(t // 600 - 11, t // 600 + 1)) * 600 AS start, t, event_type FROM e)
SELECT start, event_type, count(*) AS n FROM w WHERE start <= t AND t < start + 7200 GROUP BY start, event_type""")
def sliding_detection(spark: SparkSession, folder: str) -> DataFrame:
    return sessions.sliding_detection(spark.read.parquet(f"{folder}/events.parquet")).select("start", "event_type", "n")


@register("cell_index", f"WITH o AS ({SQL[ORDERS]}), m AS (SELECT min(t_start) AS lo, max(t_end) AS hi FROM o) SELECT oid, greatest(0, least(31, (t_start - lo) * 32 // (hi - lo + 1))) AS cell FROM o, m")
def cell_index(spark: SparkSession, folder: str) -> DataFrame:
    o = COLLECTIONS[ORDERS](spark, folder)
    lo, hi = domain(o)
    return o.select("oid", F.expr(cell("t_start", f"{lo}L", f"{hi}L", "32L")).alias("cell"))
