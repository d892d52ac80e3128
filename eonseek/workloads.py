"""Query workloads: nineteen types and the pair mixes, drawn by md5 so that Spark and SQL agree to the bit."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions.prefix import running_total
from .functions.storage import cut
from .functions.time import domain

SEED = 42
UNIT = 4294967296  # draws are the first 8 hex digits of an md5
FIRST_LOOK = 8  # objects looked at first for each one that is taken


@dataclass(frozen=True)
class Trait:
    """Bounds of one kind of query: elements, and percentages of frequency, extent and start."""

    elements: tuple[int, int] = (3, 3)
    freq: tuple[float, float] = (0, 100)
    extent: tuple[float, float] = (0.1, 0.1)
    start: tuple[float, float] = (0, 100)
    log: bool = False


@dataclass(frozen=True)
class Workload:
    name: str
    parts: tuple[tuple[Trait, int], ...] = field(default_factory=tuple)

    @property
    def weight(self) -> int:
        return sum(w for _, w in self.parts)


def _one(name: str, **bounds) -> Workload:
    return Workload(name, ((Trait(**bounds), 1),))


MANY, FEW, HIGH, LOW, SHORT, LONG = (4, 9), (1, 2), (0.1, 10), (0, 0.1), (0, 0.1), (0.1, 10)
_COMBINED = {"mhs": (MANY, HIGH, SHORT), "mhl": (MANY, HIGH, LONG), "mls": (MANY, LOW, SHORT), "mll": (MANY, LOW, LONG), "fhs": (FEW, HIGH, SHORT), "fhl": (FEW, HIGH, LONG), "fls": (FEW, LOW, SHORT), "fll": (FEW, LOW, LONG)}

TYPES: dict[str, Workload] = {
    w.name: w
    for w in (
        _one("base"),
        _one("many", elements=MANY),
        _one("few", elements=FEW),
        _one("low", freq=LOW),
        _one("high", freq=(0.1, 100)),
        _one("short", extent=SHORT),
        _one("long", extent=LONG),
        _one("random", elements=(1, 9), extent=(0.01, 100), log=True),
        *(_one(k, elements=e, freq=f, extent=x) for k, (e, f, x) in _COMBINED.items()),
        Workload("selective_broad", ((Trait((1, 1), (0, 0.1), (0.1, 100)), 2), (Trait((1, 3), (0, 100), (0, 0.1)), 1))),
        Workload("wide_narrow", ((Trait((3, 3), (0, 0.01), (1, 10)), 20), (Trait((1, 2), (1, 100), (0, 0.01)), 1))),
        Workload("hot_cold", ((Trait((3, 3), (0, 0.01), (5, 10), (70, 100)), 20), (Trait((3, 3), (1, 100), (0, 0.01), (0, 80)), 1))),
    )
}


def pair_mix(first: str, second: str, skewed: bool = False, ratio: tuple[int, int] = (1, 1)) -> Workload:
    """Two combined types in one workload; skewed ones look at windows of their own."""
    out = []
    for k, window, w in ((first, (70, 100), ratio[0]), (second, (0, 80), ratio[1])):
        e, f, x = _COMBINED[k]
        out.append((Trait(e, f, x, window if skewed else (0, 100)), w))
    return Workload(f"{'skew' if skewed else 'mix'}_{first}_{second}", tuple(out))


def balanced(mix: Workload, work: tuple[float, float]) -> Workload:
    """The mix with the halves' work (mean postings a query) balanced, in whole numbers up to 20 : 1."""
    a, b = (max(x, 1e-9) for x in work)
    ratio = (max(1, min(20, round(b / a))), max(1, min(20, round(a / b))))
    return Workload(mix.name, tuple((t, r) for (t, _), r in zip(mix.parts, ratio, strict=True)))


#: Mean postings in the lists of a query of each combined type, over documents as versions at scale 0.1, anchored draw
#: (experiments.constituents measures them); pairs are mixed in the ratio that balances them.
WORK = {"mhs": 1473.5, "mhl": 1473.5, "mls": 26.5, "mll": 26.5, "fhs": 343.5, "fhl": 343.5, "fls": 5.8, "fll": 5.8}
MIXES: dict[str, Workload] = {w.name: balanced(w, (WORK[a], WORK[b])) for a, b in combinations(_COMBINED, 2) for w in (pair_mix(a, b), pair_mix(a, b, True))}


# ---------------------------------------------------------------- shared text of both dialects


def _draw(slot: str, spark: bool) -> str:
    digits = f"substr(md5(concat('{SEED}:', CAST(qid AS VARCHAR(20)), ':', {slot})), 1, 8)"
    return f"CAST(conv({digits}, 16, 10) AS BIGINT)" if spark else f"CAST(('0x' || {digits}) AS BIGINT)"


def _div(a: str, b: str, spark: bool) -> str:
    return f"(({a}) DIV ({b}))" if spark else f"(({a}) // ({b}))"


def _case(w: Workload, value) -> str:
    """CASE over the parts: queries go round in steps of the weights' sum."""
    out, at = "CASE", 0
    for trait, weight in w.parts:
        at += weight
        out += f" WHEN qid % {w.weight} < {at} THEN {value(trait)}"
    return out + " END"


def _extent(t: Trait, spark: bool) -> str:
    u = f"({_draw(chr(39) + 'extent' + chr(39), spark)} / {UNIT}.0D)" if spark else f"({_draw(chr(39) + 'extent' + chr(39), spark)} / {UNIT}.0::DOUBLE)"
    lo, hi = t.extent
    if t.log:
        return f"exp({u} * ln({hi / lo}{'D' if spark else '::DOUBLE'})) * {lo}{'D' if spark else '::DOUBLE'}"
    return f"({lo}{'D' if spark else '::DOUBLE'} + {hi - lo}{'D' if spark else '::DOUBLE'} * {u})"


def _start(t: Trait, spark: bool) -> str:
    # Draw times width stays below 2**63 for domains of up to 2**31 ticks; wider ones are drawn in coarser steps.
    lo, hi = int(t.start[0]), int(t.start[1])
    return _div(f"(width * {lo}) + {_div(f'width * {hi - lo}', '100', spark)} * 0", "100", spark) + f" + {_div(f'{_div(f"width * {hi - lo}", "100", spark)} * {_draw(chr(39) + "start" + chr(39), spark)}', str(UNIT), spark)}"


def _unit(slot: str, spark: bool) -> str:
    """A draw in [0, 1)."""
    return f"({_draw(slot, spark)} / {UNIT}.0{'D' if spark else '::DOUBLE'})"


def _count(t: Trait, spark: bool) -> str:
    lo, hi = t.elements
    if t.log:
        return f"CAST(floor(round({lo} * pow({(hi + 1) / lo}{'D' if spark else '::DOUBLE'}, {_unit(chr(39) + 'count' + chr(39), spark)}), 9)) AS BIGINT)"
    return f"{lo} + {_draw(chr(39) + 'count' + chr(39), spark)} % {hi - lo + 1}"


def classes(w: Workload) -> list[tuple[float, float]]:
    return sorted({t.freq for t, _ in w.parts})


def _bounds(freq: tuple[float, float]) -> str:
    """Condition of a frequency class; its upper end is at least 1, so the rarest class isn't empty."""
    lo, hi = freq
    up = f"freq <= greatest(1, CAST(ceil(round({hi / 100} * n, 9)) AS BIGINT))"
    return up if lo == 0 else f"{up} AND freq > CAST(ceil(round({lo / 100} * n, 9)) AS BIGINT)"


def _ordinal(w: Workload, spark: bool) -> str:
    """How many queries of the same part come before, by number."""
    out, at = "CASE", 0
    for _, weight in w.parts:
        out += f" WHEN qid % {w.weight} < {at + weight} THEN {_div('qid', str(w.weight), spark)} * {weight} + qid % {w.weight} - {at}"
        at += weight
    return out + " END"


def _part(w: Workload) -> str:
    """The number of a query's part."""
    at, out = 0, "CASE"
    for k, (_, weight) in enumerate(w.parts):
        at += weight
        out += f" WHEN qid % {w.weight} < {at} THEN {k}"
    return out + " END"


def _share(w: Workload, k: int, n: int) -> int:
    """Of n queries those of part k."""
    before = sum(weight for _, weight in w.parts[:k])
    return n // w.weight * w.parts[k][1] + max(0, min(w.parts[k][1], n % w.weight - before))


def _inside(t: Trait, spark: bool, start: str, lo: str, width: str) -> str:
    """Condition that a start lies in a part's window."""
    a, b = int(t.start[0]), int(t.start[1])
    return f"{start} - {lo} >= {_div(f'{width} * {a}', '100', spark)} AND {start} - {lo} <= {_div(f'{width} * {b}', '100', spark)}"


def _place(k: int) -> str:
    """An object's hash in the draw of part k."""
    return f"md5(concat('{SEED}:object:{k}:', CAST(oid AS VARCHAR(20))))"


# ---------------------------------------------------------------- Spark


def generate(objects: DataFrame, dictionary: DataFrame, w: Workload, n: int, anchored: bool = False) -> DataFrame:
    """(qid, q_start, q_end, psi): n queries of a workload, inside their classes of frequency and windows of start.

    Plain draws take elements in proportion to frequency inside their class: a draw falls on a posting, and the
    element owning it is found by an equality join on coarse slices of the class's running total; log workloads
    take them evenly over the logarithm of rank.  Independent elements seldom meet in one object, so many such
    queries have no answer.  Anchored draws have one: the objects that start inside the part's window and hold
    enough elements of its class are put in the order of hashes, each query takes the next one, starts
    with it, and asks for some of its elements of the class.
    A class without elements, or without such objects, gives queries without elements, which match nothing.
    """
    spark = objects.sparkSession
    lo, hi = domain(objects)
    ids = spark.range(n).select(F.col("id").alias("qid"), F.lit(hi - lo + 1).cast("long").alias("width"))
    q = ids.select("qid", "width", F.expr(_case(w, lambda t: _count(t, True))).cast("int").alias("want"), F.expr(f"CAST(floor(round({_case(w, lambda t: _extent(t, True))} / 100D * width, 6)) AS BIGINT)").alias("length"),
                   F.expr(_case(w, lambda t: _start(t, True))).alias("offset"), F.expr(_case(w, lambda t: str(classes(w).index(t.freq)))).alias("class"), F.expr(_part(w)).alias("part"), F.expr(_ordinal(w, True)).alias("ordinal"))
    if anchored:
        return _anchored(objects, dictionary, w, n, q, lo, hi)
    count = objects.count()
    parts = []
    for k, freq in enumerate(classes(w)):
        inside = dictionary.withColumn("n", F.lit(count)).where(_bounds(freq)).select("element", "freq", "rank")
        slots = q.where(F.col("class") == k).withColumn("slot", F.explode(F.sequence(F.lit(0), F.col("want") - 1)))
        if any(t.log for t, _ in w.parts):
            size = _size(dictionary) + 1
            drawn = slots.select("qid", F.expr(f"CAST(floor(round(pow({float(size)}D, {_unit('CAST(slot AS VARCHAR(4))', True)}), 6)) AS BIGINT) - 1").alias("rank"))
            parts.append(inside.join(drawn, "rank").select("qid", "element"))
            continue
        total = inside.agg(F.coalesce(F.sum("freq"), F.lit(0)).alias("t")).first()["t"]
        if not total:
            continue
        step = max(1, total // 4096)
        runs = running_total(inside, F.col("freq"), [F.col("rank")], f"CAST(least(1023, rank DIV {max(1, _size(dictionary) // 1000)}) AS INT)", "before")
        runs = runs.withColumn("cut", F.explode(F.expr(f"sequence(before DIV {step}, (before + freq - 1) DIV {step})")))
        drawn = slots.withColumn("u", F.expr(f"{_draw('CAST(slot AS VARCHAR(4))', True)} % {total}")).withColumn("cut", F.expr(f"u DIV {step}"))
        parts.append(runs.join(drawn.select("qid", "u", "cut"), "cut").where("u >= before AND u < before + freq").select("qid", "element"))
    spans = q.select("qid", (F.col("offset") + lo).alias("q_start"), F.least(F.col("offset") + lo + F.col("length"), F.lit(hi).cast("long")).alias("q_end"))
    return _with_elements(spans, parts)


def _with_elements(spans: DataFrame, parts: list[DataFrame]) -> DataFrame:
    """spans with the sorted set of each query's elements, empty where it has none."""
    if not parts:
        return spans.withColumn("psi", F.array().cast("array<string>"))
    drawn = parts[0]
    for p in parts[1:]:
        drawn = drawn.unionByName(p)
    return spans.join(drawn.groupBy("qid").agg(F.array_sort(F.collect_set("element")).alias("psi")), "qid", "left").withColumn("psi", F.coalesce("psi", F.array().cast("array<string>")))


def _anchored(objects: DataFrame, dictionary: DataFrame, w: Workload, n: int, q: DataFrame, lo: int, hi: int) -> DataFrame:
    """Each part's n objects of the least hashes come from a top-n, so no object is ranked but those taken."""
    count, out = objects.count(), None
    for k, (t, _) in enumerate(w.parts):
        inside = objects.where(_inside(t, True, "t_start", f"{lo}L", f"{hi - lo + 1}L")).withColumn("hash", F.expr(_place(k)))

        def own(rows: DataFrame, t: Trait = t) -> DataFrame:
            if t.freq == (0, 100):
                held = rows.select("oid", "t_start", "hash", F.col("psi").alias("own"))
            else:
                among = dictionary.withColumn("n", F.lit(count)).where(_bounds(t.freq)).select("element")
                held = rows.select("oid", "t_start", "hash", F.explode("psi").alias("element")).join(among, "element").groupBy("oid").agg(F.first("t_start").alias("t_start"), F.first("hash").alias("hash"), F.collect_list("element").alias("own"))
            return held.where(F.size("own") >= t.elements[0])

        picked = _least(inside, own, _share(w, k, n))
        # At most n rows, whatever the data's size.
        whole = Window.partitionBy()
        numbered = picked.withColumn("at", F.row_number().over(Window.orderBy("hash", "oid")) - 1).withColumn("many", F.count("*").over(whole)).withColumn("join", F.lit(k))
        out = numbered if out is None else out.unionByName(numbered)
    sizes = out.groupBy(F.col("join").alias("part")).agg(F.max("many").alias("many"))
    taken = q.join(sizes, "part", "left").withColumn("at", F.col("ordinal") % F.col("many"))
    got = taken.join(out.select(F.col("join").alias("part"), "at", "t_start", "own"), ["part", "at"], "left")
    mixed = F.expr(f"transform(slice(array_sort(transform(own, e -> concat(md5(concat('{SEED}:', CAST(qid AS VARCHAR(20)), ':', e)), e))), 1, want), x -> substr(x, 33))")
    return got.select("qid", F.coalesce(F.col("t_start"), F.col("offset") + lo).alias("q_start"), (F.coalesce(F.col("t_start"), F.col("offset") + lo) + F.col("length")).alias("q_end"), F.coalesce(F.array_sort(mixed), F.array().cast("array<string>")).alias("psi"))


def _least(rows: DataFrame, own: Callable[[DataFrame], DataFrame], n: int) -> DataFrame:
    """The n rows of own(rows) with the least hashes, all if there are fewer.

    own() keeps or drops a row by itself.  It is given the rows below a hash first, 8 n or so; if n of these are kept, no row
    above can be among the least.  Else the bound is raised sixteenfold, until it takes in all rows.
    """
    share = FIRST_LOOK * n / max(1, rows.count())
    while True:
        below = rows if share >= 1 else rows.where(F.coalesce(F.col("hash") < f"{int(share * UNIT):08x}", F.lit(True)))
        picked = cut(own(below).orderBy("hash", "oid").limit(n))
        if share >= 1 or picked.count() >= n:
            return picked
        share *= 16


def _size(dictionary: DataFrame) -> int:
    return dictionary.agg(F.max("rank")).first()[0] or 0


# ---------------------------------------------------------------- SQL


def queries_sql(collection_sql: str, w: Workload, n: int, anchored: bool = False) -> str:
    """CTEs o (objects), d (dictionary) and q (qid, q_start, q_end, psi) of the same workload in DuckDB."""
    head = f"""o AS MATERIALIZED ({collection_sql}),
m AS (SELECT min(t_start) AS lo, max(t_end) AS hi, count(*) AS n FROM o),
d AS MATERIALIZED (SELECT element, count(*) AS freq, (row_number() OVER (ORDER BY count(*) DESC, element) - 1)::BIGINT AS rank FROM (SELECT unnest(psi) AS element FROM o) GROUP BY element),
r AS (SELECT i AS qid, hi - lo + 1 AS width FROM range({n}) t(i), m),
g AS MATERIALIZED (SELECT qid, width, {_case(w, lambda t: _count(t, False))} AS want,
      floor(round({_case(w, lambda t: _extent(t, False))} / 100 * width, 6))::BIGINT AS length,
      {_case(w, lambda t: _start(t, False))} AS offs, {_case(w, lambda t: str(classes(w).index(t.freq)))} AS class FROM r)"""
    slots = f"SELECT *, unnest(range(want)) AS slot FROM {{src}}"
    if anchored:
        picks = " UNION ALL ".join(
            f"""SELECT {k} AS part, row_number() OVER (ORDER BY {_place(k)}, oid) - 1 AS at, least(count(*) OVER (), {_share(w, k, n)}) AS many, t_start, own
            FROM (SELECT o.oid, any_value(o.t_start) AS t_start, list(element) AS own FROM (SELECT oid, t_start, unnest(psi) AS element FROM o) o JOIN d USING (element), m
                  WHERE {_inside(t, False, 't_start', 'lo', '(hi - lo + 1)')} AND {_bounds(t.freq)} GROUP BY o.oid HAVING count(*) >= {t.elements[0]})"""
            for k, (t, _) in enumerate(w.parts)
        )
        return f"""{head},
k AS MATERIALIZED ({picks}),
z AS (SELECT part, max(many) AS many FROM k GROUP BY part),
j AS (SELECT g.*, z.many, {_ordinal(w, False)} % z.many AS at FROM (SELECT *, {_part(w)} AS part FROM g) g LEFT JOIN z USING (part)),
q AS MATERIALIZED (SELECT j.qid, coalesce(k.t_start, m.lo + j.offs) AS q_start, coalesce(k.t_start, m.lo + j.offs) + j.length AS q_end,
     coalesce(list_sort(list_transform(list_sort(list_transform(k.own, lambda e: md5(concat('{SEED}:', j.qid::VARCHAR, ':', e)) || e))[1:j.want], lambda x: substr(x, 33))), []) AS psi
     FROM j CROSS JOIN m LEFT JOIN k ON k.part = j.part AND k.at = j.at)"""
    if any(t.log for t, _ in w.parts):
        drawn = f"""e AS MATERIALIZED (SELECT qid, CAST(floor(round(pow((SELECT count(*) FROM d)::DOUBLE, {_unit("slot::VARCHAR", False)}), 6)) AS BIGINT) - 1 AS rank FROM ({slots.format(src="g")})),
x AS (SELECT qid, list_sort(list_distinct(list(element))) AS psi FROM e JOIN d USING (rank) GROUP BY qid)"""
    else:
        runs = " UNION ALL ".join(f"SELECT {k} AS class, element, freq, sum(freq) OVER (ORDER BY rank) - freq AS before, sum(freq) OVER () AS total FROM d, m WHERE {_bounds(f)}" for k, f in enumerate(classes(w)))
        drawn = f"""c AS MATERIALIZED ({runs}),
tt AS (SELECT class, any_value(total) AS total FROM c GROUP BY class),
e AS MATERIALIZED (SELECT s.qid, s.class, {_draw("slot::VARCHAR", False)} % total AS u FROM ({slots.format(src="g")}) s JOIN tt ON tt.class = s.class),
x AS (SELECT qid, list_sort(list_distinct(list(element))) AS psi FROM e JOIN c ON e.class = c.class AND e.u >= c.before AND e.u < c.before + c.freq GROUP BY qid)"""
    return f"""{head},
{drawn},
q AS MATERIALIZED (SELECT g.qid, lo + offs AS q_start, least(lo + offs + length, hi) AS q_end, coalesce(x.psi, []) AS psi FROM g CROSS JOIN m LEFT JOIN x ON x.qid = g.qid)"""


ANSWERS_SQL = """SELECT qid, oid FROM (
  SELECT z.qid, p.oid, z.n_el FROM (SELECT qid, q_start, q_end, len(psi) AS n_el, unnest(psi) AS element FROM q) z
  JOIN (SELECT oid, t_start, t_end, unnest(psi) AS element FROM o) p ON p.element = z.element AND p.t_start <= z.q_end AND z.q_start <= p.t_end)
GROUP BY qid, oid, n_el HAVING count(*) = n_el"""


def answers_sql(collection_sql: str, w: Workload, n: int, anchored: bool = False) -> str:
    """The exact answers (qid, oid) by definition, without any index."""
    return f"WITH {queries_sql(collection_sql, w, n, anchored)} {ANSWERS_SQL}"
