"""The engine in SQL: views over a collection and its index, and functions that queries call.

register(spark) defines

- overlaps(a_start, a_end, b_start, b_end), holds_all(psi, wanted): what a match is, as SQL functions inlined by the optimiser;
- slices_of(n, alpha, beta), relaxation_of(...), levels_of(...): parameters of a list by its length;
- hierarchy_cells(start, end, lo, hi, m): a table function of (height, part, is_orig) of one interval, for LATERAL joins.

expose(spark, index) gives the tables of an index as views, and search_sql() the text of a search over them.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .functions import tuning
from .operators.layouts import Index


@udtf(returnType="height: int, part: bigint, is_orig: boolean")
class HierarchyCells:
    """The smallest set of dyadic partitions that cover an interval, a row each; none if the interval is unknown."""

    def eval(self, start: int, end: int, lo: int, hi: int, m: int) -> Iterator[tuple[int, int, bool]]:
        if start is None or end is None:
            return
        cells = 1 << m
        s, e = (max(0, min(cells - 1, (x - lo) * cells // (hi - lo + 1))) for x in (start, end))
        for k in range(m + 1):
            a, b = (s + (1 << k) - 1) >> k, ((e + 1) >> k) - 1
            if a > b:
                continue
            if a % 2 or k == m:
                yield k, a, a == s >> k
            if b % 2 == 0 and k < m:
                yield k, b, b == s >> k


def register(spark: SparkSession) -> None:
    spark.udtf.register("hierarchy_cells", HierarchyCells)
    define = lambda name, args, kind, body: spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    define("overlaps", "a_start BIGINT, a_end BIGINT, b_start BIGINT, b_end BIGINT", "BOOLEAN", "a_start <= b_end AND b_start <= a_end")
    define("holds_all", "psi ARRAY<STRING>, wanted ARRAY<STRING>", "BOOLEAN", "size(array_except(wanted, psi)) = 0")
    for name, text, kind in (("slices_of", tuning.SLICES, "BIGINT"), ("relaxation_of", tuning.RELAXATION, "DOUBLE"), ("levels_of", tuning.LEVELS, "BIGINT")):
        define(name, "n BIGINT, alpha DOUBLE, beta DOUBLE", kind, text.format(n="n", a="alpha", b="beta"))


def expose(spark: SparkSession, index: Index, prefix: str = "index") -> None:
    """Views {prefix}_entries and {prefix}_dictionary, and {prefix}_stats where the layout has statistics."""
    index.entries.createOrReplaceTempView(f"{prefix}_entries")
    index.dictionary.createOrReplaceTempView(f"{prefix}_dictionary")
    if index.stats is not None:
        index.stats.createOrReplaceTempView(f"{prefix}_stats")


def search_sql(prefix: str = "index", queries: str = "queries") -> str:
    """SQL of (qid, oid) over the exposed plain or sharded layout and a view of queries (qid, q_start, q_end, psi)."""
    return f"""WITH z AS (SELECT qid, q_start, q_end, size(array_distinct(psi)) AS n_el, explode(array_distinct(psi)) AS element FROM {queries})
SELECT qid, oid FROM z JOIN {prefix}_dictionary d ON d.element = z.element JOIN {prefix}_entries p ON p.eid = d.eid
WHERE overlaps(p.t_start, p.t_end, z.q_start, z.q_end) GROUP BY qid, oid, n_el HAVING count(*) = n_el"""
