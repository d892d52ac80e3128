"""Temporal object collections (oid, t_start, t_end, psi) over the given tables, with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import load

_SPLIT = r"[^\p{L}\p{N}]+"


def tokens(column):
    """Distinct lower-case runs of letters and digits."""
    return F.array_distinct(F.filter(F.split(F.lower(column), _SPLIT), lambda e: e != ""))


def doc_versions(spark: SparkSession, folder: str) -> DataFrame:
    """Documents as versions: each lives until the next of its source and language."""
    d = load(spark, folder, "documents")
    last = d.agg(F.max("doc_id").alias("last"))
    follow = F.lead("doc_id").over(Window.partitionBy("source", "lang").orderBy("doc_id"))
    return d.withColumn("_next", follow).crossJoin(F.broadcast(last)).select(F.col("doc_id").alias("oid"), F.col("doc_id").alias("t_start"), F.coalesce("_next", "last").alias("t_end"), tokens(F.col("text")).alias("psi"))


def tagged_docs(spark: SparkSession, folder: str) -> DataFrame:
    """doc_versions with language, source and labels as elements that many objects hold."""
    d = load(spark, folder, "documents").select(F.col("doc_id").alias("oid"), "lang", "source")
    label = load(spark, folder, "labels").select(F.col("doc_id").alias("oid"), "quality", "toxic")
    extra = F.array(
        F.concat(F.lit("lang:"), "lang"), F.concat(F.lit("src:"), "source"), F.concat(F.lit("quality:"), F.col("quality").cast("string")), F.concat(F.lit("toxic:"), F.col("toxic").cast("string"))
    )
    tagged = d.join(label, "oid", "left").select("oid", F.filter(extra, lambda e: e.isNotNull()).alias("extra"))
    return doc_versions(spark, folder).join(tagged, "oid").select("oid", "t_start", "t_end", F.array_distinct(F.concat("psi", "extra")).alias("psi"))


def user_sessions(spark: SparkSession, folder: str, gap_hours: int = 12) -> DataFrame:
    """Runs of a user's events less than the gap apart, numbered by (user, start)."""
    e = load(spark, folder, "events").select("user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("t"), "event_type", "value", F.get_json_object("props", "$.k").alias("k"))
    by_user = Window.partitionBy("user_id").orderBy("t")
    fresh = F.when(F.col("t") - F.lag("t").over(by_user) < gap_hours * 3600, 0).otherwise(1)
    runs = e.withColumn("fresh", fresh).withColumn("run", F.sum("fresh").over(by_user.rangeBetween(Window.unboundedPreceding, 0)))
    psi = F.array_distinct(F.flatten(F.collect_list(F.filter(F.array("event_type", F.concat_ws(":", "event_type", "k"), F.concat(F.lit("v:"), F.floor("value").cast("string"))), lambda x: x.isNotNull()))))
    sessions = runs.groupBy("user_id", "run").agg(F.min("t").alias("t_start"), F.max("t").alias("t_end"), psi.alias("psi"))
    # An id that needs no global order: users are dense in neither table nor time.
    return sessions.select((F.col("user_id") * 100_000 + F.col("run")).alias("oid"), "t_start", "t_end", "psi")


def order_lives(spark: SparkSession, folder: str) -> DataFrame:
    """Orders from the first to the last of their dates, described by parts, brands, types and flags."""
    day = lambda c: F.datediff(F.col(c).cast("date"), F.lit("1970-01-01").cast("date")).cast("long")
    o = load(spark, folder, "orders").select("o_orderkey", day("o_orderdate").alias("od"), "o_orderpriority")
    p = load(spark, folder, "part").select("p_partkey", "p_brand", "p_type")
    li = load(spark, folder, "lineitem").select("l_orderkey", "l_partkey", day("l_shipdate").alias("sd"), "l_returnflag")
    rows = li.join(p, F.col("l_partkey") == F.col("p_partkey")).join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    named = F.array(F.concat(F.lit("p:"), F.col("l_partkey").cast("string")), F.concat(F.lit("b:"), "p_brand"), F.concat(F.lit("t:"), "p_type"), F.concat(F.lit("r:"), "l_returnflag"), F.concat(F.lit("o:"), "o_orderpriority"))
    return rows.groupBy("o_orderkey").agg(F.least(F.min("od"), F.min("sd")).alias("t_start"), F.greatest(F.max("od"), F.max("sd")).alias("t_end"), F.array_distinct(F.flatten(F.collect_list(named))).alias("psi")).withColumnRenamed("o_orderkey", "oid")


def customer_lives(spark: SparkSession, folder: str) -> DataFrame:
    """Customers from first to last order date, described by the parts they bought."""
    day = F.datediff(F.col("o_orderdate").cast("date"), F.lit("1970-01-01").cast("date")).cast("long")
    o = load(spark, folder, "orders").select("o_orderkey", "o_custkey", day.alias("od"))
    li = load(spark, folder, "lineitem").select("l_orderkey", F.col("l_partkey").cast("string").alias("e"))
    return o.join(li, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(F.min("od").alias("t_start"), F.max("od").alias("t_end"), F.collect_set("e").alias("psi")).withColumnRenamed("o_custkey", "oid")


def chats(spark: SparkSession, folder: str) -> DataFrame:
    """Conversations at logical times four apart, so that neighbours overlap."""
    c = load(spark, folder, "conversations").select("conv_id", "turn", F.array_append(tokens(F.col("text")), F.concat(F.lit("role:"), "role")).alias("e"))
    at = F.col("conv_id") * 4 + F.col("turn")
    return c.groupBy("conv_id").agg(F.min(at).cast("long").alias("t_start"), F.max(at).cast("long").alias("t_end"), F.array_distinct(F.flatten(F.collect_list("e"))).alias("psi")).withColumnRenamed("conv_id", "oid")


def page_terms(spark: SparkSession, folder: str) -> DataFrame:
    """Web pages: host, path parts and the tokens left when tags are stripped."""
    p = load(spark, folder, "pages")
    host = F.concat(F.lit("host:"), F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1))
    path = F.transform(F.filter(F.split(F.regexp_extract("url", r"^[a-z]+://[^/?#]+([^?#]*)", 1), "/"), lambda e: e != ""), lambda e: F.concat(F.lit("path:"), e))
    psi = F.array_distinct(F.concat(F.array(host), path, tokens(F.regexp_replace("html", "<[^>]*>", " "))))
    return p.select(F.col("page_id").alias("oid"), F.col("page_id").alias("t_start"), (F.col("page_id") + F.length("html") % 50).alias("t_end"), psi.alias("psi"))


COLLECTIONS: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (doc_versions, user_sessions, order_lives, customer_lives, chats, tagged_docs, page_terms)}

_TOKENS = "list_distinct(list_filter(regexp_split_to_array(lower({c}), '[^\\p{{L}}\\p{{N}}]+'), lambda e: e <> ''))"
_DOCS = f"""SELECT doc_id AS oid, doc_id AS t_start, coalesce(lead(doc_id) OVER (PARTITION BY source, lang ORDER BY doc_id), (SELECT max(doc_id) FROM documents)) AS t_end,
    {_TOKENS.format(c="text")} AS psi FROM documents"""
_DAY = "date_diff('day', DATE '1970-01-01', CAST({c} AS DATE))"

#: A SELECT of (oid, t_start, t_end, psi) for each collection.
SQL: dict[str, str] = {
    "doc_versions": _DOCS,
    "tagged_docs": f"""SELECT d.oid, d.t_start, d.t_end, list_distinct(list_concat(d.psi, list_filter(['lang:' || m.lang, 'src:' || m.source, 'quality:' || l.quality::VARCHAR, 'toxic:' || l.toxic::VARCHAR], lambda e: e IS NOT NULL))) AS psi
    FROM ({_DOCS}) d JOIN documents m ON m.doc_id = d.oid LEFT JOIN labels l ON l.doc_id = d.oid""",
    "user_sessions": """SELECT user_id * 100000 + run AS oid, min(t)::BIGINT AS t_start, max(t)::BIGINT AS t_end,
    list_distinct(list_filter(flatten(list([event_type, event_type || coalesce(':' || k, ''), 'v:' || floor(value)::BIGINT::VARCHAR])), lambda e: e IS NOT NULL)) AS psi
    FROM (SELECT *, (sum(fresh) OVER (PARTITION BY user_id ORDER BY t RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))::BIGINT AS run FROM (
        SELECT user_id, floor(epoch(ts))::BIGINT AS t, event_type, value, json_extract_string(props, '$.k') AS k,
               CASE WHEN floor(epoch(ts))::BIGINT - lag(floor(epoch(ts))::BIGINT) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT) < 43200 THEN 0 ELSE 1 END AS fresh FROM events))
    GROUP BY user_id, run""",
    "order_lives": f"""SELECT o_orderkey AS oid, least(min(od), min(sd)) AS t_start, greatest(max(od), max(sd)) AS t_end,
    list_distinct(flatten(list(['p:' || l_partkey::VARCHAR, 'b:' || p_brand, 't:' || p_type, 'r:' || l_returnflag, 'o:' || o_orderpriority]))) AS psi
    FROM (SELECT *, {_DAY.format(c="o_orderdate")} AS od, {_DAY.format(c="l_shipdate")} AS sd FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey) GROUP BY o_orderkey""",
    "customer_lives": f"""SELECT o_custkey AS oid, min({_DAY.format(c="o_orderdate")}) AS t_start, max({_DAY.format(c="o_orderdate")}) AS t_end, list_distinct(list(l_partkey::VARCHAR)) AS psi
    FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey""",
    "chats": f"""SELECT conv_id AS oid, min(conv_id * 4 + turn)::BIGINT AS t_start, max(conv_id * 4 + turn)::BIGINT AS t_end,
    list_distinct(flatten(list(list_append({_TOKENS.format(c="text")}, 'role:' || role)))) AS psi FROM conversations GROUP BY conv_id""",
    "page_terms": f"""SELECT page_id AS oid, page_id AS t_start, page_id + length(html) % 50 AS t_end,
    list_distinct(list_concat(['host:' || regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)],
        list_transform(list_filter(string_split(regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1), '/'), lambda e: e <> ''), lambda e: 'path:' || e),
        {_TOKENS.format(c="regexp_replace(html, '<[^>]*>', ' ', 'g')")})) AS psi FROM pages""",
}
