"""Contiguous byte-balanced shards from per-partition totals and global prefix sums."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._text import safe_checkpoint

TARGET_BYTES = 8 << 20


def _with_prefix(docs: DataFrame, id_col: str, text_col: str, parts: int | None) -> DataFrame:
    size = F.coalesce(F.octet_length(F.col(text_col).cast("string")), F.lit(0)).cast("long")
    rows = docs.select(F.col(id_col).try_cast("long").alias("doc_id"), size.alias("bytes"))
    ranged = rows.repartitionByRange(parts, "doc_id", "bytes") if parts else rows.repartitionByRange("doc_id", "bytes")
    # Partition bounds are sampled; the written table fixes them, so a lost executor can't change them.
    ranged = safe_checkpoint(ranged.sortWithinPartitions("doc_id", "bytes").withColumn("part", F.spark_partition_id()))
    inside = Window.partitionBy("part").orderBy(F.col("doc_id").asc_nulls_first(), "bytes").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    totals = ranged.groupBy("part").agg(F.sum("bytes").alias("part_bytes"))
    # One row a partition, however large the table: the single-partition window below is over that.
    base = totals.select("part", (F.sum("part_bytes").over(Window.orderBy("part")) - F.col("part_bytes")).alias("base"), F.sum("part_bytes").over(Window.partitionBy()).alias("total"))
    local = ranged.select("doc_id", "bytes", "part", (F.sum("bytes").over(inside) - F.col("bytes")).alias("local"))
    return local.join(F.broadcast(base), "part").select("doc_id", "bytes", (F.col("base") + F.col("local")).alias("start_byte"), "total")


def assign_shards(docs: DataFrame, target_bytes: int = TARGET_BYTES, n_shards: int | None = None, id_col: str = "doc_id", text_col: str = "text", parts: int | None = None) -> DataFrame:
    """(doc_id, bytes, start_byte, shard) for every row, in the order of (doc_id, bytes).

    start_byte is the global prefix sum of UTF-8 sizes.  The total is cut at equal targets into n_shards
    (by default ceil(total / target_bytes)); a document goes to the shard that holds its first byte, so
    shards are contiguous in doc_id and differ from the target by less than one document at either end.

    Only ids and sizes are shuffled, never texts.  Null texts have 0 bytes; null ids sort first; equal
    ids are ordered by size, and rows equal in both are interchangeable; a table without bytes is shard 0;
    an empty table gives an empty result.
    """
    rows = _with_prefix(docs, id_col, text_col, parts)
    count = F.lit(n_shards).cast("long") if n_shards else F.greatest(F.ceil(F.col("total") / F.lit(target_bytes)).cast("long"), F.lit(1).cast("long"))
    # Integer arithmetic on decimals: start * count passes 2**63 long before 100 TB times many shards.
    cut = F.expr("CAST(CAST(start_byte AS DECIMAL(20,0)) * n DIV total AS LONG)")
    shard = F.when(F.col("total") > 0, F.least(cut, F.col("n") - 1)).otherwise(F.lit(0).cast("long"))
    return rows.withColumn("n", count).select("doc_id", "bytes", "start_byte", shard.cast("int").alias("shard"))


def write_shards(docs: DataFrame, path: str, target_bytes: int = TARGET_BYTES, id_col: str = "doc_id") -> None:
    """Writes docs to a folder per shard, sorted by id; all rows of an id, and those without one, go where its first is."""
    shards = assign_shards(docs, target_bytes, id_col=id_col).groupBy(F.col("doc_id").alias("_id")).agg(F.min("shard").alias("shard"))
    placed = docs.drop("shard").join(shards, F.col(id_col).try_cast("long").eqNullSafe(F.col("_id"))).drop("_id")
    placed.repartitionByRange("shard", id_col).sortWithinPartitions("shard", id_col).write.partitionBy("shard").parquet(path)


ORACLE = f"""
WITH s AS (SELECT doc_id, coalesce(strlen(text), 0)::BIGINT AS bytes FROM documents),
p AS (SELECT doc_id, bytes,
             (sum(bytes) OVER (ORDER BY doc_id ASC NULLS FIRST, bytes ROWS UNBOUNDED PRECEDING) - bytes)::BIGINT AS start_byte,
             (sum(bytes) OVER ())::BIGINT AS total FROM s),
c AS (SELECT *, greatest(ceil(total / {TARGET_BYTES}.0)::BIGINT, 1) AS n FROM p)
SELECT doc_id, bytes, start_byte,
       CASE WHEN total > 0 THEN least((start_byte::HUGEINT * n // total)::BIGINT, n - 1) ELSE 0 END::INTEGER AS shard
FROM c
"""
