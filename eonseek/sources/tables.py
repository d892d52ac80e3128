"""Declared schemas, readers, index tables and sinks."""

from __future__ import annotations

import json
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StringType, StructField, StructType

OBJECTS = StructType([StructField("oid", LongType()), StructField("t_start", LongType()), StructField("t_end", LongType()), StructField("psi", ArrayType(StringType(), False))])
QUERIES = StructType([StructField("qid", LongType()), StructField("q_start", LongType()), StructField("q_end", LongType()), StructField("psi", ArrayType(StringType(), False))])


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str, schema: StructType | str) -> DataFrame:
    """CSV, JSON, ORC, text or Parquet under a declared schema; a file never decides its own types."""
    reader = spark.read.schema(schema).format(fmt)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)


def validate_objects(objects: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(sound objects, rejected ones): lifespans must be known and not reversed; descriptions become sets."""
    ok = F.col("oid").isNotNull() & F.col("t_start").isNotNull() & F.col("t_end").isNotNull() & (F.col("t_start") <= F.col("t_end"))
    psi = F.array_distinct(F.filter(F.coalesce(F.col("psi"), F.array().cast("array<string>")), lambda e: e.isNotNull()))
    return objects.where(ok).select("oid", "t_start", "t_end", psi.alias("psi")), objects.where(~F.coalesce(ok, F.lit(False)))


def write_index(df: DataFrame, path: str, sort: list[str], partition: list[str] | None = None, ranges: int | None = None) -> None:
    """A clustered table: range-partitioned and sorted, so row groups' minima and maxima prune lists."""
    spread = df.repartitionByRange(ranges, *sort) if ranges else df.repartitionByRange(*sort)
    writer = spread.sortWithinPartitions(*(partition or []), *sort).write.mode("overwrite").option(f"parquet.bloom.filter.enabled#{sort[0]}", "true")
    (writer.partitionBy(*partition) if partition else writer).parquet(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, by: list[str], sort: list[str]) -> None:
    """A bucketed table whose joins on `by` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *by).sortBy(*sort).saveAsTable(table)


def write_configurations(spark: SparkSession, documents: list[dict], path: str) -> None:
    spark.createDataFrame([(i, json.dumps(d, sort_keys=True)) for i, d in enumerate(documents)], "config_id int, doc string").write.mode("overwrite").json(path)


def append_query_log(queries: DataFrame, path: str) -> None:
    """Adds a workload to the log from which representative workloads are drawn."""
    queries.withColumn("logged_at", F.current_timestamp()).write.mode("append").parquet(path)


def seconds(df: DataFrame, repeats: int = 1) -> float:
    """Median wall-clock seconds of running a plan into the sink that keeps nothing."""
    took = []
    for _ in range(repeats):
        at = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - at)
    return sorted(took)[len(took) // 2]
