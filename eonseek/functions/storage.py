"""Cutting a plan's lineage in the folder that all executors share."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir.  Where none is set, a local session - one process - gets one of its own; on a
    cluster that is an error, as a folder of one machine would be lost with it."""
    sc = spark.sparkContext
    where = sc._jsc.sc().getCheckpointDir()
    if where.isDefined():
        return where.get()
    given = spark.conf.get("spark.checkpoint.dir", None)
    if given is None:
        if sc.master.split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all machines share")
        import tempfile

        given = tempfile.mkdtemp(prefix="eonseek-checkpoint-")
    sc.setCheckpointDir(given)
    return given


def cut(df: DataFrame) -> DataFrame:
    """df computed once and read from the shared folder from then on, whichever executors are lost."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def kept(df: DataFrame) -> DataFrame:
    """df written once in the shared folder, as compressed columns of which each later pass reads those it needs.  For large
    tables, where a checkpoint's plain rows or a cache that spills would take several times the disk."""
    path = f"{shared_folder(df.sparkSession)}/kept-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
