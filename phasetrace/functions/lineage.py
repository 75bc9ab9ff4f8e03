"""Cutting lineage through tables in the cluster's shared folder."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_written: dict[str, list[str]] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names for checkpoints. Where it names none, a new temporary one if all runs in one process (tests);
    executors elsewhere wouldn't see such a folder, so then this is an error."""
    context = spark.sparkContext
    folder = context._jsc.sc().getCheckpointDir()
    if folder.isDefined():
        return folder.get()
    named = context.getConf().get("spark.checkpoint.dir", None)
    if not named and not re.fullmatch(r"local(\[[^\]]*\])?", context.master):
        raise RuntimeError("spark.checkpoint.dir names no folder that executors share")
    context.setCheckpointDir(named or tempfile.mkdtemp(prefix="phasetrace-"))
    return context._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame, compression: str = "snappy") -> DataFrame:
    """Writes a table that several steps read, and reads it again: later plans begin there, and what a lost executor had is not
    computed anew. For tables that are small against the events or texts: signatures, phases, leads, digests, links."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/cut-{uuid.uuid4().hex}"
    df.write.option("compression", compression).parquet(path)
    _written.setdefault(spark.sparkContext.applicationId, []).append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_at = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def discard(table: DataFrame) -> None:
    """Deletes a table that `cut` wrote, once nothing that is still to run reads it."""
    path = getattr(table, "written_at", None)
    spark = table.sparkSession
    mine = _written.get(spark.sparkContext.applicationId, [])
    if path in mine:
        mine.remove(path)
        _delete(spark, path)


def clear(spark: SparkSession) -> int:
    """Deletes every table that `cut` wrote in this application, after its results were saved; says how many there were."""
    paths = _written.pop(spark.sparkContext.applicationId, [])
    for path in paths:
        _delete(spark, path)
    return len(paths)
