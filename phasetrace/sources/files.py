"""Sinks and interchange files of traces and runs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.engine import Run

TRACE_SCHEMA = "rank long, marker long, seq long, op string, site long, src long, dst long, dt long"


def write_run(run: Run, path: str, mode: str = "overwrite") -> None:
    """Online trace by segment, clusters by epoch, signatures and phases, as Parquet under one folder."""
    run.online.write.mode(mode).partitionBy("segment").parquet(f"{path}/online")
    run.members.write.mode(mode).partitionBy("epoch").parquet(f"{path}/clusters")
    run.signatures.write.mode(mode).parquet(f"{path}/signatures")
    run.phases.write.mode(mode).parquet(f"{path}/phases")


def read_online(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/online")


def write_trace(trace: DataFrame, path: str, form: str = "parquet", mode: str = "overwrite") -> None:
    """A trace as parquet (by marker, sorted by rank, so that leads are found by skipping; a large interval is several files), csv or json."""
    if form == "parquet":
        trace.repartitionByRange("marker", "rank").sortWithinPartitions("marker", "rank", "seq").write.mode(mode).partitionBy("marker").parquet(path)
    else:
        writer = trace.write.mode(mode).format(form)
        (writer.option("header", True) if form == "csv" else writer).save(path)


def read_trace(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """The schema is given, never inferred."""
    reader = spark.read.schema(TRACE_SCHEMA).format(form)
    return (reader.option("header", True) if form == "csv" else reader).load(path).select(*[F.col(c.split(" ")[0]) for c in TRACE_SCHEMA.split(", ")])
