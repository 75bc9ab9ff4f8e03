"""The online method on a stream: intervals are event-time windows, and the watermark is the marker's barrier."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.digest import site_digest
from ..operators import vote
from ..operators.phase import COLUMNS

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, file: str = "events.parquet", retries: str | None = None) -> DataFrame:
    """The events table as a stream, with ts as a timestamp so that it can carry a watermark. retries: a delay within which an event
    that is sent again is dropped."""
    events = spark.readStream.schema(EVENTS).option("pathGlobFilter", file).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))
    return events.withWatermark("ts", retries).dropDuplicatesWithinWatermark(["event_id"]) if retries else events


def late_events(query: StreamingQuery) -> int:
    """Rows that a query left out because their window was closed, as its stateful operators count them."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in (p.get("stateOperators") or []))


def window_signatures(events: DataFrame, width: str = "5 days", start: str = "3 days", delay: str = "1 hour", slide: str | None = None, streaming: bool = True) -> DataFrame:
    """(rank, marker, path_sig, n): unordered path signatures of windows; marker is the window's start in days. In a stream a row leaves once the watermark
    has passed its window."""
    source = events.withWatermark("ts", delay) if streaming else events
    span = F.window("ts", width, slide or width, start)
    sites = source.groupBy(span.alias("w"), F.col("user_id").alias("rank")).agg(F.collect_set(site_digest(F.col("event_type"))).alias("sites"), F.count(F.lit(1)).alias("n"))
    xor = F.aggregate("sites", F.lit(0).cast("bigint"), lambda a, s: a.bitwiseXOR(s))
    return sites.select("rank", F.floor(F.unix_seconds(F.col("w.start")) / 86400).alias("marker"), xor.alias("path_sig"), "n")


PHASES = "marker long, state string, action string, epoch long, run_len long, stale boolean"


class PhaseStep:
    """Advances the phases by closed markers, one micro-batch at a time. What it keeps is what the method keeps, under `folder`: the last
    signature of every rank, and the machine's rows, one for each marker. Each batch writes both anew under its own number and reads
    those of the batch before, so a batch that comes again writes the same again, and another process goes on where one stopped."""

    def __init__(self, folder: str):
        self.folder = folder

    def _at(self, kind: str, batch_id: int) -> str:
        return f"{self.folder}/{kind}/batch-{batch_id}"

    def _files(self, spark: SparkSession, path: str):
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        return where, where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def _batches(self, spark: SparkSession) -> list[int]:
        """Batches whose machine rows are whole."""
        where, files = self._files(spark, f"{self.folder}/phases/batch-*/_SUCCESS")
        return sorted(int(f.getPath().getParent().getName().split("-")[1]) for f in files.globStatus(where) or [])

    def _rows(self, spark: SparkSession, batch_id: int | None) -> list[tuple]:
        return [] if batch_id is None else sorted(tuple(r) for r in spark.read.schema(PHASES).parquet(self._at("phases", batch_id)).collect())

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        batch = batch.persist()
        markers = [r["marker"] for r in batch.select("marker").distinct().orderBy("marker").collect()]
        earlier = [b for b in self._batches(spark) if b < batch_id]
        before = max(earlier, default=None)
        out = self._rows(spark, before)
        last = spark.read.parquet(self._at("last", before)) if out else None
        rows = batch.select("rank", "marker", "path_sig")
        if last is not None:
            rows = rows.unionByName(last.select("rank", F.lit(out[-1][0]).cast("long").alias("marker"), "path_sig"))
        changed = {r["marker"]: r["n_changed"] for r in vote.count(rows).select("marker", "n_changed").collect()} if markers else {}
        for marker in markers:
            out.append(self._advance(out, marker, changed[marker] if out else None))
        if markers:
            last = batch.filter(F.col("marker") == markers[-1]).select("rank", "path_sig")
        if last is not None:
            last.write.mode("overwrite").parquet(self._at("last", batch_id))
        spark.createDataFrame(out, PHASES).coalesce(1).write.mode("overwrite").parquet(self._at("phases", batch_id))
        for old in earlier[:-1]:  # the one before stays, for a batch that comes again
            for kind in ("phases", "last"):
                where, files = self._files(spark, self._at(kind, old))
                files.delete(where, True)
        batch.unpersist()

    @staticmethod
    def _advance(out: list[tuple], marker: int, changed: int | None) -> tuple:
        _, state, _, epoch, run, _ = out[-1] if out else (None, None, None, 0, 0, False)
        if changed is None or changed > 0:
            return (marker, "AT", "flush" if state == "L" else "trace", epoch, 0, False)
        return (marker, "C", "cluster", epoch + 1, 1, False) if run == 0 else (marker, "L", "silent", epoch, run + 1, False)

    def phases(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self._rows(spark, max(self._batches(spark), default=None)), PHASES).select(*COLUMNS)


def online_query(events: DataFrame, folder: str, checkpoint: str, step: PhaseStep | None = None, also: Callable[[DataFrame, int], None] | None = None, **windows) -> tuple[StreamingQuery, PhaseStep]:
    """Starts the online method over a stream: each micro-batch hands its closed markers to the phase step."""
    step = step or PhaseStep(folder)

    def each(batch: DataFrame, batch_id: int) -> None:
        step(batch, batch_id)
        if also:
            also(batch, batch_id)

    query = window_signatures(events, **windows).writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    return query, step


def last_changes(signatures: DataFrame) -> DataFrame:
    """(rank, marker, changed) on a stream of signatures: state is each rank's last signature, nothing else."""
    schema = "rank long, marker long, changed int"

    def run(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(parts)).sort_values("marker")
        out = []
        for marker, sig in zip(rows["marker"], rows["path_sig"]):
            out.append((key[0], int(marker), int(last is None or last != int(sig))))
            last = int(sig)
        state.update((last,))
        yield pd.DataFrame(out, columns=["rank", "marker", "changed"])

    return signatures.groupBy("rank").applyInPandasWithState(run, schema, "path_sig long", "append", "NoTimeout")
