"""The whole online method on a stream: clustering, lead-only tracing and merging as each marker closes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.digest import site_digest
from ..functions.lineage import cut, discard
from ..operators import endpoint, merge, rsd
from ..operators.engine import Options
from ..operators.signature import exact_mean
from .online import PhaseStep


def window_sites(events: DataFrame, width: str, start: str = "0 days", delay: str = "1 hour", streaming: bool = True) -> DataFrame:
    """(rank, marker, op, site, n, src, dst, low, high, total): what each rank did in a window, a row for each of its sites. events: (ts, rank, op,
    src, dst). The state that a stream keeps is these rows, merged before the exchange; src and dst are sums of relative
    end-points. total is the time from a site's first event to its last, which the gaps between them add up to."""
    source = events.withWatermark("ts", delay) if streaming else events
    peer, micros = endpoint.relative(F.col("rank"), F.col("dst")), F.unix_micros("ts")
    sites = source.groupBy(F.window("ts", width, width, start).alias("w"), "rank", "op").agg(
        F.count(F.lit(1)).alias("n"), F.sum(endpoint.relative(F.col("rank"), F.col("src")).cast("decimal(18,0)")).alias("src"), F.sum(peer.cast("decimal(18,0)")).alias("dst"),
        F.min(peer).alias("low"), F.max(peer).alias("high"), (F.max(micros) - F.min(micros)).alias("total"),
    )
    marker = F.floor(F.unix_seconds(F.col("w.start")) / 86400).alias("marker")
    return sites.select("rank", marker, "op", site_digest(F.col("op")).alias("site"), "n", "src", "dst", "low", "high", "total")


def signatures_of(sites: DataFrame) -> DataFrame:
    """(rank, marker, path_sig, src_sig, dst_sig) of intervals given as their sites, in no order."""
    mean = lambda c: exact_mean(F.sum(c), F.sum("n")).alias(f"{c}_sig")
    return sites.groupBy("rank", "marker").agg(F.bit_xor("site").alias("path_sig"), mean("src"), mean("dst"))


def _long(value: int) -> Column:
    return F.lit(value).cast("long")


class LeadStep:
    """Goes on from closed markers to leads and the online trace, one micro-batch at a time. Under `folder` it keeps the phases and last
    signatures, the clusters of the current epoch, the intervals that no segment has taken yet (of leads alone in a lead phase),
    and each merged segment. As in PhaseStep a batch reads what the batch before wrote and writes under its own number; a segment has
    the name of the marker that closed it. So a batch that comes again changes nothing."""

    def __init__(self, folder: str, options: Options = Options(order="none", end_call=False)):
        fixed = {"order": "none", "policy": "narrative", "electorate": "all", "cluster_key": "interval", "stride": 1, "over": "compressed", "mean": "exact", "guard": False, "end_call": False}
        if wrong := [name for name, value in fixed.items() if getattr(options, name) != value]:
            raise ValueError(f"a stream has {', '.join(f'{name}={fixed[name]!r}' for name in wrong)}")
        self.folder, self.options, self.phase = folder, options, PhaseStep(folder)

    def _before(self, spark: SparkSession, kind: str, batch_id: int | None = None) -> list[int]:
        """Batches before this one whose rows of this kind are whole."""
        where, files = self.phase._files(spark, f"{self.folder}/{kind}/batch-*/_SUCCESS")
        numbers = sorted(int(f.getPath().getParent().getName().split("-")[1]) for f in files.globStatus(where) or [])
        return [n for n in numbers if batch_id is None or n < batch_id]

    def _latest(self, spark: SparkSession, kind: str, batch_id: int | None = None) -> DataFrame | None:
        numbers = self._before(spark, kind, batch_id)
        return spark.read.parquet(f"{self.folder}/{kind}/batch-{numbers[-1]}") if numbers else None

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        sites = cut(batch)
        signatures = cut(signatures_of(sites))
        self.phase(signatures.select("rank", "marker", "path_sig"), batch_id)
        closed = {r["marker"] for r in sites.select("marker").distinct().collect()}
        held, members = self._latest(spark, "held", batch_id), self._latest(spark, "members", batch_id)
        old = {kind: self._before(spark, kind, batch_id)[:-1] for kind in ("held", "members")}
        clusters, begun, action = None, None, None
        for marker, _, action, epoch, *_ in self.phase._rows(spark, batch_id):
            if marker not in closed:
                continue
            begun = marker if begun is None else begun
            if action == "cluster":
                keyed = signatures.filter(F.col("marker") == marker).withColumn("epoch", _long(epoch))
                members = clusters = cut(self.options.clusters(keyed)[1])
            if action in ("cluster", "flush"):
                rows = self._led(self._taken(held, sites, begun, marker), members)
                self._merged(rows, members, marker, epoch).write.mode("overwrite").parquet(f"{self.folder}/segments/segment-{marker}")
                held, begun = sites.limit(0), None
        if closed:
            rows = held if begun is None else self._taken(held, sites, begun, max(closed))
            (self._led(rows, members) if action == "silent" else rows).write.mode("overwrite").parquet(f"{self.folder}/held/batch-{batch_id}")
            if clusters is not None:
                clusters.write.mode("overwrite").parquet(f"{self.folder}/members/batch-{batch_id}")
            for kind, numbers in old.items():  # the one before stays, for a batch that comes again
                for n in numbers:
                    where, files = self.phase._files(spark, f"{self.folder}/{kind}/batch-{n}")
                    files.delete(where, True)
        discard(sites)
        discard(signatures)

    @staticmethod
    def _taken(held: DataFrame | None, sites: DataFrame, first: int, last: int) -> DataFrame:
        """What was held before, with the intervals from one marker to another."""
        now = sites.filter(F.col("marker").between(first, last))
        return now if held is None else held.unionByName(now)

    @staticmethod
    def _led(rows: DataFrame, members: DataFrame) -> DataFrame:
        return rows.join(members.select(F.col("lead").alias("rank")).distinct(), "rank", "left_semi").select(rows.columns)

    def _merged(self, rows: DataFrame, members: DataFrame, segment: int, epoch: int) -> DataFrame:
        """The leads' intervals of one segment, folded and merged: rows of an online trace."""
        rows = cut(rows.withColumn("segment", _long(segment)).withColumn("epoch", _long(epoch)))
        counts = rows.groupBy("segment", "epoch", "rank", "site").agg(F.sum("n").alias("reps"))
        pos = F.row_number().over(Window.partitionBy("segment", "epoch", "rank").orderBy("site")).cast("long")
        folded = cut(counts.select("segment", "epoch", "rank", pos.alias("pos"), F.lit(0).alias("depth"), "reps", F.col("reps").alias("mult"), "site"))
        # an interval's events of a site share the bin of their mean gap
        gap = F.floor(F.col("total") / F.greatest(F.col("n") - 1, F.lit(1))).cast("long")
        stats = rows.groupBy("segment", "rank", "site", rsd.log_bin(gap).alias("bin")).agg(
            F.sum("n").alias("n"), F.sum("total").alias("total"), F.min("op").alias("op"), F.min("low").alias("low"), F.max("high").alias("high")
        )
        return merge.measured_trace(folded, members, stats, self.options.radix, fold=False)

    def phases(self, spark: SparkSession) -> DataFrame:
        return self.phase.phases(spark)

    def members(self, spark: SparkSession) -> DataFrame | None:
        """(epoch, rank, lead) of the current epoch; None before the first clustering."""
        return self._latest(spark, "members")

    def online(self, spark: SparkSession, finish: bool = False) -> DataFrame | None:
        """The online trace so far; None before the first clustering. finish: with what is still held, as the current leads have it."""
        members = self.members(spark)
        if members is None:
            return None
        segments = spark.read.parquet(f"{self.folder}/segments/segment-*")
        if finish and not (held := self._led(self._latest(spark, "held"), members)).isEmpty():
            marker, epoch = self.phases(spark).agg(F.max("marker") + 1, F.max("epoch")).first()
            segments = segments.unionByName(self._merged(held, members, marker, epoch))
        return merge.grown(cut(segments), self.options.fold)


def lead_query(sites: DataFrame, folder: str, checkpoint: str, options: Options | None = None) -> tuple[StreamingQuery, LeadStep]:
    """Starts the method over a stream of `window_sites`."""
    step = LeadStep(folder, options) if options else LeadStep(folder)
    query = sites.writeStream.foreachBatch(step.__call__).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    return query, step
