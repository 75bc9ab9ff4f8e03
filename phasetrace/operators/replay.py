"""Replaying traces: times, and end-points seen from each rank."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import endpoint, ranklist


def app_time(trace: DataFrame) -> DataFrame:
    """One row: total and longest time of the application's ranks."""
    return _totals(trace.groupBy("rank").agg(F.sum("dt").alias("t"), F.count(F.lit(1)).alias("n")).withColumn("times", F.lit(1)))


def _totals(per: DataFrame) -> DataFrame:
    return per.agg(
        F.sum(F.col("t") * F.col("times")).cast("long").alias("total"), F.max("t").cast("long").alias("longest"), F.sum(F.col("n") * F.col("times")).cast("long").alias("events")
    )


def lead_time(lead_events: DataFrame, sizes: DataFrame) -> DataFrame:
    """One row: times when every member of a cluster replays its lead's events. lead_events: a trace with epoch, of leads alone; sizes: (epoch,
    lead, size). A lead's sum times its cluster's size, so members are never spelled out."""
    per = lead_events.groupBy("epoch", F.col("rank").alias("lead")).agg(F.sum("dt").alias("t"), F.count(F.lit(1)).alias("n"))
    joined = per.join(sizes.select("epoch", "lead", "size"), ["epoch", "lead"])
    per_epoch = joined.groupBy("epoch").agg(F.sum(F.col("t") * F.col("size")).alias("total"), F.max("t").alias("longest"), F.sum(F.col("n") * F.col("size")).alias("events"))
    return per_epoch.agg(F.coalesce(F.sum("total"), F.lit(0)).cast("long").alias("total"), F.coalesce(F.sum("longest"), F.lit(0)).cast("long").alias("longest"), F.coalesce(F.sum("events"), F.lit(0)).cast("long").alias("events"))


def _runs_of(online: DataFrame) -> DataFrame:
    """Events of an online trace with what one rank spends on each and how often it runs: means of the histograms times counts."""
    sums = lambda field: F.aggregate("hist", F.lit(0).cast("long"), lambda a, b: a + b[field])
    mean = sums("total").cast("double") / sums("n")
    runs = F.col("mult") * F.col("times")
    return online.filter("site is not null").select("ranks", "n_ranks", runs.alias("runs"), (runs * mean).alias("t"))


def online_time(online: DataFrame) -> DataFrame:
    """One row (total, events): a replay of an online trace, from this table alone. Every rank of a row's rank list runs it."""
    rows = _runs_of(online)
    return rows.agg(
        F.coalesce(F.round(F.sum(F.col("t") * F.col("n_ranks"))), F.lit(0.0)).cast("long").alias("total"), F.coalesce(F.sum(F.col("runs") * F.col("n_ranks")), F.lit(0)).cast("long").alias("events")
    )


def online_by_rank(online: DataFrame) -> DataFrame:
    """(rank, t, events) of that replay; its longest time is that of the run. Rows of one rank list are summed before ranks are spelled out."""
    lists = _runs_of(online).groupBy("ranks").agg(F.sum("t").alias("t"), F.sum("runs").alias("runs"))
    return lists.select(F.explode(ranklist.spelled(F.col("ranks"))).alias("rank"), "t", "runs").groupBy("rank").agg(F.round(F.sum("t"), 3).alias("t"), F.sum("runs").cast("long").alias("events"))


def histogram_time(histogram: DataFrame) -> DataFrame:
    """One row: the time that replaying bin means gives, from (…, n, total); means are rounded to 6 digits as a replayer stores them."""
    mean = F.round(F.col("total").cast("double") / F.col("n"), 6)
    return histogram.agg(F.round(F.sum(mean * F.col("n")), 3).alias("total"))


def transpose(lead_events: DataFrame, member_rows: DataFrame, ranks: int) -> DataFrame:
    """(rank, marker, seq, site, peer): lead events as each member replays them, end-points shifted to its own rank. Spells out every member;
    for when peers are asked for."""
    relative = endpoint.to_relative(F.col("src"), F.col("dst"), ranks)
    rows = lead_events.select("epoch", F.col("rank").alias("lead"), "marker", "seq", "site", relative.alias("relative"))
    joined = rows.join(member_rows.select("epoch", "lead", "rank"), ["epoch", "lead"])
    return joined.select("rank", "marker", "seq", "site", endpoint.to_absolute(F.col("rank"), F.col("relative"), ranks).alias("peer"))
