"""Markers: what closes an interval."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def by_time(events: DataFrame, time: str, unit: str) -> DataFrame:
    """Adds marker: the number of the calendar unit (year, quarter, month, day) that an event falls in."""
    units = {
        "year": F.year(time), "quarter": F.year(time) * 4 + F.quarter(time), "month": F.year(time) * 12 + F.month(time),
        "day": F.datediff(F.col(time).cast("date"), F.lit("1970-01-01").cast("date")),
    }
    return events.withColumn("marker", units[unit].cast("long"))


def by_iteration(events: DataFrame, iteration: str, first: int = 0) -> DataFrame:
    return events.withColumn("marker", F.col(iteration).cast("long") - first + 1)


def by_barrier(events: DataFrame, barrier: Column, order: list[str]) -> DataFrame:
    """Adds marker from each rank's own barrier events: a barrier is the last event of its interval."""
    before = Window.partitionBy("rank").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return events.withColumn("marker", (F.coalesce(F.sum(barrier.cast("int")).over(before), F.lit(0)) + 1).cast("long"))


def stride(trace: DataFrame, every: int, first: int = 1, last: int | None = None) -> DataFrame:
    """Acts on each `every`-th marker only: intervals are joined in groups of so many. With `last`, the number of the last marker,
    a trailing group that never reaches its marker is dropped."""
    out = trace
    if last is not None:
        out = out.filter(F.col("marker") < first + (last - first + 1) // every * every)
    return out.withColumn("marker", (F.floor((F.col("marker") - first) / every) + 1).cast("long"))


def renumber(trace: DataFrame) -> DataFrame:
    """Numbers events anew after intervals were joined."""
    w = Window.partitionBy("rank", "marker").orderBy("old_marker", "seq")
    return trace.withColumn("seq", F.row_number().over(w).cast("long")).drop("old_marker")


def suggest(candidates: dict[str, DataFrame]) -> DataFrame:
    """Ranks markers by the share of lead intervals that their phases give; candidates: phases by name."""
    parts = [p.select(F.lit(name).alias("candidate"), "state") for name, p in candidates.items()]
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    return every.groupBy("candidate").agg((F.count_if(F.col("state") == "L") / F.count(F.lit(1))).alias("lead_share")).orderBy(F.desc("lead_share"), "candidate")
