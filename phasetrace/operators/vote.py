"""The vote: how many ranks saw something else than in their interval before."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def grid(signatures: DataFrame) -> DataFrame:
    """Every rank at every marker; path_sig is null where a rank had no event. The side of markers is one row for each interval
    of the run, so its copies are bounded by that."""
    ranks, markers = signatures.select("rank").distinct(), signatures.select("marker").distinct()
    return ranks.crossJoin(markers).join(signatures.select("rank", "marker", "path_sig"), ["rank", "marker"], "left")


def changed(signatures: DataFrame, full: DataFrame | None = None) -> DataFrame:
    """(rank, marker, path_sig, changed): 1 if the signature isn't the rank's one before. No signature before, and an interval without
    events next to one with some, count as a change."""
    w = Window.partitionBy("rank").orderBy("marker")
    rows = full if full is not None else grid(signatures)
    first = F.row_number().over(w) == 1
    same = F.col("path_sig").eqNullSafe(F.lag("path_sig").over(w)) & ~first
    return rows.select("rank", "marker", "path_sig", F.when(same, 0).otherwise(1).alias("changed"))


def tally(changes: DataFrame) -> DataFrame:
    """(marker, n_ranks, n_changed, n_absent, n_paths): one row for each marker, combined before the exchange."""
    return changes.groupBy("marker").agg(
        F.count(F.lit(1)).alias("n_ranks"), F.sum("changed").cast("long").alias("n_changed"),
        F.count_if(F.col("path_sig").isNull()).alias("n_absent"), F.count_distinct("path_sig").alias("n_paths"),
    )


def count(signatures: DataFrame) -> DataFrame:
    """What tally(changed(signatures)) gives, without a row for every rank and marker: an interval without events is the gap between a rank's
    rows, so a rank votes for its own rows, and once more where a gap begins. One exchange of the signatures on rank, and the number of
    each marker, a row for each interval of the run.
    """
    marks = signatures.select("marker").distinct().withColumn("i", F.row_number().over(Window.orderBy("marker")).cast("long"))
    marks = marks.withColumn("last", F.max("i").over(Window.partitionBy()))
    w = Window.partitionBy("rank").orderBy("i")
    rows = signatures.select("rank", "marker", "path_sig").join(marks, "marker")
    near = F.coalesce(F.lag("i").over(w) == F.col("i") - 1, F.lit(False)) & F.col("path_sig").eqNullSafe(F.lag("path_sig").over(w))
    gap = F.coalesce(F.lead("i").over(w), F.col("last") + 1) > F.col("i") + 1
    own = F.when(near, 0).otherwise(1)
    rows = rows.select("rank", "i", "path_sig", own.alias("own"), (gap & (F.col("i") < F.col("last"))).alias("gap"))
    seen = rows.groupBy("i").agg(F.sum("own").alias("own"), F.count(F.lit(1)).alias("present"), F.count_if("gap").alias("gaps"), F.count_distinct("path_sig").alias("n_paths"))
    ranks = signatures.agg(F.count_distinct("rank").alias("n_ranks"))
    order = Window.orderBy("i")
    out = marks.select("marker", "i").join(seen, "i").crossJoin(F.broadcast(ranks))  # one row beside the markers
    absent = F.col("n_ranks") - F.col("present")
    changed = F.when(F.col("i") == 1, F.col("n_ranks")).otherwise(F.col("own") + F.coalesce(F.lag("gaps").over(order), F.lit(0)))
    return out.select("marker", "n_ranks", changed.cast("long").alias("n_changed"), absent.alias("n_absent"), "n_paths")
