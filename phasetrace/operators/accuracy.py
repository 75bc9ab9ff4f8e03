"""Accuracy of clustered traces."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def replay(t: Column, clustered: Column) -> Column:
    """1 - |t - t'| / t; null for t = 0."""
    return F.when(t != 0, F.round(1 - F.abs(t - clustered) / t, 6))


def coverage(trace: DataFrame, kept: DataFrame) -> DataFrame:
    """One row: distinct sites of the application, how many of them the other trace has, and the share."""
    sites, have = trace.select("site").distinct(), kept.select("site").distinct().withColumn("there", F.lit(1))
    out = sites.join(have, "site", "left").agg(F.count(F.lit(1)).alias("sites"), F.count("there").alias("covered"))
    return out.withColumn("coverage", F.round(F.col("covered") / F.col("sites"), 6))


def count_error(trace: DataFrame, kept: DataFrame, sizes: DataFrame) -> DataFrame:
    """(op, true_n, kept_n, error): counts by kind of event against those of lead events times their clusters' sizes."""
    true = trace.groupBy("op").agg(F.count(F.lit(1)).alias("true_n"))
    mine = kept.join(sizes.select("epoch", F.col("lead").alias("rank"), "size"), ["epoch", "rank"]).groupBy("op").agg(F.sum("size").alias("kept_n"))
    both = true.join(mine, "op", "full_outer").select("op", F.coalesce("true_n", F.lit(0)).alias("true_n"), F.coalesce("kept_n", F.lit(0)).alias("kept_n"))
    return both.withColumn("error", F.when(F.col("true_n") != 0, F.round(F.abs(F.col("true_n") - F.col("kept_n")) / F.col("true_n"), 6)))
