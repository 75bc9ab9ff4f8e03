"""Call parameters: which ones make a pattern irregular."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def spread(params: DataFrame, approx: bool = False) -> DataFrame:
    """(site, key, n_values) from rows (site, key, value): over how many values a parameter varies."""
    count = F.approx_count_distinct("value") if approx else F.count_distinct("value")
    return params.groupBy("site", "key").agg(count.alias("n_values"))


def auto_filter(params: DataFrame, most: int, approx: bool = False) -> DataFrame:
    """Drops parameters with more than `most` values at their call site. The table of those is one row for each site and key,
    which grows with the program, not with the run."""
    varied = spread(params, approx).filter(F.col("n_values") > most).select("site", "key")
    return params.join(varied, ["site", "key"], "left_anti")
