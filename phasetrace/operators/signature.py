"""Signatures of intervals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.digest import WIDTH, site_digest, weighted
from .endpoint import relative

KEY = ["rank", "marker"]


def _sites(trace: DataFrame, order: str) -> DataFrame:
    """The distinct sites of each interval: combined before the exchange, so loops cost nothing after it. Their first event only matters where
    the order is that of arrival; without it the numbering of events, a sort of all of them, isn't even planned."""
    first = [F.min("seq").alias("seq")] if order == "mod10" else []
    return trace.groupBy(*KEY, "site").agg(F.count(F.lit(1)).alias("n"), *first)


def _valued(sites: DataFrame, order: str, width: int) -> tuple[DataFrame, Column]:
    """What each site adds to the digest: itself, times the weight of its number in the order."""
    if order == "none":
        return sites, F.col("site")
    by = F.col("seq") if order == "mod10" else F.col("site")
    numbered = sites.withColumn("at", F.row_number().over(Window.partitionBy(*KEY).orderBy(by)).cast("long"))
    return numbered, weighted(F.col("site"), F.col("at"), width)


def path_signature(trace: DataFrame, over: str = "compressed", order: str = "mod10", guard: bool = False, width: int = WIDTH) -> DataFrame:
    """(rank, marker, path_sig): exclusive or over an interval's sites.

    over: 'compressed' takes each site once, 'raw' every event. order: 'mod10' weights sites by their number in order of
    arrival, 'canonical' by their number in order of digests, 'none' doesn't weight. guard adds n_events and site_sum, by
    which sites that cancel each other still show.
    """
    sites = trace.select(*KEY, "site", *(["seq"] if order == "mod10" else []), F.lit(1).cast("long").alias("n")) if over == "raw" else _sites(trace, order)
    sites, value = _valued(sites, order, width)
    aggs = [F.bit_xor(value).alias("path_sig")]
    if guard:
        aggs += [F.sum("n").alias("n_events"), F.pmod(F.sum((F.col("site") % 1_000_003) * F.col("n")), F.lit(1_000_003)).alias("site_sum")]
    return sites.groupBy(*KEY).agg(*aggs)


def endpoint_signatures(trace: DataFrame, mean: str = "exact", endpoints: str = "relative") -> DataFrame:
    """(rank, marker, src_sig, dst_sig): means of an interval's end-points, as offsets from the own rank, so that ranks which do the same
    have the same; endpoints='absolute' takes them as they are.

    'exact' sums whole numbers, so the order of tasks doesn't matter; 'split' adds quotients and remainders by the count apart,
    which no sum can overflow; 'running' folds event by event in order, as one process would.
    """
    trace = trace.withColumn("src", _endpoint("src", endpoints)).withColumn("dst", _endpoint("dst", endpoints))
    if mean == "running":
        def fold(name: str) -> Column:
            items = F.transform(F.array_sort("events"), lambda e: e[name].cast("double"))
            zero = F.struct(F.lit(0.0).alias("m"), F.lit(0.0).alias("i"))
            return F.aggregate(items, zero, lambda a, x: F.struct((a.m + (x - a.m) / (a.i + 1)).alias("m"), (a.i + 1).alias("i")), lambda a: a.m)

        gathered = trace.groupBy(*KEY).agg(F.collect_list(F.struct("seq", "src", "dst")).alias("events"))
        return gathered.select(*KEY, fold("src").alias("src_sig"), fold("dst").alias("dst_sig"))
    if mean == "split":
        counts = trace.groupBy(*KEY).agg(F.count(F.lit(1)).alias("n"))

        def half(name: str) -> Column:
            whole, rest = F.sum(F.floor(F.col(name) / F.col("n"))), F.sum(F.pmod(F.col(name), F.col("n")))
            return whole.cast("double") + exact_mean(rest, F.first("n"))

        return trace.join(counts, KEY).groupBy(*KEY).agg(half("src").alias("src_sig"), half("dst").alias("dst_sig"))
    n = F.count(F.lit(1))
    return trace.groupBy(*KEY).agg(exact_mean(_total(F.col("src")), n).alias("src_sig"), exact_mean(_total(F.col("dst")), n).alias("dst_sig"))


def _endpoint(name: str, endpoints: str) -> Column:
    return relative(F.col("rank"), F.col(name)) if endpoints == "relative" else F.col(name)


def _total(value: Column) -> Column:
    return F.sum(value.cast("decimal(18,0)"))


def exact_mean(total: Column, n: Column) -> Column:
    """total / n rounded half away from zero to 6 digits, in whole numbers of any task order, as a double."""
    size = F.abs(total).cast("decimal(28,0)") * F.lit(2_000_000).cast("decimal(8,0)") + n.cast("decimal(18,0)")
    whole = F.floor(size / (n.cast("decimal(12,0)") * F.lit(2).cast("decimal(1,0)")))
    return F.when(total < 0, -whole.cast("double")).otherwise(whole.cast("double")) / 1e6


def interval_signatures(
    trace: DataFrame, order: str = "mod10", with_params: bool = False, width: int = WIDTH, over: str = "compressed", mean: str = "exact", guard: bool = False, endpoints: str = "relative",
) -> DataFrame:
    """The triple of each interval with its number of events and of distinct sites.

    What is exchanged are an interval's distinct sites with sums of their end-points, combined before, so an interval of a
    million events is a handful of rows; numbering and digest share one more exchange of these rows. with_params adds
    param_sig, over the distinct calls with their end-points. guard puts the number of events and the sum of sites into the path.
    """
    first = [F.min("seq").alias("seq")] if order == "mod10" else []
    ends = {c: _endpoint(c, endpoints) for c in ("src", "dst")}
    if with_params:  # calls that are alike count once, or an even number of them would cancel
        calls = trace.groupBy(*KEY, "site", ends["src"].alias("src"), ends["dst"].alias("dst")).agg(F.count(F.lit(1)).alias("n"), *first)
        digest = site_digest(F.concat_ws("|", "site", "src", "dst"))
        sites = calls.groupBy(*KEY, "site").agg(F.sum("n").alias("n"), *[F.sum((F.col(c) * F.col("n")).cast("decimal(28,0)")).cast("decimal(28,0)").alias(c) for c in ends], F.bit_xor(digest).alias("p"), *first)
    elif over == "raw":
        sites = trace.select(*KEY, "site", F.lit(1).cast("long").alias("n"), *[e.cast("decimal(18,0)").alias(c) for c, e in ends.items()], *(["seq"] if first else []))
    else:
        sites = trace.groupBy(*KEY, "site").agg(F.count(F.lit(1)).alias("n"), *[_total(e).alias(c) for c, e in ends.items()], *first)
    sites, value = _valued(sites, order, width)
    average = lambda c: exact_mean(F.sum(c), F.sum("n"))
    out = sites.groupBy(*KEY).agg(
        F.sum("n").alias("n_raw"), (F.count_distinct("site") if over == "raw" else F.count(F.lit(1))).alias("n_site"), F.bit_xor(value).alias("path_sig"), average("src").alias("src_sig"), average("dst").alias("dst_sig"),
        *([F.bit_xor("p").alias("param_sig")] if with_params else []),
        *([F.pmod(F.sum((F.col("site") % 1_000_003) * F.col("n")), F.lit(1_000_003)).alias("site_sum")] if guard else []),
    )
    if guard:
        out = out.withColumn("path_sig", site_digest(F.concat_ws("|", "path_sig", "n_raw", "site_sum"))).drop("site_sum")
    if mean != "exact":
        out = out.drop("src_sig", "dst_sig").join(endpoint_signatures(trace, mean, endpoints), KEY)
    return out


def path_count(signatures: DataFrame, approx: bool = False) -> DataFrame:
    count = F.approx_count_distinct("path_sig") if approx else F.count_distinct("path_sig")
    return signatures.groupBy("marker").agg(count.alias("n_paths"))
