"""Cost and space: modelled counts of operations and bytes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that one event takes in a trace.
EVENT_BYTES = 48


def levels(n: Column, radix: int = 2) -> Column:
    """Rounds of a tree over n members."""
    return F.when(n <= 1, 0).otherwise(F.ceil(F.round(F.log(n.cast("double")) / F.log(F.lit(float(radix))), 9))).cast("long")


def merge_ops(events: Column, members: Column) -> Column:
    """Comparisons of merging `members` traces of `events` each over a binary tree: one quadratic alignment for each member but one."""
    return (events * events * F.greatest(members - 1, F.lit(0))).cast("long")


def merge_depth(events: Column, members: Column) -> Column:
    """Comparisons on the tree's longest path: what the wait for it is made of."""
    return (events * events * levels(members)).cast("long")


def asymptotic(spark: SparkSession, grid: list[tuple[int, int, int, int]] | DataFrame) -> DataFrame:
    """(n, p, k, r, ...) rows of the cost model, for rows (n, p, k, r): signature, vote, clustering, and merging by each method."""
    rows = grid if isinstance(grid, DataFrame) else spark.createDataFrame(grid, "n long, p long, k long, r long")
    log = lambda c: F.log2(F.col(c).cast("double"))
    n, sq = F.col("n"), (F.col("n") * F.col("n")).cast("double")
    return rows.select(
        "n", "p", "k", "r", n.alias("signature"), F.round(log("p"), 6).alias("vote"), F.round(n * log("p"), 6).alias("clustering"), F.pow(F.col("k").cast("double"), 3).cast("long").alias("node"),
        F.round(sq * log("p"), 6).alias("unclustered"), F.round(sq * log("k"), 6).alias("finalize_only"), F.round(F.col("r") * sq * log("k"), 6).alias("online"),
    )


def by_state(phases: DataFrame, paths: DataFrame, ranks: int, k: int) -> DataFrame:
    """(state, markers, signature, vote, clustering, merge): operations by state. paths: (marker, n) with the interval's compressed events.

    Every marker costs a signature and a vote; C adds clustering and a lead merge, a flush and the end a lead merge.
    """
    rows = phases.join(paths, "marker", "left").withColumn("n", F.coalesce("n", F.lit(1)))
    label = F.when(F.col("action") == "flush", "flush").otherwise(F.col("state"))
    log_p, log_k = levels(F.lit(ranks)), levels(F.lit(k))
    merging = F.col("action").isin("cluster", "flush", "final")
    clustering = F.col("action").isin("cluster", "final")
    return rows.groupBy(label.alias("state")).agg(
        F.count(F.lit(1)).alias("markers"), F.sum("n").alias("signature"), F.sum(log_p * 2).alias("vote"),
        F.sum(F.when(clustering, F.col("n") * log_p).otherwise(0)).alias("clustering"), F.sum(F.when(merging, F.col("n") * F.col("n") * log_k).otherwise(0)).alias("merge"),
    )


def space(retained: DataFrame, phases: DataFrame) -> DataFrame:
    """(rank, state, events, bytes): what each rank holds, by the state that the interval's marker found."""
    return retained.join(phases.select("marker", "state"), "marker").groupBy("rank", "state").agg(F.count(F.lit(1)).alias("events"), (F.count(F.lit(1)) * EVENT_BYTES).alias("bytes"))


def repeat_stats(rows: DataFrame, key: list[str], value: str) -> DataFrame:
    """(key, n, mean, deviation_pct): mean over repetitions, and the standard deviation in percent of it."""
    return rows.groupBy(*key).agg(
        F.count(F.lit(1)).alias("n"), F.round(F.avg(value), 6).alias("mean"), F.round(100 * F.stddev_samp(value) / F.avg(value), 6).alias("deviation_pct")
    )


def counted(run, k: int) -> DataFrame:
    """(state, markers, signature, vote, clustering, merge): operations that a run of the engine took, counted on its tables: sites that signatures
    went over, ranks that voted, candidates that met in nodes of the tree, and comparisons of the leads' folded segments."""
    signed = run.signatures.groupBy("marker").agg(F.sum("n_site").alias("signature"), F.count(F.lit(1)).alias("vote"))
    lengths = run.folded.groupBy("segment", "rank").agg(F.count(F.lit(1)).alias("n")).groupBy("segment").agg(F.max("n").alias("n"), F.count(F.lit(1)).alias("members"))
    closing = run.segments.groupBy("segment").agg(F.max("marker").alias("marker"))
    merged = lengths.join(closing, "segment").select("marker", merge_ops(F.col("n"), F.col("members")).alias("merge"))
    met = run.extra["candidates"].select("epoch", (F.col("candidates") * F.least(F.col("candidates"), F.lit(2 * k + 1))).alias("clustering"))
    clustered = run.phases.filter("state in ('C', 'F')").join(met, "epoch").select("marker", "clustering")
    label = F.when(F.col("action") == "flush", "flush").otherwise(F.col("state"))
    rows = run.phases.join(signed, "marker", "left").join(merged, "marker", "left").join(clustered, "marker", "left")
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c)
    return rows.groupBy(label.alias("state")).agg(F.count(F.lit(1)).alias("markers"), *map(total, ("signature", "vote", "clustering", "merge")))


def row_bytes(online: DataFrame) -> DataFrame:
    """One row (rows, bytes): what a table like the online trace takes: its fixed columns, and its rank lists and histograms by their entries."""
    width = F.lit(EVENT_BYTES) + F.size("ranks") * 24 + F.coalesce(F.size("hist"), F.lit(0)) * 24
    return online.agg(F.count(F.lit(1)).alias("rows"), F.coalesce(F.sum(width), F.lit(0)).cast("long").alias("bytes"))


def folded_bytes(folded: DataFrame) -> DataFrame:
    """(segment, rank, rows, bytes): compressed size of what each rank holds, a row of fixed width for each descriptor or event."""
    return folded.groupBy("segment", "rank").agg(F.count(F.lit(1)).alias("rows"), (F.count(F.lit(1)) * EVENT_BYTES).alias("bytes"))
