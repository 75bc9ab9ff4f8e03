"""The phase machine: all tracing (AT), clustering (C), lead (L), final (F)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

COLUMNS = ["marker", "state", "action", "epoch", "run_len", "stale"]


def machine(votes: DataFrame, policy: str = "narrative", end_call: bool = False) -> DataFrame:
    """(marker, state, action, epoch, run_len, stale) from (marker, n_changed).

    narrative: a mismatch gives AT, and a flush if leads were tracing; the first match after it gives C, further ones L.
    listing: two flags decide. A match clusters if re-clustering is armed, else it is a silent lead interval, labelled AT; a
    mismatch ends a lead phase with a flush, labelled L, without arming; only another mismatch arms. stale marks silent
    intervals whose clusters date from before a flush. With end_call the run ends with a final row. One row for each marker of
    a run stands in these tables, so they are handled in one task.
    """
    out = _narrative(votes) if policy == "narrative" else _listing(votes)
    return with_end(out) if end_call else out


def with_end(phases: DataFrame) -> DataFrame:
    """The phases with a last row for the end call, which clusters in any case; a run without markers has none."""
    last = phases.agg((F.max("marker") + 1).alias("marker"), F.max("epoch").alias("epoch")).filter("marker is not null")
    end = last.select("marker", F.lit("F").alias("state"), F.lit("final").alias("action"), (F.col("epoch") + 1).alias("epoch"), F.lit(0).cast("long").alias("run_len"), F.lit(False).alias("stale"))
    return phases.unionByName(end)


def _narrative(votes: DataFrame) -> DataFrame:
    w = Window.orderBy("marker")
    miss = ((F.col("n_changed") > 0) | (F.row_number().over(w) == 1)).cast("int")
    island = votes.select("marker", miss.alias("miss")).withColumn("island", F.sum("miss").over(w))
    placed = island.withColumn("run_len", (F.row_number().over(Window.partitionBy("island").orderBy("marker")) - 1).cast("long"))
    state = F.when(F.col("run_len") == 0, "AT").when(F.col("run_len") == 1, "C").otherwise("L")
    flush = (F.col("state") == "AT") & (F.lag("state").over(w) == "L")
    action = F.when(F.coalesce(flush, F.lit(False)), "flush").when(F.col("state") == "AT", "trace").when(F.col("state") == "C", "cluster").otherwise("silent")
    return placed.withColumn("state", state).select(
        "marker", "state", action.alias("action"), F.sum((F.col("state") == "C").cast("long")).over(w).alias("epoch"), "run_len", F.lit(False).alias("stale")
    )


def _listing(votes: DataFrame) -> DataFrame:
    rows = votes.agg(F.array_sort(F.collect_list(F.struct("marker", "n_changed"))).alias("v"))
    item = "struct<marker: bigint, state: string, action: string, epoch: bigint, run_len: bigint, stale: boolean>"
    start = F.struct(
        F.lit(True).alias("arm"), F.lit(False).alias("lead"), F.lit(False).alias("flushed"), F.lit(True).alias("first"), F.lit(0).cast("long").alias("epoch"), F.lit(0).cast("long").alias("run"),
        F.array().cast(f"array<{item}>").alias("out"),
    )

    def step(a, v):
        match = (v.n_changed == 0) & ~a["first"]
        cluster = match & a.arm
        silent = match & ~a.arm
        flush = ~match & a.lead
        epoch = a.epoch + cluster.cast("long")
        run = F.when(match, a.run + 1).otherwise(F.lit(0).cast("long"))
        row = F.struct(
            v.marker.alias("marker"), F.when(cluster, "C").when(flush, "L").otherwise("AT").alias("state"),
            F.when(cluster, "cluster").when(silent, "silent").when(flush, "flush").otherwise("trace").alias("action"),
            epoch.alias("epoch"), run.alias("run_len"), (silent & a.flushed).alias("stale"),
        ).cast(item)
        return F.struct(
            F.when(a["first"], a.arm).otherwise(F.when(match, F.lit(False)).otherwise(F.when(flush, a.arm).otherwise(F.lit(True)))).alias("arm"),
            F.when(silent, F.lit(True)).otherwise(F.when(flush, F.lit(False)).otherwise(a.lead)).alias("lead"),
            F.when(cluster, F.lit(False)).otherwise(a.flushed | flush).alias("flushed"), F.lit(False).alias("first"), epoch.alias("epoch"), run.alias("run"),
            F.concat(a.out, F.array(row)).alias("out"),
        )

    return rows.select(F.explode(F.aggregate("v", start, step, lambda a: a.out)).alias("r")).select("r.*").select(*COLUMNS)


def leads_only(changes: DataFrame, leads_of: dict[int, list[int]] | DataFrame, quorum: str = "leads") -> DataFrame:
    """Phases where in a lead phase only leads vote. leads_of: rows (marker, rank), the leads that clustering at that marker chooses.

    What a marker's vote is depends on the state before, so markers are folded in order. What the fold reads is one row for
    each marker that could cluster: the votes of all, and for each earlier candidate marker the votes of its leads.
    """
    spark = changes.sparkSession
    if isinstance(leads_of, dict):
        leads_of = spark.createDataFrame([(m, r) for m, ranks in leads_of.items() for r in ranks], "marker long, rank long")
    everyone = {r["marker"]: r["n"] for r in changes.groupBy("marker").agg(F.sum("changed").alias("n")).collect()}
    chosen = leads_of.select(F.col("marker").alias("chosen_at"), "rank")
    by_leads = {(r["chosen_at"], r["marker"]): r["n"] for r in changes.join(chosen, "rank").groupBy("chosen_at", "marker").agg(F.sum("changed").alias("n")).collect()}
    out, run, epoch, at = [], 0, 0, None
    for i, marker in enumerate(sorted(everyone)):
        votes = by_leads.get((at, marker), everyone[marker]) if run >= 2 and quorum == "leads" else everyone[marker]
        if i == 0 or votes > 0:
            action, run, state = ("flush" if run >= 2 else "trace"), 0, "AT"
        else:
            run += 1
            state = "C" if run == 1 else "L"
            action = "cluster" if run == 1 else "silent"
            if run == 1:
                epoch, at = epoch + 1, marker
        out.append((marker, state, action, epoch, run, False))
    return spark.createDataFrame(out, "marker long, state string, action string, epoch long, run_len long, stale boolean")


def counts(phases: DataFrame) -> DataFrame:
    """One row: markers, c, l, at, flushes, lead_share."""
    n = lambda s: F.count_if(F.col("state") == s)
    return phases.agg(
        F.count(F.lit(1)).alias("markers"), n("C").alias("c"), n("L").alias("l"), n("AT").alias("at"), F.count_if(F.col("action") == "flush").alias("flushes"),
        F.round(n("L") / F.count(F.lit(1)), 6).alias("lead_share"),
    )


def epochs(phases: DataFrame) -> DataFrame:
    """(marker, state, action, epoch, segment): segments end at a C marker, a flush or the end call, and hold what was pending."""
    ends = F.col("action").isin("cluster", "flush", "final").cast("long")
    before = Window.orderBy("marker").rowsBetween(Window.unboundedPreceding, -1)
    return phases.select("marker", "state", "action", "epoch", (F.coalesce(F.sum(ends).over(before), F.lit(0)) + 1).cast("long").alias("segment"))


def retained(trace: DataFrame, phases: DataFrame, leads: DataFrame, quiet_from: str = "L") -> DataFrame:
    """The events that are traced at all: those of every rank, but in a lead phase of the leads alone.

    The interval that a marker closes is quiet if the state at the marker before was L (or C, with quiet_from='C'). leads: (epoch,
    rank). Phases and leads are a row for each marker and for each lead; they are joined by size.
    """
    quiet_states = ["L"] if quiet_from == "L" else ["C", "L"]
    w = Window.orderBy("marker")
    spans = phases.select("marker", F.coalesce(F.lag("state").over(w).isin(*quiet_states), F.lit(False)).alias("quiet"), F.coalesce(F.lag("epoch").over(w), F.lit(0)).alias("epoch"))
    rows = trace.join(spans, "marker")
    return rows.filter("not quiet").unionByName(rows.filter("quiet").join(leads.select("epoch", "rank"), ["epoch", "rank"], "left_semi").select(rows.columns)).drop("quiet")
