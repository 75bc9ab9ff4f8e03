"""The online method and the baselines, whole."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.digest import WIDTH, site_digest
from ..functions.lineage import cut
from . import cluster, markers, merge, phase, rsd, signature, vote


@dataclass(frozen=True)
class Options:
    """All options of a run. stride: act on each so-manieth marker; order, over, width, mean, guard: signatures; k, selector, metric, radix, quota, seed:
    clustering; policy, electorate, quiet_from: phases; cluster_key: what leads are chosen by, the last interval's path or everything that is
    pending; fold: the online trace; end_call: whether the run ends with one; window: longest loop body."""

    k: int = 9
    stride: int = 1
    selector: str = "farthest"
    metric: str = "l1"
    radix: int = 2
    order: str = "mod10"
    over: str = "compressed"
    width: int = WIDTH
    mean: str = "exact"
    guard: bool = False
    policy: str = "narrative"
    electorate: str = "all"
    cluster_key: str = "interval"
    quota: str = "spread"
    quiet_from: str = "L"
    fold: bool = True
    end_call: bool = True
    window: int = 16
    seed: int = 0

    def __post_init__(self) -> None:
        if self.electorate == "leads" and (self.cluster_key != "interval" or self.policy != "narrative"):
            raise ValueError("an electorate of leads goes with cluster_key='interval' and policy='narrative'")
        for name, allowed in (("cluster_key", ("interval", "pending")), ("electorate", ("all", "leads")), ("policy", ("narrative", "listing")), ("quiet_from", ("C", "L")), ("order", ("mod10", "canonical", "none")), ("over", ("compressed", "raw"))):
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} is one of {', '.join(allowed)}")

    def signed(self, trace: DataFrame) -> DataFrame:
        return signature.interval_signatures(trace, self.order, width=self.width, over=self.over, mean=self.mean, guard=self.guard)

    def clusters(self, keyed: DataFrame) -> tuple[DataFrame, DataFrame]:
        return cluster.clusters(keyed, self.k, self.selector, self.metric, self.radix, self.quota, seed=self.seed)


@dataclass
class Run:
    """What a run leaves behind, each a DataFrame."""

    signatures: DataFrame
    votes: DataFrame
    phases: DataFrame
    leads: DataFrame
    members: DataFrame
    segments: DataFrame
    lead_events: DataFrame
    folded: DataFrame
    online: DataFrame
    extra: dict[str, DataFrame] = field(default_factory=dict)


def phases_of(signatures: DataFrame, policy: str = "narrative") -> DataFrame:
    return phase.machine(vote.count(signatures), policy)


def prepared(trace: DataFrame, options: Options) -> DataFrame:
    """The trace with sites of the wanted width, and with an interval for each stride of markers; a last group that never reaches its marker
    stays, as the end call takes it."""
    if options.width != WIDTH:
        trace = trace.withColumn("site", site_digest(F.col("op"), options.width))
    if options.stride > 1:
        first = trace.agg(F.min("marker")).first()[0] or 1
        trace = markers.stride(trace.withColumn("seq", F.struct("marker", "seq")), options.stride, first)
    return trace


def pending_signatures(trace: DataFrame, phases: DataFrame, options: Options) -> DataFrame:
    """Signatures of everything that isn't flushed yet at each clustering, so that ranks with events of their own in an earlier, unflushed
    interval have a path of their own."""
    spans = phase.epochs(phases).select("marker", "segment")
    ends = phases.filter("state in ('C', 'F')").select("marker", "epoch").join(spans, "marker").select("segment", "epoch")
    rows = trace.join(spans, "marker").join(ends, "segment").withColumn("seq", F.struct("marker", "seq")).drop("marker").withColumnRenamed("segment", "marker")
    return options.signed(rows).join(ends.select(F.col("segment").alias("marker"), "epoch"), "marker")


def latest_signatures(signatures: DataFrame, phases: DataFrame) -> DataFrame:
    """Signatures of the last interval at each clustering. At the end call a rank's path is that of its last interval with the end call's
    own site, as long as that interval is still pending; a rank without events there, and every rank where the last marker clustered or
    flushed, has the end call alone."""
    keyed = cluster.at_clusterings(signatures, phases)
    end = site_digest(F.lit("end_call"))
    final = phases.filter("state = 'F'").select(F.col("marker").alias("closed"), "epoch")
    held = phases.filter("action not in ('cluster', 'flush', 'final')").select("marker")
    last = signatures.join(final, F.col("marker") == F.col("closed") - 1).join(held, "marker", "left_semi").withColumn("path_sig", F.col("path_sig").bitwiseXOR(end)).drop("closed")
    absent = signatures.select("rank").distinct().join(last, "rank", "left_anti").join(final, F.lit(True))  # one row beside the ranks
    zero = F.lit(0).cast("long")
    blank = absent.select("rank", (F.col("closed") - 1).alias("marker"), zero.alias("n_raw"), zero.alias("n_site"), end.alias("path_sig"), F.lit(0.0).alias("src_sig"), F.lit(0.0).alias("dst_sig"), "epoch")
    return keyed.unionByName(last).unionByName(blank)


def online(trace: DataFrame, options: Options = Options()) -> Run:
    """Tags are in place: signatures, votes, phases, leads at every clustering, what leads traced, and the online trace.

    The interval signatures are the only thing made from all events; phases, leads and segments follow from them, and the trace
    is read a second time with a filter on lead ranks, so compression and merging see leads alone. The run ends with the end
    call: no vote, a clustering of all ranks in any case, and what is still pending is merged with an event for the call.
    """
    trace = prepared(trace, options)
    signatures = cut(options.signed(trace))
    votes = vote.count(signatures)
    phases = cut(phase.machine(votes, options.policy, options.end_call))
    if options.electorate == "leads":
        early, _ = options.clusters(cut(signatures.withColumn("epoch", F.col("marker"))))  # what a clustering at each marker would choose
        phases = phase.leads_only(vote.changed(signatures), early.select(F.col("epoch").alias("marker"), F.col("lead").alias("rank")))
        phases = cut(phase.with_end(phases) if options.end_call else phases)
    if options.end_call:
        last = phases.filter("state = 'F'").select("marker")
        ranks = signatures.select("rank").distinct().join(last, F.lit(True))  # one row beside the ranks
        end = merge.end_events(ranks.select("rank", F.col("marker").alias("at")), F.col("at"))
        if options.stride > 1:
            end = end.withColumn("seq", F.struct("marker", "seq"))
        trace = trace.select(end.columns).unionByName(end)
    keyed = cut(pending_signatures(trace, phases, options) if options.cluster_key == "pending" else latest_signatures(signatures, phases))
    leads, members = options.clusters(keyed)
    members = cut(members)
    segments = cut(phase.epochs(phases))
    closing = segments.groupBy("segment").agg(F.max(F.struct("marker", "epoch")).alias("e")).select("segment", F.col("e.epoch").alias("epoch"))
    spans = segments.select("marker", "segment").join(closing, "segment").filter("epoch > 0")
    chosen = leads.select("epoch", F.col("lead").alias("rank"))
    lead_events = cut(trace.join(spans, "marker").join(chosen, ["epoch", "rank"], "left_semi"))
    folded = cut(fold_segments(lead_events, options.window, options.order))
    grown = merge.online_trace(folded, members, lead_events, options.radix, options.fold)
    candidates = cluster.collapse(keyed).groupBy("epoch").agg(F.count(F.lit(1)).alias("candidates"))
    return Run(signatures, votes, phases, leads, members, segments, lead_events, folded, grown, {"candidates": candidates, "retained": phase.retained(trace, phases, chosen, options.quiet_from)})


def fold_segments(lead_events: DataFrame, window: int = 16, order: str = "mod10") -> DataFrame:
    """(segment, epoch, rank, pos, depth, reps, mult, site): each lead's segment, folded across the intervals that it joins. Where arrival
    order is noise (order 'canonical' or 'none') a segment is its sites in order of digests with their counts."""
    if order != "mod10":
        counts = lead_events.groupBy("segment", "epoch", "rank", "site").agg(F.count(F.lit(1)).alias("reps"))
        pos = F.row_number().over(Window.partitionBy("segment", "epoch", "rank").orderBy("site")).cast("long")
        return counts.select("segment", "epoch", "rank", pos.alias("pos"), F.lit(0).alias("depth"), "reps", F.col("reps").alias("mult"), "site")
    keys = lead_events.select("segment", "epoch").distinct()
    rows = lead_events.select("rank", F.col("segment").alias("marker"), F.struct("marker", "seq").alias("seq"), "site")
    return rsd.nest(rows, window).withColumnRenamed("marker", "segment").join(keys, "segment").select("segment", "epoch", "rank", "pos", "depth", "reps", "mult", "site")


def _whole(trace: DataFrame) -> DataFrame:
    """The whole run as one segment of epoch 1."""
    one = F.lit(1).cast("long")
    return trace.withColumn("segment", one).withColumn("epoch", one)


def unclustered(trace: DataFrame, window: int = 16, radix: int = 2, order: str = "mod10") -> DataFrame:
    """The baseline without clusters: every rank's whole trace is folded, and all are merged at the end into a table like the online trace.
    Equal forms unite first; what a tree over all ranks would compare is in cost.merge_ops."""
    events = _whole(trace)
    ranks = trace.select("rank").distinct()
    own = ranks.select(F.lit(1).cast("long").alias("epoch"), F.col("rank").alias("lead"), "rank")
    return merge.online_trace(cut(fold_segments(events, window, order)), own, events, radix)


def by_rank(trace: DataFrame) -> DataFrame:
    """What each rank alone can replay, before any merge: a row like those of the online trace for each of its sites, with its own histogram."""
    stats = merge.site_stats(_whole(trace))
    bins = stats.groupBy("rank", "site").agg(F.sum("n").alias("mult"), F.sort_array(F.collect_list(F.struct("bin", "n", "total"))).alias("hist"))
    one = F.lit(1).cast("long")
    return bins.select("site", "mult", one.alias("times"), one.alias("n_ranks"), F.array(F.struct(F.col("rank").alias("start"), one.alias("n"), F.lit(0).cast("long").alias("stride"))).alias("ranks"), "hist")


def finalize_only(trace: DataFrame, k: int, selector: str = "farthest", order: str = "mod10", metric: str = "l1") -> tuple[DataFrame, DataFrame]:
    """The baseline that clusters once, at the end: leads and members by whole-run signatures. Ranks group by path; within a path ranks
    with equal parameter signatures are one candidate, and leads are chosen among these. Every rank's whole trace is held until then."""
    whole = trace.withColumn("seq", F.struct("marker", "seq")).withColumn("marker", F.lit(1).cast("long"))
    signatures = signature.interval_signatures(whole, order, with_params=True).withColumn("epoch", F.lit(1).cast("long"))
    return cluster.clusters(cut(signatures), k, selector, metric, also=("param_sig",))


def finalize_only_trace(trace: DataFrame, k: int, window: int = 16, order: str = "mod10", radix: int = 2) -> DataFrame:
    """What that baseline leaves: the whole traces of its leads, merged once, as a table like the online trace."""
    leads, members = finalize_only(trace, k, order=order)
    events = cut(_whole(trace).join(leads.select("epoch", F.col("lead").alias("rank")), ["epoch", "rank"], "left_semi"))
    return merge.online_trace(cut(fold_segments(events, window, order)), cut(members), events, radix)


def profile(trace: DataFrame) -> DataFrame:
    """The baseline of statistics alone: (op, n, ranks, total, mean)."""
    return trace.groupBy("op").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("rank").alias("ranks"), F.sum("dt").alias("total"), F.round(F.avg("dt"), 6).alias("mean"))


def selector_sweep(signatures: DataFrame, k: int, metric: str = "l1") -> DataFrame:
    """(selector, leads, spread): how far ranks are from their leads under each selection method."""
    cands = cluster.collapse(signatures)
    quotas = cluster.quota(signatures.groupBy("epoch", "path_sig").agg(F.count(F.lit(1)).alias("size")), k)
    parts = None
    for method in ("farthest", "medoid", "random", "hierarchical"):
        leads = cluster.tree_topk(cands, quotas, k, method=method, metric=metric)
        got = cluster.assign(cands, leads, metric).agg(F.lit(method).alias("selector"), F.count_distinct("epoch", "lead").alias("leads"), F.round(F.avg("dist"), 6).alias("spread"))
        parts = got if parts is None else parts.unionByName(got)
    return parts
