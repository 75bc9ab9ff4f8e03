"""Every method, measure and workload as a query (spark, sf_dir) -> DataFrame."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import digest, lineage
from ..operators import accuracy, cluster, cost, endpoint, engine, markers, merge, params, phase, ranklist, replay, rsd, signature, vote
from ..sources import skeletons, tables
from ..streaming import leads as stream_leads
from ..streaming import online as streaming
from . import fixtures as fx

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def _ranks(spark: SparkSession, sf_dir: str) -> int:
    return max(tables.table(spark, sf_dir, "supplier").count(), 1)


# --- signatures ---------------------------------------------------------------------------------------------------------


@query
def stack_sig(spark, sf_dir):
    return tables.type_stacks(spark, sf_dir).select("rank", digest.stack_signature(F.col("frames")).alias("sig"))


@query
def stack_sig_depth(spark, sf_dir):
    return tables.type_stacks(spark, sf_dir).select("rank", digest.stack_signature(F.col("frames"), depth_aware=True).alias("sig"))


@query
def tag_stack(spark, sf_dir):
    return tables.tag_stacks(spark, sf_dir).select("rank", "seq", "op", F.size("frames").alias("depth"), "plain", "deep")


@query
def path_sig_mod10(spark, sf_dir):
    return signature.path_signature(fx.trace(spark, sf_dir, "f1"))


@query
def path_sig_plain(spark, sf_dir):
    return signature.path_signature(fx.trace(spark, sf_dir, "f1"), order="none")


@query
def path_sig_canonical(spark, sf_dir):
    return signature.path_signature(fx.trace(spark, sf_dir, "f1"), order="canonical")


@query
def path_sig_raw(spark, sf_dir):
    return signature.path_signature(fx.trace(spark, sf_dir, "f1"), over="raw")


@query
def path_sig_guard(spark, sf_dir):
    return signature.path_signature(fx.trace(spark, sf_dir, "f1"), guard=True)


@query
def path_sig_wide(spark, sf_dir):
    wide = fx.trace(spark, sf_dir, "f1").withColumn("site", digest.site_digest(F.col("op"), 64))
    return signature.path_signature(wide, width=64)


@query
def cancel_demo(spark, sf_dir):
    """Two equal sites ten events apart cancel in the weighted digest; their count and sum don't."""
    rows = tables.table(spark, sf_dir, "region").select(digest.site_digest(F.col("r_name")).alias("site"), F.explode(F.array(F.lit(1), F.lit(11))).alias("at"))
    return rows.groupBy("site").agg(F.bit_xor(digest.weighted(F.col("site"), F.col("at"))).alias("path_sig"), F.count(F.lit(1)).alias("n_events"))


@query
def endpoint_sig(spark, sf_dir):
    return signature.endpoint_signatures(fx.trace(spark, sf_dir, "f1"))


@query
def endpoint_sig_running(spark, sf_dir):
    return signature.endpoint_signatures(fx.trace(spark, sf_dir, "f1"), "running")


@query
def endpoint_sig_split(spark, sf_dir):
    return signature.endpoint_signatures(fx.trace(spark, sf_dir, "f1"), "split")


@query
def interval_sigs(spark, sf_dir):
    return fx.triples(spark, sf_dir, "f2")


@query
def interval_sigs_params(spark, sf_dir):
    return signature.interval_signatures(fx.trace(spark, sf_dir, "f1"), "canonical", with_params=True)


@query
def relative_peer(spark, sf_dir):
    n = _ranks(spark, sf_dir)
    rows = fx.trace(spark, sf_dir, "f1").withColumn("relative", endpoint.to_relative(F.col("rank"), F.col("dst"), n))
    return rows.select("rank", "marker", "seq", "dst", "relative", endpoint.to_absolute(F.col("rank"), F.col("relative"), n).alias("back"))


@query
def marker_calendar(spark, sf_dir):
    rows = markers.by_time(tables.table(spark, sf_dir, "orders"), "o_orderdate", "quarter")
    return rows.groupBy("marker").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("o_custkey").alias("ranks"))


def _barriers(spark, sf_dir):
    rows = tables.table(spark, sf_dir, "events").select(F.col("user_id").alias("rank"), "ts", "event_id", "event_type")
    return markers.by_barrier(rows, F.col("event_type") == "purchase", ["ts", "event_id"])


@query
def marker_barrier(spark, sf_dir):
    return _barriers(spark, sf_dir).groupBy("rank", "marker").agg(F.count(F.lit(1)).alias("n"))


@query
def marker_stride(spark, sf_dir):
    t = fx.trace(spark, sf_dir, "f2")
    first = t.agg(F.min("marker")).first()[0] or 0
    return markers.stride(t, 4, first).groupBy("rank", "marker").agg(F.count(F.lit(1)).alias("n"))


def _params(spark, sf_dir):
    k = F.get_json_object("props", "$.k").cast("long")
    rows = tables.table(spark, sf_dir, "events").select(digest.site_digest(F.col("event_type")).alias("site"), F.explode(F.create_map(F.lit("k"), k, F.lit("bucket"), k % 4)).alias("key", "value"))
    return rows


@query
def param_filter(spark, sf_dir):
    return params.auto_filter(_params(spark, sf_dir), 10).groupBy("site", "key", "value").agg(F.count(F.lit(1)).alias("n"))


@query
def json_params(spark, sf_dir):
    return params.spread(_params(spark, sf_dir))


@query
def path_count(spark, sf_dir):
    return signature.path_count(fx.signatures(spark, sf_dir, "f2"))


@query
def path_changed(spark, sf_dir):
    return vote.changed(fx.signatures(spark, sf_dir, "f2"))


# --- votes and phases ---------------------------------------------------------------------------------------------------


@query
def votes(spark, sf_dir):
    return fx.votes(spark, sf_dir, "f2")


@query
def votes_grid(spark, sf_dir):
    """The same votes from a row for every rank and marker."""
    return vote.tally(vote.changed(fx.signatures(spark, sf_dir, "f2")))


@query
def phases_narrative(spark, sf_dir):
    return fx.phases(spark, sf_dir, "f1")


@query
def phases_listing(spark, sf_dir):
    return fx.phases(spark, sf_dir, "f2", "listing")


@query
def phases_leads(spark, sf_dir):
    changes = vote.changed(fx.signatures(spark, sf_dir, "f2"))
    candidates = fx.signatures(spark, sf_dir, "f2").groupBy("marker", "path_sig").agg(F.min("rank").alias("rank")).select("marker", "rank")
    return phase.leads_only(changes, candidates)


@query
def phase_counts(spark, sf_dir):
    return phase.counts(fx.phases(spark, sf_dir, "f2"))


@query
def phase_epochs(spark, sf_dir):
    return phase.epochs(fx.phases(spark, sf_dir, "f2"))


def _retained(spark, sf_dir, name, quiet_from="L"):
    leads = fx.path_leads(fx.clustered(spark, sf_dir, name)).select("epoch", F.col("lead").alias("rank"))
    return phase.retained(fx.trace(spark, sf_dir, name), fx.phases(spark, sf_dir, name), leads, quiet_from)


@query
def retained_events(spark, sf_dir):
    return _retained(spark, sf_dir, "f2").groupBy("rank", "marker").agg(F.count(F.lit(1)).alias("n"))


@query
def retained_quiet_c(spark, sf_dir):
    return _retained(spark, sf_dir, "f2", "C").groupBy("rank", "marker").agg(F.count(F.lit(1)).alias("n"))


# --- clustering -----------------------------------------------------------------------------------------------------------


@query
def path_groups(spark, sf_dir):
    return _shown(cluster.path_groups(fx.clustered(spark, sf_dir, "f2")))


def _quota(spark, sf_dir, name, k, mode="spread"):
    return cluster.quota(fx.path_leads(fx.clustered(spark, sf_dir, name)).select("epoch", "path_sig", "size"), k, mode)


@query
def lead_quota(spark, sf_dir):
    return _quota(spark, sf_dir, "f2", 9)


@query
def lead_quota_floor(spark, sf_dir):
    return _quota(spark, sf_dir, "f2", 9, "floor")


def _candidates(spark, sf_dir, name="f1"):
    return cluster.collapse(fx.clustered(spark, sf_dir, name))


@query
def topk_farthest(spark, sf_dir):
    return cluster.flat_topk(_candidates(spark, sf_dir), _quota(spark, sf_dir, "f1", 3), rounds=3)


def _tree(method, k=5):
    return lambda spark, sf_dir: cluster.tree_topk(_candidates(spark, sf_dir), _quota(spark, sf_dir, "f1", k), k, method=method)


QUERIES |= {"topk_medoid": _tree("medoid"), "topk_hier": _tree("hierarchical"), "tree_topk": _tree("farthest", 9)}


@query
def topk_random(spark, sf_dir):
    return cluster.flat_topk(_candidates(spark, sf_dir), _quota(spark, sf_dir, "f1", 3), "random")


@query
def flat_topk(spark, sf_dir):
    return cluster.flat_topk(_candidates(spark, sf_dir, "f2"), _quota(spark, sf_dir, "f2", 9), "random", seed=7)


@query
def dist_matrix(spark, sf_dir):
    return cluster.distances(_candidates(spark, sf_dir), k=9)


@query
def assign_nearest(spark, sf_dir):
    cands = _candidates(spark, sf_dir)
    return cluster.assign(cands, cluster.flat_topk(cands, _quota(spark, sf_dir, "f1", 3), "random"))


@query
def tree_depth(spark, sf_dir):
    """Levels of the tree by epoch for K = 9: leaves stand for 18 ranks."""
    rows = _candidates(spark, sf_dir, "f2").groupBy("epoch").agg(F.count(F.lit(1)).alias("candidates"), F.max("lead").alias("last"))
    return rows.select("epoch", "candidates", (1 + cost.levels(F.floor(F.col("last") / 18) + 1)).cast("long").alias("depth"))


@query
def lead_table(spark, sf_dir):
    keyed = fx.clustered(spark, sf_dir, "f2")
    cands = cluster.collapse(keyed)
    quotas = cands.groupBy("epoch", "path_sig").agg(F.count(F.lit(1)).alias("quota"))
    leads = cluster.flat_topk(cands, quotas, "random")
    return _shown(cluster.lead_table(cluster.members(keyed, cands, cluster.assign(cands, leads))))


@query
def lead_coverage(spark, sf_dir):
    keyed = fx.clustered(spark, sf_dir, "f2")
    leads, _ = fx.one_lead_a_path(keyed)
    return cluster.check_coverage(keyed, leads)


# --- compression and merging ------------------------------------------------------------------------------------------------


@query
def rle(spark, sf_dir):
    return rsd.run_length(fx.trace(spark, sf_dir, "f2"))


@query
def rle_roundtrip(spark, sf_dir):
    return rsd.expand_runs(rsd.run_length(fx.trace(spark, sf_dir, "f2")))


@query
def period_rsd(spark, sf_dir):
    return rsd.fixed_period(fx.trace(spark, sf_dir, "conv"), 2)


@query
def prsd(spark, sf_dir):
    return rsd.nest(fx.trace(spark, sf_dir, "conv"))


@query
def prsd_roundtrip(spark, sf_dir):
    return rsd.expand(rsd.nest(fx.trace(spark, sf_dir, "conv")))


@query
def rsd_ratio(spark, sf_dir):
    t = fx.trace(spark, sf_dir, "f2")
    return rsd.ratio(t, rsd.run_length(t))


@query
def delta_hist(spark, sf_dir):
    return rsd.delta_histogram(fx.trace(spark, sf_dir, "f1"))


@query
def delta_hist_approx(spark, sf_dir):
    sketch = rsd.delta_sketch(fx.trace(spark, sf_dir, "f1"))
    return sketch.select("rank", "marker", "site", F.size("hist").alias("bins"), F.aggregate("hist", F.lit(0.0), lambda a, b: a + b.y).alias("n"))


def _flat_forms(spark, sf_dir):
    runs = rsd.run_length(fx.trace(spark, sf_dir, "conv"))
    rows = runs.select("rank", F.col("marker").alias("segment"), "pos", F.lit(0).alias("depth"), "reps", "site")
    return merge.by_structure(rows, ["segment"])


@query
def merge_exact(spark, sf_dir):
    return _flat_forms(spark, sf_dir)[0].drop("segment")


@query
def merge_tree_counts(spark, sf_dir):
    forms = _flat_forms(spark, sf_dir)[0]
    return forms.agg(F.sum("size").alias("ranks"), F.count(F.lit(1)).alias("forms"), cost.levels(F.sum("size")).alias("rank_rounds"), cost.levels(F.count(F.lit(1))).alias("form_rounds"))


@query
def merge_align(spark, sf_dir):
    folded = rsd.nest(fx.trace(spark, sf_dir, "conv")).withColumnRenamed("marker", "segment").withColumn("epoch", F.lit(1).cast("long"))
    own = folded.select("epoch", F.col("rank").alias("lead"), "rank").distinct()
    return _shown(merge.lead_merge(folded, own))


def _shown(rows):
    """Nested columns as text: rank lists as start:n, histograms as bin:n:total, forms joined by commas."""
    hist = F.array_join(F.transform("hist", lambda h: F.concat_ws(":", h["bin"].cast("string"), h["n"].cast("string"), h["total"].cast("string"))), ",") if "hist" in rows.columns else None
    leads = F.array_join(F.transform("leads", lambda x: x.cast("string")), ",") if "leads" in rows.columns and rows.schema["leads"].dataType.typeName() == "array" else None
    for name, value in (("ranks", ranklist.text(F.col("ranks"))), ("hist", hist), ("leads", leads)):
        rows = rows.withColumn(name, value) if value is not None else rows
    return rows


@query
def lead_merge(spark, sf_dir):
    """Leads of the first trace, one for each path, with their clusters' rank lists."""
    run = _online(spark, sf_dir, "f1", k=1)
    return _shown(merge.lead_merge(run.folded, run.members))


@query
def online_fold(spark, sf_dir):
    sigs = fx.signatures(spark, sf_dir, "f2")
    digests = sigs.groupBy("marker").agg(F.min(F.struct("rank", "path_sig")).alias("m")).select(F.col("marker").alias("segment"), F.col("m.path_sig").alias("digest"))
    return merge.fold_segments(digests)


@query
def delta_across_marker(spark, sf_dir):
    return fx.trace(spark, sf_dir, "f2").filter("seq = 1").select("rank", "marker", "dt")


@query
def final_step(spark, sf_dir):
    """What the end call makes of a run: its phase, and the clustering that it forces."""
    run = _online(spark, sf_dir, "f1", k=1)
    last = run.phases.filter("state = 'F'").select("marker", "state", "action", "epoch")
    table = cluster.lead_table(run.members)
    pending = run.lead_events.groupBy("epoch", F.col("rank").alias("lead")).agg(F.count(F.lit(1)).alias("events"), F.count_if(F.col("op") == "end_call").alias("end_calls"))
    return _shown(last.join(table, "epoch").join(pending, ["epoch", "lead"]))


@query
def ranklist_1d(spark, sf_dir):
    return ranklist.encode_1d(fx.signatures(spark, sf_dir, "f2"), ["marker", "path_sig"])


@query
def ranklist_roundtrip(spark, sf_dir):
    return ranklist.decode_1d(ranklist.encode_1d(fx.signatures(spark, sf_dir, "f2"), ["marker", "path_sig"]), ["marker", "path_sig"])


@query
def ranklist_2d(spark, sf_dir):
    people = skeletons.customers(spark, sf_dir)
    n = skeletons.largest_square(people)
    rows = people.filter(F.col("rank") < n).groupBy(skeletons.rank_class(F.col("rank"), n, 9).alias("class")).agg(F.collect_list("rank").alias("ranks"))

    def encode(pdf):
        return pdf.assign(ranklist=[ranklist.written(ranklist.encode([int(x) for x in r])) for r in pdf["ranks"]])[["class", "ranklist"]]

    return rows.groupBy("class").applyInPandas(encode, "class long, ranklist string")


# --- whole methods and baselines ----------------------------------------------------------------------------------------------


def _online(spark, sf_dir, name, **options):
    return engine.online(fx.trace(spark, sf_dir, name), engine.Options(order=fx.ORDER[name], **options))


@query
def online_steady(spark, sf_dir):
    """The online trace of the steady run, one lead for each path."""
    return _shown(_online(spark, sf_dir, "f1", k=1).online)


@query
def online_phased(spark, sf_dir):
    return _shown(_online(spark, sf_dir, "f2", k=9, cluster_key="pending").online)


@query
def online_trace(spark, sf_dir):
    run = engine.online(skeletons.two_phase(spark), engine.Options(k=2))
    return _shown(run.online)


@query
def unclustered_trace(spark, sf_dir):
    return _shown(engine.unclustered(fx.trace(spark, sf_dir, "conv")))


@query
def finalize_only(spark, sf_dir):
    """The groups of the baseline that clusters once: whole-run path and parameter signatures."""
    t = fx.trace(spark, sf_dir, "f2").withColumn("marker", F.lit(1).cast("long"))
    return signature.interval_signatures(t, "canonical", with_params=True).groupBy("path_sig", "param_sig").agg(F.count(F.lit(1)).alias("size"), F.min("rank").alias("first"))


@query
def finalize_only_leads(spark, sf_dir):
    return engine.finalize_only(fx.trace(spark, sf_dir, "f2"), 9, order="canonical")[0]


@query
def finalize_only_trace(spark, sf_dir):
    return _shown(engine.finalize_only_trace(fx.trace(spark, sf_dir, "f2"), 9, order="canonical"))


@query
def app_time(spark, sf_dir):
    return replay.app_time(fx.trace(spark, sf_dir, "f1"))


@query
def selector_sweep(spark, sf_dir):
    return engine.selector_sweep(fx.clustered(spark, sf_dir, "f1"), 5)


@query
def op_profile(spark, sf_dir):
    return engine.profile(fx.trace(spark, sf_dir, "f1"))


@query
def raw_trace(spark, sf_dir):
    return fx.trace(spark, sf_dir, "f1")


@query
def stream_parity(spark, sf_dir):
    """Signatures of closed windows as the stream gives them; its state and checkpoint lie in the shared folder."""
    tmp = f"{lineage.shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    rows: list = []
    events = streaming.read_events(spark, sf_dir)
    q, step = streaming.online_query(events, f"{tmp}/last", f"{tmp}/checkpoint", also=lambda batch, _: rows.extend(batch.groupBy("marker").agg(F.count(F.lit(1)).alias("ranks"), F.bit_xor("path_sig").alias("path_xor"), F.sum("n").alias("events")).collect()))
    q.awaitTermination()
    phases = [tuple(r) for r in step.phases(spark).select("marker", "state", "action").collect()]
    sums = spark.createDataFrame([tuple(r) for r in rows], "marker long, ranks long, path_xor long, events long")
    return sums.join(spark.createDataFrame(phases, "marker long, state string, action string"), "marker")


@query
def stream_online(spark, sf_dir):
    """The online trace that a stream of the regions' days leaves: clustered, led and merged as each day closes."""
    tmp = f"{lineage.shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    rows = tables.regional_events(spark, sf_dir, streaming.read_events(spark, sf_dir))
    q, step = stream_leads.lead_query(stream_leads.window_sites(rows, "1 day"), f"{tmp}/state", f"{tmp}/checkpoint")
    q.awaitTermination()
    trace = step.online(spark, finish=True)
    shown = ["gseg", "times", "segment", "epoch", "pos", "reps", "mult", "site", "op", "peer", "n_ranks"]
    if trace is None:  # no two days were alike
        return spark.createDataFrame([], "gseg long, times long, segment long, epoch long, pos long, reps long, mult long, site long, op string, peer long, n_ranks long, ranks string")
    return trace.select(*shown, ranklist.text(F.col("ranks")).alias("ranks"))


# --- measures -------------------------------------------------------------------------------------------------------------


def _lead_events(spark, sf_dir, name="f1"):
    """The whole run as the leads of its first clustering saw it, and the sizes of their clusters."""
    keyed = fx.clustered(spark, sf_dir, name).filter("epoch = 1")
    sizes = fx.path_leads(keyed)
    t = fx.trace(spark, sf_dir, name)
    return t.join(sizes.select("epoch", F.col("lead").alias("rank")), "rank"), sizes


@query
def replay_time_app(spark, sf_dir):
    return fx.trace(spark, sf_dir, "f1").groupBy("rank").agg(F.sum("dt").alias("t"), F.count(F.lit(1)).alias("n"))


@query
def replay_time_lead(spark, sf_dir):
    return replay.lead_time(*_lead_events(spark, sf_dir))


@query
def replay_accuracy(spark, sf_dir):
    """A replay of the online trace against the application and against a replay of what every rank recorded."""
    t = fx.trace(spark, sf_dir, "f1")
    app = replay.app_time(t).select(F.col("total").alias("app"))
    every = replay.online_time(engine.by_rank(t)).select(F.col("total").alias("unclustered"))
    mine = replay.online_time(_online(spark, sf_dir, "f1", k=1).online).select(F.col("total").alias("online"), "events")
    return _accuracies(app, every, mine)


def _accuracies(app, every, mine):
    """One row each: times of the application, of the unclustered replay and of the online replay, with both accuracies."""
    return app.join(every, F.lit(True)).join(mine, F.lit(True)).withColumns({"accuracy": accuracy.replay(F.col("unclustered"), F.col("online")), "accuracy_app": accuracy.replay(F.col("app"), F.col("online"))})


@query
def replay_peers(spark, sf_dir):
    events, sizes = _lead_events(spark, sf_dir)
    keyed = fx.clustered(spark, sf_dir, "f1").filter("epoch = 1")
    member_rows = keyed.select("epoch", "path_sig", "rank").join(sizes.select("epoch", "path_sig", "lead"), ["epoch", "path_sig"]).select("epoch", "lead", "rank")
    return replay.transpose(events, member_rows, _ranks(spark, sf_dir))


@query
def replay_time_hist(spark, sf_dir):
    return replay.histogram_time(rsd.delta_histogram(fx.trace(spark, sf_dir, "f1")))


@query
def coverage(spark, sf_dir):
    return accuracy.coverage(fx.trace(spark, sf_dir, "f2"), _retained(spark, sf_dir, "f2"))


@query
def count_error(spark, sf_dir):
    events, sizes = _lead_events(spark, sf_dir)
    return accuracy.count_error(fx.trace(spark, sf_dir, "f1"), events, sizes)


@query
def lead_share(spark, sf_dir):
    ranks = fx.signatures(spark, sf_dir, "f4").agg(F.count_distinct("rank").alias("ranks"), F.count_distinct("path_sig").alias("paths"))
    return phase.counts(fx.phases(spark, sf_dir, "f4")).crossJoin(ranks).withColumn("idle", F.greatest(F.col("ranks") - F.greatest(F.lit(3), "paths"), F.lit(0)) * F.col("l")).drop("paths")


def _paths(spark, sf_dir, name):
    return fx.triples(spark, sf_dir, name).groupBy("marker").agg(F.max("n_site").alias("n"))


@query
def cost_model(spark, sf_dir):
    return cost.by_state(fx.phases(spark, sf_dir, "f2"), _paths(spark, sf_dir, "f2"), _ranks(spark, sf_dir), 9)


@query
def merge_ops(spark, sf_dir):
    """Merge comparisons of the lines' kinds under strong scaling, for every rank that orders are dealt to and for nine leads alone."""
    sizes = tables.dealt(spark, sf_dir).crossJoin(tables.line_sites(spark, sf_dir).filter("grain = 0"))
    n, k = F.col("n"), F.lit(9).cast("long")
    return sizes.select("p", cost.merge_ops(n, F.col("p")).alias("unclustered"), cost.merge_ops(n, k).alias("leads"), cost.merge_depth(n, F.col("p")).alias("unclustered_depth"), cost.merge_depth(n, k).alias("leads_depth"))


@query
def space_by_rank(spark, sf_dir):
    return cost.space(_retained(spark, sf_dir, "f1"), fx.phases(spark, sf_dir, "f1"))


@query
def space_ratio(spark, sf_dir):
    all_ = fx.trace(spark, sf_dir, "f1").agg((F.count(F.lit(1)) * cost.EVENT_BYTES).alias("baseline_bytes"))
    kept = _retained(spark, sf_dir, "f1").agg((F.count(F.lit(1)) * cost.EVENT_BYTES).alias("online_bytes"))
    return all_.crossJoin(kept).withColumn("ratio", F.when(F.col("baseline_bytes") > 0, F.round(F.col("online_bytes") / F.col("baseline_bytes"), 6)))


@query
def repeat_stats(spark, sf_dir):
    rows = fx.trace(spark, sf_dir, "f1").groupBy("op", "marker").agg(F.sum("dt").cast("double").alias("t"))
    return cost.repeat_stats(rows, ["op"], "t")


@query
def asymptotic(spark, sf_dir):
    """The cost model for the lines: their sites at two grains, the ranks that orders are dealt to, three or nine leads, and one clustering or as
    many as their quarters allow, of which each needs a mismatch before it."""
    sites = tables.line_sites(spark, sf_dir).filter("grain < 2").select("n")
    most = F.greatest(F.floor(F.col("quarters") / 2), F.lit(1)).cast("long")
    times = tables.line_markers(spark, sf_dir).select(F.explode(F.array(F.lit(1).cast("long"), most)).alias("r"))
    leads = F.explode(F.array(F.lit(3).cast("long"), F.lit(9).cast("long"))).alias("k")
    grid = sites.crossJoin(tables.dealt(spark, sf_dir)).crossJoin(times).select("n", "p", leads, "r")
    return cost.asymptotic(spark, grid)


# --- workloads ------------------------------------------------------------------------------------------------------------


def _natural(name):
    return lambda spark, sf_dir: fx.phases(spark, sf_dir, name)


QUERIES |= {"w1_steady": _natural("f1"), "w2_phased": _natural("f2"), "w3_restless": _natural("f3"), "w4_long_lead": _natural("f4"), "w5_end_flush": _natural("f5")}


@query
def w6_loops(spark, sf_dir):
    forms = rsd.structure_digest(rsd.nest(fx.trace(spark, sf_dir, "conv")).withColumn("reps", F.least("reps", F.lit(2))), ["rank"])
    return forms.groupBy("digest", "n").agg(F.count(F.lit(1)).alias("conversations"))


@query
def w7_copies(spark, sf_dir):
    sigs = signature.path_signature(fx.trace(spark, sf_dir, "docs"), over="raw", guard=True)
    return sigs.groupBy("path_sig", "n_events", "site_sum").agg(F.count(F.lit(1)).alias("documents"), F.min("rank").alias("first")).filter("documents > 1")


@query
def w8_stacks(spark, sf_dir):
    return tables.tag_stacks(spark, sf_dir).groupBy("rank").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("plain").alias("plain"), F.count_distinct("deep").alias("deep"))


@query
def w9_vectors(spark, sf_dir):
    """Farthest points among the vectors, a round for each, and how well the nearest one tells a vector's label."""
    rows = tables.table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: x.cast("double")).alias("v"), "label")
    chosen = rows.orderBy("id").limit(1)
    apart = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, x: s + x)
    gaps = rows.withColumn("gap", F.lit(float("inf"))).withColumn("nearest", F.lit(None).cast("int"))
    for i in range(10):
        one = chosen.first()
        if one is None:
            break
        d = apart(F.col("v"), F.array(*map(F.lit, one["v"])))
        gaps = gaps.withColumn("nearest", F.when(d < F.col("gap"), one["label"]).otherwise(F.col("nearest"))).withColumn("gap", F.least("gap", d))
        chosen = gaps.orderBy(F.desc("gap"), "id").select("id", "v", "label").limit(1)
    return gaps.groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("nearest") == F.col("label")).alias("right"))


@query
def w10_classes(spark, sf_dir):
    labels = tables.table(spark, sf_dir, "labels").join(tables.table(spark, sf_dir, "documents").select("doc_id", "lang"), "doc_id")
    groups = labels.groupBy("lang", "quality").agg(F.count(F.lit(1)).alias("size")).select(F.lit(1).cast("long").alias("epoch"), digest.site_digest(F.concat("lang", F.col("quality").cast("string"))).alias("path_sig"), "size")
    return cluster.quota(groups, 20)


@query
def w11_passages(spark, sf_dir):
    lines = lambda t, c: tables.table(spark, sf_dir, t).select(F.explode(F.split(F.coalesce(c, F.lit("")), "\n")).alias("op")).filter("trim(op) <> ''").select("op", digest.site_digest(F.col("op")).alias("site"))
    return accuracy.coverage(lines("benchmark", "text"), lines("documents", "text"))


def _program_phases(spark, sf_dir, name, ranks=None):
    t, n = fx.program(spark, sf_dir, name, ranks)
    sigs = signature.path_signature(t)
    return engine.phases_of(sigs), sigs, n


def _table2(names):
    def run(spark, sf_dir):
        out = None
        for name in names:
            phases, sigs, n = _program_phases(spark, sf_dir, name)
            row = phase.counts(phases).crossJoin(sigs.agg(F.count_distinct("rank").alias("ranks"))).crossJoin(
                sigs.join(sigs.agg(F.max("marker").alias("marker")), "marker").agg(F.count_distinct("path_sig").alias("paths"))
            ).withColumn("program", F.lit(name))
            out = row if out is None else out.unionByName(row)
        return out

    return run


QUERIES |= {
    "w20_bt": _table2(["bt"]), "w21_lu": _table2(["lu"]), "w22_sp": _table2(["sp"]), "w23_ocean": _table2(["ocean"]), "w24_wavefront": _table2(["wavefront"]), "w25_lu_weak": _table2(["lu_weak"]),
    "w26_farm": _table2(["farm_126", "farm_251", "farm_501", "farm_1001"]),
}


@query
def w23_filter(spark, sf_dir):
    """The irregular program with all call parameters in its paths, and with those that vary at their call site filtered out."""
    t, _ = fx.program(spark, sf_dir, "ocean")
    calls = t.select("rank", "marker", "seq", "site", F.lit("turn").alias("key"), (F.col("seq") % 100).alias("value"))
    kept = params.auto_filter(calls, 1).select("rank", "marker", "seq", "value")
    out = None
    for filtered in (False, True):
        rows = t.join(kept, ["rank", "marker", "seq"], "left") if filtered else t.withColumn("value", F.col("seq") % 100)
        seen = rows.withColumn("site", digest.site_digest(F.concat_ws("|", "site", "value")))
        row = phase.counts(engine.phases_of(signature.path_signature(seen))).withColumn("filtered", F.lit(filtered))
        out = row if out is None else out.unionByName(row)
    return out


@query
def w27_strong(spark, sf_dir):
    """State counts under strong scaling, for every number of processes that the table has ranks for."""
    people, out = skeletons.customers(spark, sf_dir), None
    for name in ("bt", "lu", "sp"):
        for p in [p for p in (16, 64, 256, 1024) if p <= skeletons.largest_square(people)]:
            row = phase.counts(_program_phases(spark, sf_dir, name, p)[0]).select(F.lit(name).alias("program"), F.lit(p).cast("long").alias("p"), "c", "l", "at")
            out = row if out is None else out.unionByName(row)
    return out


def _lu(spark, sf_dir, ranks, **changes):
    """The stencil program without its fitted warm-up, on at most so many ranks."""
    people = skeletons.customers(spark, sf_dir)
    spec = replace(skeletons.PROGRAMS["lu"], warmup=0, **changes)
    t = skeletons.strided(skeletons.trace(spark, people, skeletons.largest_square(people, ranks), spec), spec)
    return engine.phases_of(signature.path_signature(t)), spec


def _by_markers(ranks):
    def run(spark, sf_dir):
        out = None
        for stride in (300, 100, 20, 5, 1):
            row = phase.counts(_lu(spark, sf_dir, ranks, stride=stride)[0]).select(F.lit(stride).cast("long").alias("stride"), "markers", "c", "l", "at")
            out = row if out is None else out.unionByName(row)
        return out

    return run


def _by_reclusterings(ranks):
    def run(spark, sf_dir):
        out = None
        for r in (1, 2, 10, 30):
            stops = tuple(range(10, 10 * (30 if r == 30 else r - 1) + 1, 10))
            row = phase.counts(_lu(spark, sf_dir, ranks, stride=1, barriers=stops)[0]).select(F.lit(r).cast("long").alias("r"), "markers", "c", "l", "at", "flushes")
            out = row if out is None else out.unionByName(row)
        return out

    return run


#: The sweeps on 16 ranks, and as the experiments have them: on 1024, or the largest square that the table has ranks for.
QUERIES |= {"sweep_markers": _by_markers(16), "w28_markers": _by_markers(1024), "sweep_recluster": _by_reclusterings(16), "w29_recluster": _by_reclusterings(1024)}


@query
def w29a_alternating(spark, sf_dir):
    t = skeletons.alternating(spark, skeletons.customers(spark, sf_dir), 1024)
    return phase.counts(engine.phases_of(signature.path_signature(t)))


@query
def w30_classes(spark, sf_dir):
    out = None
    for size, steps in (("A", 50), ("B", 100), ("C", 200), ("D", 300)):
        phases, spec = _lu(spark, sf_dir, 256, stride=1, iterations=steps)
        row = phase.counts(phases).select(F.lit(size).alias("size"), "markers", "c", "l", "at")
        out = row if out is None else out.unionByName(row)
    return out


@query
def w31_two_phase(spark, sf_dir):
    """A loop that all ranks run alike, then one with two branches, over the lines' quarters."""
    sigs = signature.path_signature(tables.two_phase(spark, sf_dir), order="canonical")
    return phase.machine(vote.tally(vote.changed(sigs)), end_call=True)


@query
def w32_nested(spark, sf_dir):
    """Loops of requests within loops of barriers, over the users' events."""
    return rsd.nest(tables.request_loops(spark, sf_dir))


#: Programs and their clusters whose ranks of one class differ in times alone; the irregular one is apart.
CLUSTERS = {"bt": 3, "lu": 9, "sp": 3, "wavefront": 9, "lu_weak": 9, "ocean": 3}


def _replay_of(name, ranks=256):
    def run(spark, sf_dir):
        n = skeletons.largest_square(skeletons.customers(spark, sf_dir), ranks)
        t, _ = fx.program(spark, sf_dir, name, n)
        app = replay.app_time(t).select(F.lit(name).alias("program"), F.lit(n).cast("long").alias("p"), F.col("total").alias("app"))
        every = replay.online_time(engine.unclustered(t)).select(F.col("total").alias("unclustered"))
        mine = replay.online_time(engine.online(t, engine.Options(k=CLUSTERS[name])).online).select(F.col("total").alias("online"), "events")
        return _accuracies(app, every, mine)

    return run


#: Replays of each program's online trace, on 256 ranks or the largest square that the table has; both denominators.
QUERIES |= {f"program_replay_{name}": _replay_of(name) for name in CLUSTERS}


@query
def program_space(spark, sf_dir):
    """Bytes that leads and others hold in each state, for the program of three columns on 256 ranks (the largest square where there are fewer)."""
    n = skeletons.largest_square(skeletons.customers(spark, sf_dir), 256)
    t, _ = fx.program(spark, sf_dir, "bt", n)
    sigs = signature.interval_signatures(t)
    phases = engine.phases_of(sigs)
    leads = fx.path_leads(cluster.at_clusterings(sigs, phases)).select("epoch", F.col("lead").alias("rank"))
    held = cost.space(phase.retained(t, phases, leads, "C"), phases)
    marked = held.join(leads.select("rank", F.lit(True).alias("is_lead")), "rank", "left").withColumn("is_lead", F.coalesce("is_lead", F.lit(False)))
    return marked.groupBy("is_lead", "state").agg(F.count_distinct("rank").alias("ranks"), F.sum("bytes").alias("bytes"))


@query
def program_space_compressed(spark, sf_dir):
    """Compressed bytes by method for that program: what a rank holds on average, and the merged trace at rank 0."""
    n = skeletons.largest_square(skeletons.customers(spark, sf_dir), 256)
    t, _ = fx.program(spark, sf_dir, "bt", n)
    run = engine.online(t, engine.Options(k=3))
    whole = cost.folded_bytes(engine.fold_segments(engine._whole(t)))
    out = None
    for name, held, trace in (("online", cost.folded_bytes(run.folded), run.online), ("finalize_only", whole, engine.finalize_only_trace(t, 3)), ("unclustered", whole, engine.unclustered(t))):
        mean = held.agg(F.count_distinct("rank").alias("ranks_with_bytes"), F.coalesce(F.sum("bytes"), F.lit(0)).alias("bytes"))
        row = mean.join(cost.row_bytes(trace).select(F.col("rows").alias("trace_rows"), F.col("bytes").alias("trace_bytes")), F.lit(True))
        row = row.select(F.lit(name).alias("method"), F.lit(n).cast("long").alias("p"), "ranks_with_bytes", F.round(F.col("bytes") / n, 3).alias("mean_bytes"), "trace_rows", "trace_bytes")
        out = row if out is None else out.unionByName(row)
    return out


@query
def overhead_counted(spark, sf_dir):
    """Operations counted on runs of the three methods, for the program of three columns under strong scaling."""
    people, out = skeletons.customers(spark, sf_dir), None
    for p in [p for p in (16, 64, 256, 1024) if p <= skeletons.largest_square(people)]:
        t, _ = fx.program(spark, sf_dir, "bt", p)
        by_state = cost.counted(engine.online(t, engine.Options(k=3)), 3).select(F.lit("online").alias("method"), "state", "markers", "signature", "vote", "clustering", "merge")
        lengths = engine.fold_segments(engine._whole(t)).groupBy("rank").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("n"), F.count(F.lit(1)).alias("p"))
        sites = t.select("rank", "site").distinct().agg(F.count(F.lit(1)).alias("sites"))
        zero = F.lit(0).cast("long")
        one = lengths.join(sites, F.lit(True))
        once = one.select(F.lit("finalize_only").alias("method"), F.lit("F").alias("state"), F.lit(1).cast("long").alias("markers"), F.col("sites").alias("signature"), zero.alias("vote"), F.lit(3 * 7).cast("long").alias("clustering"), cost.merge_ops(F.col("n"), F.lit(3)).alias("merge"))
        never = one.select(F.lit("unclustered").alias("method"), F.lit("F").alias("state"), F.lit(1).cast("long").alias("markers"), zero.alias("signature"), zero.alias("vote"), zero.alias("clustering"), cost.merge_ops(F.col("n"), F.col("p")).alias("merge"))
        row = by_state.unionByName(once).unionByName(never).withColumn("p", F.lit(p).cast("long"))
        out = row if out is None else out.unionByName(row)
    return out


@query
def program_overhead(spark, sf_dir):
    """Modelled operations on the longest path and in total, by size of the folded trace (the lines' sites at three grains), ranks (that orders are
    dealt to) and markers (the years or weeks of shipping): online (one clustering, one merge at the end), cluster once, merge all."""
    times = tables.line_markers(spark, sf_dir).select(F.explode(F.array("years", "weeks")).alias("markers"))
    grid = tables.line_sites(spark, sf_dir).select("n").crossJoin(tables.dealt(spark, sf_dir)).crossJoin(times)
    n, p, m, log_p, log_k = F.col("n"), F.col("p"), F.col("markers"), cost.levels(F.col("p")), cost.levels(F.lit(3))
    return grid.select(
        "n", "p", "markers", (m * (n + 2 * log_p) + n * log_p + 2 * n * n * log_k).alias("online"), (n + n * log_p + n * n * log_k).alias("finalize_only"), (n * n * log_p).alias("unclustered"),
        (m * p * (n + 2) + n * p + 2 * cost.merge_ops(n, F.lit(3))).alias("online_total"), cost.merge_ops(n, p).alias("unclustered_total"),
    )


@query
def marker_suggest(spark, sf_dir):
    """Which calendar unit serves best as an interval of the lines: by the share of lead intervals."""
    return markers.suggest({"year": fx.phases(spark, sf_dir, "f1"), "quarter": fx.phases(spark, sf_dir, "f2")}).withColumn("lead_share", F.round("lead_share", 6))


# --- supporting operators ---------------------------------------------------------------------------------------------------


@query
def scan_prune(spark, sf_dir):
    rows = tables.table(spark, sf_dir, "lineitem").filter(F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz"))
    return rows.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("l_suppkey").alias("ranks"))


@query
def ranks_markers_grid(spark, sf_dir):
    return vote.grid(fx.signatures(spark, sf_dir, "f2")).groupBy("marker").agg(F.count(F.lit(1)).alias("ranks"), F.count_if(F.col("path_sig").isNull()).alias("absent"))


@query
def asof_epoch(spark, sf_dir):
    """The marker of the latest clustering at or before each marker: an as-of join by a window over the union's order."""
    w = Window.orderBy("marker").rowsBetween(Window.unboundedPreceding, 0)
    return fx.phases(spark, sf_dir, "f2").select("marker", F.last(F.when(F.col("state") == "C", F.col("marker")), ignorenulls=True).over(w).alias("clustered_at"))


@query
def range_epoch(spark, sf_dir):
    """Events by the epoch whose span of days holds them: a range join on spans, one row for each epoch of the run, so small by nature."""
    spans = fx.phases(spark, sf_dir, "f4").groupBy("epoch").agg(F.min("marker").alias("low"), F.max("marker").alias("high"))
    day = tables.table(spark, sf_dir, "events").select(F.datediff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date")).cast("long").alias("day"))
    return day.join(spans, F.col("day").between(F.col("low"), F.col("high"))).groupBy("epoch").agg(F.count(F.lit(1)).alias("n"))


def _site_sets(spark, sf_dir):
    t = fx.trace(spark, sf_dir, "f2")
    ends = t.agg(F.min("marker").alias("a"), F.max("marker").alias("b")).first()
    return [t.filter(F.col("marker") == m).select("rank", "site") for m in (ends["a"], ends["b"])]


@query
def sites_intersect(spark, sf_dir):
    first, last = _site_sets(spark, sf_dir)
    return first.intersect(last)


@query
def sites_except(spark, sf_dir):
    first, last = _site_sets(spark, sf_dir)
    return first.distinct().exceptAll(last.distinct())


def _costs(spark, sf_dir):
    return fx.phases(spark, sf_dir, "f2").join(_paths(spark, sf_dir, "f2"), "marker").select("state", "action", "n")


@query
def cost_rollup(spark, sf_dir):
    return _costs(spark, sf_dir).rollup("state", "action").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("markers"))


@query
def cost_cube(spark, sf_dir):
    return _costs(spark, sf_dir).cube("state", "action").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("markers"))


@query
def state_pivot(spark, sf_dir):
    rows = fx.phases(spark, sf_dir, "f2")
    return rows.groupBy("epoch").pivot("state", ["AT", "C", "L"]).agg(F.count(F.lit(1))).fillna(0)


@query
def top_ranks_bytes(spark, sf_dir):
    held = fx.trace(spark, sf_dir, "f2").groupBy("rank").agg((F.count(F.lit(1)) * cost.EVENT_BYTES).alias("bytes"))
    return held.orderBy(F.desc("bytes"), "rank").limit(10)


def _windows(spark, sf_dir, **kw):
    rows = tables.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return streaming.window_signatures(rows, streaming=False, **kw)


@query
def tumbling_sig(spark, sf_dir):
    return _windows(spark, sf_dir)


@query
def sliding_sig(spark, sf_dir):
    return _windows(spark, sf_dir, width="6 days", slide="3 days", start="0 days")


@query
def session_phases(spark, sf_dir):
    """Sessions of a user: events less than two days apart."""
    rows = tables.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    spans = rows.groupBy(F.session_window("ts", "2 days").alias("w"), F.col("user_id").alias("rank")).agg(F.count(F.lit(1)).alias("n"), F.min("ts").alias("first"))
    return spans.select("rank", F.unix_micros("first").alias("first_us"), "n")


__all__ = ["QUERIES"]
