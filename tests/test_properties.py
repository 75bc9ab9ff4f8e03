"""Invariants, brute force and hazards."""

import itertools

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from phasetrace.functions import lineage
from phasetrace.functions.digest import site_digest
from phasetrace.operators import accuracy, cluster, cost, engine, phase, ranklist, replay, rsd, signature, vote
from phasetrace.plans import fixtures as fx
from phasetrace.plans.oracles import ORACLES
from phasetrace.plans.queries import QUERIES
from phasetrace.sources import skeletons, tables
from phasetrace.streaming import leads as stream_leads
from phasetrace.streaming import online as streaming


def brute_farthest(points, k):
    chosen = [0]
    while len(chosen) < min(k, len(points)):
        gaps = [(min(sum(abs(a - b) for a, b in zip(points[i], points[c])) for c in chosen), -i) for i in range(len(points)) if i not in chosen]
        chosen.append(-max(gaps)[1])
    return chosen


def test_choices_against_brute_force():
    rng = np.random.default_rng(0)
    for _ in range(40):
        points = rng.integers(0, 12, (int(rng.integers(2, 12)), 2)).astype(float)
        k = int(rng.integers(1, 5))
        assert sorted(cluster.farthest(points, k)) == sorted(brute_farthest(points.tolist(), k))
        total = lambda c: sum(min(abs(p - points[i]).sum() for i in c) for p in points)
        best = min(total(c) for c in itertools.combinations(range(len(points)), min(k, len(points))))
        assert total(cluster.medoid(points, k)) == pytest.approx(best)
        assert total(cluster.medoid(points, k, most=0)) <= total(cluster.farthest(points, k)) + 1e-9
        assert len(cluster.hierarchical(points, k)) == min(k, len(points))


@pytest.mark.parametrize("metric", ["l1", "l2", "linf"])
def test_metrics(spark, metric):
    rows = spark.createDataFrame([(1, 1, 0.0, 0.0, 0, 1), (1, 1, 3.0, 4.0, 1, 1)], "epoch long, path_sig long, src_sig double, dst_sig double, lead long, size long")
    want = {"l1": 7.0, "l2": 5.0, "linf": 4.0}[metric]
    assert cluster.distances(rows, metric).first().dist == want
    assert cluster._matrix(np.array([[0.0, 0.0], [3.0, 4.0]]), metric)[0, 1] == want


@pytest.fixture(scope="module")
def grid(spark):
    ranks = spark.range(144).select(F.col("id").alias("rank"))
    return cluster.at_marker(signature.interval_signatures(skeletons.trace(spark, ranks, 144, skeletons.Skeleton("lu", 9, 3))), 2).cache()


@pytest.mark.parametrize("k,radix", [(1, 2), (4, 2), (9, 2), (13, 4), (500, 2)])
def test_clusters_cover_and_partition(spark, grid, k, radix):
    leads, members = cluster.clusters(grid, k, radix=radix)
    rows = members.collect()
    assert sorted(r.rank for r in rows) == list(range(144))
    chosen = {r.lead for r in leads.collect()}
    assert {r.lead for r in rows} <= chosen and len(chosen) <= max(k, 9)
    assert all(r.lead == r.rank for r in rows if r.rank in chosen)
    assert cluster.check_coverage(grid, leads).first().uncovered == 0


@pytest.mark.parametrize("method", ["farthest", "medoid", "random", "hierarchical"])
def test_tree_equals_flat_grouping_when_k_is_large(spark, grid, method):
    leads, _ = cluster.clusters(grid, 1000, method)
    assert sorted(r.lead for r in leads.collect()) == sorted(r.lead for r in cluster.collapse(grid).collect())


def test_flat_farthest_matches_the_plain_choice(spark):
    rng = np.random.default_rng(7)
    rows = [(1, int(i % 2), float(rng.integers(0, 50)), float(rng.integers(0, 50)), i, 1) for i in range(40)]
    cands = spark.createDataFrame(rows, "epoch long, path_sig long, src_sig double, dst_sig double, lead long, size long")
    quotas = spark.createDataFrame([(1, 0, 5), (1, 1, 3)], "epoch long, path_sig long, quota long")
    got = {r.lead for r in cluster.flat_topk(cands, quotas).collect()}
    want = set()
    for path, k in ((0, 5), (1, 3)):
        part = pd.DataFrame([r for r in rows if r[1] == path], columns=["epoch", "path_sig", "src_sig", "dst_sig", "lead", "size"])
        want |= set(cluster.pick(part, k)["lead"])
    assert got == want


@pytest.mark.parametrize("n,k,radix,depth", [(1, 3, 2, 1), (6, 3, 2, 1), (7, 3, 2, 2), (1024, 9, 2, 7), (1000, 9, 4, 4), (0, 9, 2, 1)])
def test_depth_of_the_tree(n, k, radix, depth):
    assert cluster.tree_depth(n, k, radix) == depth


def test_digests_do_not_depend_on_partitioning(spark, sf):
    t = fx.trace(spark, sf, "f2")
    a = signature.interval_signatures(t).select("rank", "marker", "path_sig", "src_sig").exceptAll(signature.interval_signatures(t.repartition(13)).select("rank", "marker", "path_sig", "src_sig"))
    assert a.count() == 0


def test_means_agree(spark, sf):
    t = fx.trace(spark, sf, "f1")
    exact, running, split = (signature.endpoint_signatures(t, m).toPandas().sort_values(["rank", "marker"]) for m in ("exact", "running", "split"))
    for c in ("src_sig", "dst_sig"):
        assert np.allclose(exact[c], running[c], atol=1e-6) and np.allclose(exact[c], split[c], atol=1e-6)


def test_states_add_up_and_pending_key_covers_everything(spark, sf):
    for name in ("f1", "f2", "f3"):
        row = phase.counts(fx.phases(spark, sf, name)).first()
        assert row.c + row.l + row["at"] == row.markers
    # rank 1 alone calls b in the first interval; all agree in the next two
    rows = [(r, m, 1, "b" if (r, m) == (1, 1) else "a") for r in range(3) for m in (1, 2, 3)]
    t = spark.createDataFrame(rows, "rank long, marker long, seq long, op string").selectExpr("*", "ascii(op) * 1L AS site", "rank AS src", "rank AS dst", "5L AS dt")
    for key, covered in (("interval", 1), ("pending", 2)):
        run = engine.online(t, engine.Options(k=1, cluster_key=key, end_call=False))
        assert accuracy.coverage(t, run.online.filter("site is not null")).first().covered == covered


def test_end_call_clusters_what_is_pending(spark, sf, tmp_path):
    """A supplier without one kind of line in the last year ends the lead phase with a flush: the end call alone is left, and all ranks share it."""
    lines = f"SELECT * FROM '{sf}/lineitem.parquet' WHERE NOT (l_suppkey = 3 AND year(l_shipdate) = 2001 AND l_returnflag = 'R' AND l_linestatus = 'O')"
    duck = duckdb.connect()
    duck.execute(f"COPY ({lines}) TO '{tmp_path}/lineitem.parquet'")
    duck.execute(f"COPY (FROM '{sf}/supplier.parquet') TO '{tmp_path}/supplier.parquet'")
    for name in ("lineitem", "supplier"):
        duck.execute(f"CREATE VIEW {name} AS FROM '{tmp_path}/{name}.parquet'")
    assert fx.phases(spark, str(tmp_path), "f1").orderBy("marker").collect()[-1].action == "flush"
    for name in ("final_step", "online_steady"):
        got, want = QUERIES[name](spark, str(tmp_path)).toArrow(), duck.sql(ORACLES[name]).to_arrow_table()
        ordered = lambda t: sorted((tuple(r[c] for c in sorted(t.column_names)) for r in t.to_pylist()), key=str)
        assert ordered(got) == ordered(want)


def test_stride_width_and_other_options(spark):
    t = skeletons.two_phase(spark)
    plain = engine.online(t, engine.Options(k=2))
    wide = engine.online(t, engine.Options(k=2, width=64))
    assert [r.state for r in wide.phases.orderBy("marker").collect()] == [r.state for r in plain.phases.orderBy("marker").collect()]
    assert any(abs(r.path_sig) > 1 << 60 for r in wide.signatures.collect())
    half = engine.online(t, engine.Options(k=2, stride=2))
    assert [r.state for r in half.phases.orderBy("marker").collect()] == ["AT", "C", "AT", "C", "F"]
    assert replay.online_time(half.online).first().total == replay.app_time(t).first().total
    for options in (dict(over="raw"), dict(mean="split"), dict(mean="running"), dict(guard=True)):
        run = engine.online(t, engine.Options(k=2, **options))
        assert [r.state for r in run.phases.orderBy("marker").collect()] == [r.state for r in plain.phases.orderBy("marker").collect()]
    for bad in (dict(electorate="leads", cluster_key="pending"), dict(electorate="leads", policy="listing"), dict(order="?")):
        with pytest.raises(ValueError):
            engine.Options(**bad)


def test_ranks_that_do_the_same_collapse(spark):
    ranks = spark.range(1024).select(F.col("id").alias("rank"))
    for classes in (3, 9):
        t = skeletons.trace(spark, ranks, 1024, skeletons.Skeleton("x", classes, 2))
        assert cluster.collapse(cluster.at_marker(signature.interval_signatures(t), 2)).count() == classes


def test_wide_digests_wrap(spark):
    from phasetrace.functions.digest import weighted

    rows = spark.range(40).select(F.col("id").cast("string").alias("op"), (F.col("id") + 1).alias("n")).select(site_digest(F.col("op"), 64).alias("site"), "n")
    for r in rows.withColumn("w", weighted(F.col("site"), F.col("n"), 64)).collect():
        want = (r.site * (r.n % 10 + 1)) % 2**64
        assert r.w == (want - 2**64 if want >= 2**63 else want)


def test_stream_goes_on_after_a_restart(spark, tmp_path):
    rows = {0: [(0, 1, 5), (1, 1, 5)], 1: [(0, 2, 5), (1, 2, 5)], 2: [(0, 3, 5), (1, 3, 5)], 3: [(0, 4, 5), (1, 4, 6)]}
    frames = {b: spark.createDataFrame(r, "rank long, marker long, path_sig long") for b, r in rows.items()}
    for b, frame in frames.items():
        streaming.PhaseStep(str(tmp_path))(frame, b)  # a new process each time
        if b == 2:
            streaming.PhaseStep(str(tmp_path))(frame, b)  # and a batch that comes again
    assert [(r.state, r.action) for r in streaming.PhaseStep(str(tmp_path)).phases(spark).orderBy("marker").collect()] == [("AT", "trace"), ("C", "cluster"), ("L", "silent"), ("AT", "flush")]


def test_natural_workloads_without_sql(spark, sf):
    table = spark.read.parquet(f"{sf}/embeddings.parquet").orderBy("vec_id").collect()
    points, labels = np.array([r.embedding for r in table], dtype=float), [r.label for r in table]
    chosen = brute_farthest(points[:, :].tolist(), 10)
    near = [labels[min(chosen, key=lambda c: abs(p - points[c]).sum())] for p in points]
    vectors = {r.label: (r.n, r.right) for r in QUERIES["w9_vectors"](spark, sf).collect()}
    assert vectors == {x: (labels.count(x), sum(a == b == x for a, b in zip(near, labels))) for x in set(labels)}
    roles = {}
    for r in fx.trace(spark, sf, "conv").orderBy("rank", "seq").collect():
        roles.setdefault(r["rank"], []).append(r.op)
    loops = QUERIES["w6_loops"](spark, sf).collect()
    assert sum(r.conversations for r in loops) == len(roles) and len(loops) <= len({tuple(x) for x in roles.values()})
    stacks = QUERIES["w8_stacks"](spark, sf).collect()
    tags = {}
    for r in QUERIES["tag_stack"](spark, sf).collect():
        assert r.depth >= 1
        tags.setdefault(r["rank"], []).append(r)
    assert {r["rank"]: r.n for r in stacks} == {k: len(v) for k, v in tags.items()} and all(r.plain <= r.deep for r in stacks)
    sweep = {r.selector: r for r in QUERIES["selector_sweep"](spark, sf).collect()}
    assert set(sweep) == {"farthest", "medoid", "random", "hierarchical"} and sweep["medoid"].spread <= sweep["random"].spread + 1e-6


@pytest.mark.parametrize("options", [dict(), dict(policy="listing"), dict(electorate="leads"), dict(cluster_key="pending"), dict(selector="medoid", quota="floor", fold=False), dict(end_call=False)])
def test_option_matrix(spark, options):
    run = engine.online(skeletons.two_phase(spark), engine.Options(k=2, **options))
    assert run.online.count() > 0
    for e in {r.epoch for r in run.members.select("epoch").distinct().collect()}:
        assert run.members.filter(F.col("epoch") == e).count() == 4


def test_replay_of_leads_is_exact_for_alike_ranks(spark):
    t = skeletons.two_phase(spark).filter("marker <= 4")
    keyed = cluster.at_clusterings(signature.interval_signatures(t), engine.phases_of(signature.path_signature(t)))
    sizes = fx.path_leads(keyed)
    app = replay.app_time(t).first()
    lead = replay.lead_time(t.join(sizes.select("epoch", F.col("lead").alias("rank")), "rank"), sizes).first()
    assert (app.total, app.longest, app.events) == (lead.total, lead.longest, lead.events)


def test_non_leads_hold_nothing_in_lead_phases(spark, sf):
    rows = QUERIES["space_by_rank"](spark, sf).collect()
    leads = {r.lead for r in fx.path_leads(fx.clustered(spark, sf, "f1")).collect()}
    quiet = {r.rank: r.events for r in rows if r.state == "L" and r.rank not in leads}
    loud = {r.rank: r.events for r in rows if r.state == "L" and r.rank in leads}
    assert max(quiet.values()) < min(loud.values())  # the interval after C is still traced by all


def test_directions(spark, sf):
    ops = QUERIES["merge_ops"](spark, sf).orderBy("p").collect()
    assert len({r.leads for r in ops}) == 1 and [r.unclustered for r in ops] == sorted(r.unclustered for r in ops)
    assert all(r.leads <= r.unclustered for r in ops if r.p >= 16) and ops[-1].unclustered >= 100 * ops[-1].leads
    assert QUERIES["space_ratio"](spark, sf).first().ratio < 1
    r = QUERIES["sweep_recluster"](spark, sf).orderBy("r").collect()
    assert [x.c for x in r] == [1, 2, 10, 30] and (r[-1]["at"], r[-1].flushes, r[-1].l) == (60, 30, 210)
    marks = QUERIES["sweep_markers"](spark, sf).orderBy("markers").collect()
    assert [x.markers for x in marks] == [1, 3, 15, 60, 300]


def test_hazards(spark):
    schema = "rank long, marker long, path_sig long"
    one = spark.createDataFrame([(0, 1, 0), (0, 2, 0), (0, 3, 0)], schema)
    assert [r.state for r in phase.machine(vote.tally(vote.changed(one))).orderBy("marker").collect()] == ["AT", "C", "L"]
    absent = spark.createDataFrame([(0, 1, 5), (0, 2, 5), (0, 3, 5), (1, 1, 5), (1, 3, 5)], schema)
    assert [r.n_changed for r in vote.tally(vote.changed(absent)).orderBy("marker").collect()] == [2, 1, 1]
    empty = spark.createDataFrame([], schema)
    assert phase.machine(vote.tally(vote.changed(empty))).count() == 0
    for policy in ("narrative", "listing"):
        assert phase.machine(vote.tally(vote.changed(one.filter("marker = 1"))), policy).first().state == "AT"


def test_votes_without_a_grid(spark):
    rng = np.random.default_rng(11)
    for _ in range(4):
        rows = [(int(r), int(m) * 3, int(rng.integers(0, 2))) for r in range(9) for m in range(7) if rng.random() < 0.7]
        sigs = spark.createDataFrame(rows, "rank long, marker long, path_sig long")
        assert sorted(vote.count(sigs).collect()) == sorted(vote.tally(vote.changed(sigs)).collect())
    empty = sigs.limit(0)
    assert vote.count(empty).count() == 0


def test_lead_electorate_ignores_other_ranks(spark):
    rows = [(r, m, 7 if not (r == 1 and m >= 4) else 8) for r in range(2) for m in range(1, 7)]
    changes = vote.changed(spark.createDataFrame(rows, "rank long, marker long, path_sig long"))
    leads = {m: [0] for m in range(1, 7)}
    assert [r.state for r in phase.leads_only(changes, leads).orderBy("marker").collect()] == ["AT", "C", "L", "L", "L", "L"]
    assert [r.state for r in phase.leads_only(changes, leads, "all").orderBy("marker").collect()] == ["AT", "C", "L", "AT", "C", "L"]


def test_stream_agrees_with_batch(spark, sf):
    got = {r.marker: (r.ranks, r.path_xor, r.events) for r in QUERIES["stream_parity"](spark, sf).collect()}
    batch = QUERIES["tumbling_sig"](spark, sf).groupBy("marker").agg(F.count(F.lit(1)).alias("ranks"), F.bit_xor("path_sig").alias("x"), F.sum("n").alias("n")).collect()
    want = {r.marker: (r.ranks, r.x, r.n) for r in batch}
    assert set(want) - set(got) == {max(want)}  # no event pushes the watermark past the last window
    assert all(want[m] == v for m, v in got.items())


def test_state_of_last_signatures(spark, tmp_path):
    rows = [(0, 1, 5), (1, 1, 6), (0, 2, 5), (1, 2, 7)]
    spark.createDataFrame(rows, "rank long, marker long, path_sig long").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("rank long, marker long, path_sig long").parquet(str(tmp_path / "in"))
    q = streaming.last_changes(stream).writeStream.format("memory").queryName("changes").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert {tuple(r) for r in spark.table("changes").collect()} == {(0, 1, 1), (1, 1, 1), (0, 2, 0), (1, 2, 1)}


def test_structure_and_ratio(spark, sf):
    t = fx.trace(spark, sf, "conv")
    back = rsd.expand(rsd.nest(t)).select("rank", "seq", "site")
    assert back.exceptAll(t.select("rank", "seq", "site")).count() == 0 and back.count() == t.count()
    assert cost.asymptotic(spark, [(8, 1024, 9, 1)]).first().vote == 10.0


def without(sf, folder, condition):
    """A copy of the tables' lines without those that meet the condition."""
    duckdb.connect().execute(f"COPY (SELECT * FROM '{sf}/lineitem.parquet' WHERE NOT ({condition})) TO '{folder}/lineitem.parquet'")
    return str(folder)


def test_cost_model_follows_the_lines(spark, sf, tmp_path):
    fewer = without(sf, tmp_path, "l_returnflag = 'R' OR l_orderkey % 64 = 5 OR year(l_shipdate) < 1998")
    grid = lambda folder: {(r.n, r.r, r.p) for r in QUERIES["asymptotic"](spark, folder).collect()}
    assert {n for n, _, _ in grid(fewer)} == {4, 28} and {n for n, _, _ in grid(sf)} == {6, 42}
    assert max(r for _, r, _ in grid(fewer)) < max(r for _, r, _ in grid(sf)) and {p for _, _, p in grid(fewer)} > {16, 63}


def test_merge_comparisons_follow_the_lines(spark, sf, tmp_path):
    fewer = without(sf, tmp_path, "l_returnflag = 'R' OR l_orderkey % 64 = 5")
    rows = QUERIES["merge_ops"](spark, fewer).orderBy("p").collect()
    assert [(r.p, r.unclustered, r.leads) for r in rows][:2] == [(16, 16 * 15, 16 * 8), (63, 16 * 62, 16 * 8)]


def test_two_phases_follow_the_lines(spark, sf, tmp_path):
    states = lambda folder: "".join(r.state[0] for r in QUERIES["w31_two_phase"](spark, folder).orderBy("marker").collect())
    assert states(sf) == 2 * ("AC" + 12 * "L") + "F"
    fewer = without(sf, tmp_path, "l_shipdate >= '1999-01-01' OR (l_suppkey % 4 = 1 AND l_returnflag = 'A' AND year(l_shipdate) = 1996)")
    assert states(fewer) == "ACLL" + "ACLL" + "ACLLLL" + "AC" + "F"


def test_nested_loops_hold_every_event(spark, sf):
    """Unfolded, each user's rows are the events in order, a purchase with its barrier; they fold, and loops stand within loops."""
    send, recv, barrier = (r.d for r in spark.createDataFrame([(0, "send"), (1, "recv"), (2, "barrier")], "i int, op string").select("i", site_digest(F.col("op")).alias("d")).orderBy("i").collect())
    want = {}
    for r in spark.read.parquet(f"{sf}/events.parquet").orderBy("ts", "event_id").collect():
        want.setdefault(r.user_id, []).extend([send, recv, barrier] if r.event_type == "purchase" else [send, recv])
    rows = QUERIES["w32_nested"](spark, sf).orderBy("rank", "pos").collect()
    got = {u: rsd.unfold([(r.depth, r.reps, r.site) for r in rows if r["rank"] == u]) for u in want}
    assert got == want and {r["rank"] for r in rows} == set(want)
    assert sum(r.mult for r in rows if r.site is not None) == sum(map(len, want.values())) and len(rows) < 0.7 * sum(map(len, want.values()))
    assert max(r.depth for r in rows) >= 2


STRUCTURE = ["segment", "pos", "depth", "reps", "mult", "site", "op", "n_ranks", "ranks", "times"]


def structure(trace):
    """Rows of an online trace with segments numbered from 1."""
    rows = [(r.segment, r.pos, r.depth, r.reps, r.mult, r.site, r.op, r.n_ranks, tuple(tuple(x) for x in r.ranks), r.times) for r in trace.select(*STRUCTURE).collect()]
    number = {s: i for i, s in enumerate(sorted({r[0] for r in rows}), 1)}
    return sorted((number[r[0]], *r[1:]) for r in rows)


def closed_regions(spark, sf):
    """The regions' trace without the last day, which no watermark closes."""
    trace = tables.regional(spark, sf)
    return trace.filter(F.col("marker") < trace.agg(F.max("marker")).first()[0])


def test_streamed_trace_agrees_with_batch(spark, sf):
    assert not QUERIES["stream_online"](spark, sf).collect()  # with so few events no day is like the one before
    sf = sf.replace("sf0.001", "sf0.01")
    got = QUERIES["stream_online"](spark, sf).select("gseg", "times", "epoch", "pos", "reps", "site", "op", "n_ranks", "ranks").collect()
    want = engine.online(closed_regions(spark, sf), engine.Options(order="none", end_call=False)).online
    want = want.select("gseg", "times", "epoch", "pos", "reps", "site", "op", "n_ranks", ranklist.text(F.col("ranks")).alias("ranks")).collect()
    assert got and sorted(map(tuple, got)) == sorted(map(tuple, want))


def made_events(spark):
    """Six ranks over twelve days: alike for days, then otherwise, and ranks 4 and 5 with paths of their own for a while."""
    rows, n = [], 0
    for day in range(1, 13):
        for rank in range(6):
            ops = ["a", "b", "a"] if day <= 4 else ["b", "c"] if day <= 7 or rank < 4 else ["c", "d", "d"]
            for i, op in enumerate(ops):
                n += 1
                rows.append((n, day * 86400 + i * 60 + rank, rank, op, rank, rank + 1 + (i if rank == 2 else 0)))
    return spark.createDataFrame(rows, "n long, t long, rank long, op string, src long, dst long").withColumn("ts", F.timestamp_seconds("t"))


def test_streamed_leads_go_on_after_a_restart(spark, tmp_path):
    events = made_events(spark)
    sites = lineage.cut(stream_leads.window_sites(events, "1 day", streaming=False))
    options = engine.Options(k=3, order="none", end_call=False)
    for batch, days in enumerate([(1, 2, 3), (4, 5), (), (6, 7, 8, 9), (10,), (11, 12)]):
        for _ in range(2 if batch in (1, 3) else 1):  # two batches come again
            stream_leads.LeadStep(str(tmp_path), options)(sites.filter(F.col("marker").isin(*days) if days else F.lit(False)), batch)  # a new process each time
    step = stream_leads.LeadStep(str(tmp_path), options)
    trace = tables.as_trace(events, F.col("rank"), F.floor(F.col("t") / 86400), [F.col("n")], F.col("op"), F.col("src"), F.col("dst"), F.unix_micros("ts"))
    run = engine.online(trace, options)
    assert [tuple(r) for r in step.phases(spark).select("marker", "state", "epoch").orderBy("marker").collect()] == [tuple(r) for r in run.phases.select("marker", "state", "epoch").orderBy("marker").collect()]
    assert structure(step.online(spark, finish=True)) == structure(run.online)
    last = run.members.groupBy().agg(F.max("epoch")).first()[0]
    assert sorted(map(tuple, step.members(spark).select("epoch", "rank", "lead").collect())) == sorted(map(tuple, run.members.filter(F.col("epoch") == last).select("epoch", "rank", "lead").collect()))
    assert all(sum(b.n for b in r.hist) == r.mult * r.times * len(r.leads) or r.n_ranks > len(r.leads) for r in step.online(spark).collect())
    with pytest.raises(ValueError):
        stream_leads.LeadStep(str(tmp_path), engine.Options())
