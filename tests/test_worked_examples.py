"""Worked examples and timelines."""

import random

import pytest
from pyspark.sql import functions as F

from phasetrace.functions import digest
from phasetrace.operators import accuracy, cluster, endpoint, engine, merge, phase, ranklist, rsd, signature, vote
from phasetrace.plans import fixtures as fx
from phasetrace.plans.queries import QUERIES
from phasetrace.sources import skeletons


def states(df):
    return [("AT*" if r.action == "flush" else r.state) for r in df.orderBy("marker").collect()]


def votes_of(spark, changed):
    return spark.createDataFrame([(i + 1, n) for i, n in enumerate(changed)], "marker long, n_changed long")


TIMELINE = [100, 1, 0, 1, 2, 1, 0, 0, 0, 1, 1, 0, 0, 0, 0, 1, 1, 0, 0, 0, 1, 1, 0, 1, 1, 0, 1, 20]


def test_steady_run(spark, sf):
    assert states(fx.phases(spark, sf, "f1")) == ["AT", "C", "L", "L", "L", "L", "L"]
    assert {r.path_sig for r in fx.signatures(spark, sf, "f1").collect()} == {3756064073739217304}


def test_narrative_timeline(spark):
    want = "AT AT C AT AT AT C L L AT* AT C L L L AT* AT C L L AT* AT C AT AT C AT AT".split()
    assert states(phase.machine(votes_of(spark, TIMELINE))) == want


def test_listing_timeline(spark):
    got = phase.machine(votes_of(spark, TIMELINE), "listing").groupBy("action").count().collect()
    assert {r["action"]: r["count"] for r in got} == {"cluster": 6, "flush": 3, "silent": 7, "trace": 12}


def test_policies_differ_on_two_phases(spark):
    votes = vote.tally(vote.changed(signature.path_signature(skeletons.two_phase(spark))))
    assert [r.action for r in phase.machine(votes).orderBy("marker").collect()] == ["trace", "cluster", "silent", "silent", "flush", "cluster", "silent", "silent"]
    listing = phase.machine(votes, "listing").orderBy("marker").collect()
    assert [r.action for r in listing] == ["trace", "cluster", "silent", "silent", "flush", "silent", "silent", "silent"]
    assert [r.stale for r in listing] == [False] * 5 + [True] * 3


def test_two_phase_run_has_two_leads(spark):
    run = engine.online(skeletons.two_phase(spark), engine.Options(k=1))
    leads = {(r.epoch, r.lead) for r in run.leads.collect()}
    assert {r.state for r in run.phases.collect()} == {"AT", "C", "L", "F"}
    assert {lead for epoch, lead in leads if epoch == 1} == {0} and {lead for epoch, lead in leads if epoch == 2} == {0, 1}
    members = {(r.epoch, r.rank): r.lead for r in run.members.collect()}
    assert [members[2, r] for r in range(4)] == [0, 1, 0, 1]
    sites = accuracy.coverage(skeletons.two_phase(spark), run.online.filter("site is not null")).first()
    assert sites.coverage == 1


def test_nested_loops_fold_to_two_descriptors(spark):
    rows = [tuple(r) for r in rsd.nest(skeletons.nested_loops(spark)).orderBy("pos").select("depth", "reps", F.col("site").isNotNull()).collect()]
    assert rows == [(0, 1000, False), (1, 100, False), (2, 1, True), (2, 1, True), (1, 1, True)]


@pytest.mark.parametrize("name", ["bt", "lu", "sp", "ocean", "wavefront", "lu_weak"])
def test_program_states(spark, sf, name):
    want = {"bt": (1, 8, 1, 3), "lu": (1, 11, 3, 9), "sp": (1, 21, 3, 3), "ocean": (1, 16, 3, 3), "wavefront": (1, 7, 2, 9), "lu_weak": (1, 8, 1, 9)}[name]
    row = QUERIES[{"bt": "w20_bt", "lu": "w21_lu", "sp": "w22_sp", "ocean": "w23_ocean", "wavefront": "w24_wavefront", "lu_weak": "w25_lu_weak"}[name]](spark, sf).first()
    assert (row.c, row.l, row["at"], row.paths) == want


def test_leads_of_a_column_grid(spark):
    ranks = spark.range(256).select(F.col("id").alias("rank"))
    spec = skeletons.Skeleton("bt", 3, 4)
    keyed = cluster.at_marker(signature.interval_signatures(skeletons.trace(spark, ranks, 256, spec)), 2)
    leads, members = cluster.clusters(keyed, 3)
    assert sorted(r.lead for r in leads.collect()) == [0, 1, 15] and members.count() == 256


def test_irregular_loops_need_the_filter(spark, sf):
    rows = {r.filtered: r for r in QUERIES["w23_filter"](spark, sf).collect()}
    assert rows[True].c == 1 and rows[False].c == 0


def test_rank_lists():
    assert ranklist.encode([0, 1, 2, 3, 4, 5]) == [(1, 0, ((6, 1),))]
    assert ranklist.encode([5]) == [(1, 5, ((1, 0),))]
    inner = [r * 32 + c for r in range(1, 31) for c in range(1, 31)]
    assert ranklist.encode(inner) == [(2, 33, ((30, 1), (30, 32)))]
    rng = random.Random(4)
    for _ in range(200):
        ranks = sorted(rng.sample(range(60), rng.randint(1, 40)))
        entries = ranklist.encode(ranks)
        assert ranklist.decode(entries) == ranks
        assert [r for r in range(-2, 62) if ranklist.contains(entries, r)] == ranks
    assert ranklist.decode(ranklist.union([(1, 0, ((3, 2),))], [(1, 1, ((2, 2),))])) == [0, 1, 2, 3, 4]


def test_fold_is_lossless():
    rng = random.Random(1)
    for _ in range(200):
        x = []
        for _ in range(rng.randint(1, 6)):
            body = [rng.choice("abc") for _ in range(rng.randint(1, 4))]
            x += body * rng.randint(1, 5)
        assert rsd.unfold(rsd.fold(x)) == x
    assert rsd.fold(list("ab" * 50)) == [(0, 50, None), (1, 1, "a"), (1, 1, "b")]


def test_alignment_keeps_both_orders():
    a = [(0, 1, 1, s, (0,)) for s in (1, 2, 3, 5)]
    b = [(0, 1, 1, s, (1,)) for s in (1, 3, 4, 5)]
    merged = merge.align(a, b)
    assert [x[3] for x in merged if 0 in x[4]] == [1, 2, 3, 5] and [x[3] for x in merged if 1 in x[4]] == [1, 3, 4, 5]
    assert [x[3] for x in merged if len(x[4]) == 2] == [1, 3, 5]
    assert merge.align(a, []) == a and merge.align([], b) == b


def test_cancellation_shows_with_the_guard(spark):
    row = spark.range(2).select(digest.site_digest(F.lit("x")).alias("s"), F.when(F.col("id") == 0, 1).otherwise(11).alias("n")).agg(F.bit_xor(digest.weighted(F.col("s"), F.col("n"))).alias("x")).first()
    assert row.x == 0
    frames = spark.range(1).select(F.array(F.lit("f"), F.lit("f")).alias("f"))
    assert frames.select(digest.stack_signature(F.col("f"))).first()[0] == 0
    assert frames.select(digest.stack_signature(F.col("f"), depth_aware=True)).first()[0] != 0


def test_peers_wrap_round(spark):
    row = spark.range(1).select(endpoint.to_relative(F.lit(0), F.lit(7), 8).alias("r"), endpoint.to_absolute(F.lit(0), F.lit(7), 8).alias("a"), endpoint.to_relative(F.lit(5), F.lit(2), 8, wrap=False).alias("s")).first()
    assert (row.r, row.a, row.s) == (7, 7, -3)


def test_accuracy_of_nothing(spark):
    rows = spark.createDataFrame([(0, 5), (10, 9), (10, 10)], "t long, u long").select(accuracy.replay(F.col("t"), F.col("u")).alias("a")).collect()
    assert [r.a for r in rows] == [None, 0.9, 1.0]
