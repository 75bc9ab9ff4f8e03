"""How the measures move with the parameters, and what leaves and enters files, streams and SQL."""

import pytest
from pyspark.sql import functions as F

from phasetrace.functions import sqlfunctions
from phasetrace.operators import engine, replay, rsd
from phasetrace.plans import fixtures as fx
from phasetrace.plans.queries import QUERIES
from phasetrace.sources import files, skeletons
from phasetrace.streaming import online as streaming


@pytest.mark.parametrize("program", ["lu", "wavefront", "ocean"])
def test_replay_of_programs(spark, sf, program):
    r = QUERIES[f"program_replay_{program}"](spark, sf).first()
    assert r.unclustered == pytest.approx(r.app, rel=0.02 if program == "ocean" else 1e-9) and 0.85 < r.accuracy_app < 1 and 0.85 < r.accuracy < 1


def test_online_trace_replays_alone(spark):
    t = skeletons.two_phase(spark)
    run = engine.online(t, engine.Options(k=2))
    app, mine = replay.app_time(t).first(), replay.online_time(run.online).first()
    assert (mine.total, mine.events) == (app.total, app.events + 4)  # and an end call for each rank
    ranks = {r["rank"]: (r.t, r.events) for r in replay.online_by_rank(run.online).collect()}
    assert sorted(ranks) == [0, 1, 2, 3] and sum(x for x, _ in ranks.values()) == app.total and sum(n for _, n in ranks.values()) == mine.events
    last = run.online.filter("op = 'end_call'").first()
    assert (last.n_ranks, last.epoch, last.peer) == (4, 3, 0) and run.phases.filter("state = 'F'").count() == 1
    loop = run.online.filter("segment = 1 and site is not null").collect()
    assert {(r.op, r.mult, r.times) for r in loop} == {(f"first_{i}", 2, 1) for i in (1, 2, 3)}
    assert {(r.peer is None) for r in loop} == {False} or all(r.n_ranks == 4 for r in loop)


def test_equal_segments_add_up(spark):
    """Three equal flushes in a row are one segment three times, and replay in full."""
    t = skeletons.alternating(spark, spark.range(4).select(F.col("id").alias("rank")), 4, 12)
    same = t.withColumn("op", F.lit("a")).withColumn("site", F.lit(5).cast("long"))
    run = engine.online(same, engine.Options(k=1, end_call=False))
    assert replay.online_time(run.online).first().total == replay.app_time(same).first().total
    rows = merge_rows(spark)
    assert [(r.gseg, r.times) for r in rows] == [(1, 3), (2, 1)] and [r.hist[0].total for r in rows] == [60, 7]


def merge_rows(spark):
    from phasetrace.operators import merge

    folded = spark.createDataFrame([(s, 1, 0, 1, 0, 2, 2, 9) for s in (1, 2, 3)] + [(4, 1, 0, 1, 0, 1, 1, 9)], "segment long, epoch long, rank long, pos long, depth int, reps long, mult long, site long")
    events = spark.createDataFrame([(s, 0, 9, "x", 0, 10) for s in (1, 2, 3) for _ in range(2)] + [(4, 0, 9, "x", 0, 7)], "segment long, rank long, site long, op string, dst long, dt long")
    members = spark.createDataFrame([(1, 0, 0)], "epoch long, rank long, lead long")
    return merge.online_trace(folded, members, events).orderBy("gseg").collect()


def test_counted_operations(spark, sf):
    rows = QUERIES["overhead_counted"](spark, sf).collect()
    total = lambda p, m: sum(r.signature + r.vote + r.clustering + r.merge for r in rows if (r.p, r.method) == (p, m))
    merges = lambda p, m: sum(r.merge for r in rows if (r.p, r.method) == (p, m))
    assert merges(16, "online") == merges(64, "online") and merges(64, "unclustered") > 3 * merges(16, "unclustered")
    assert total(64, "finalize_only") < total(64, "online")


def test_compressed_space(spark, sf):
    rows = {r.method: r for r in QUERIES["program_space_compressed"](spark, sf).collect()}
    assert rows["online"].ranks_with_bytes == 3 and rows["unclustered"].ranks_with_bytes == rows["unclustered"].p
    assert rows["online"].mean_bytes < 0.2 * rows["unclustered"].mean_bytes


def test_space_of_a_program(spark, sf):
    rows = {(r.is_lead, r.state): r.bytes for r in QUERIES["program_space"](spark, sf).collect()}
    assert (False, "L") not in rows and rows[True, "L"] > 0


def test_overheads(spark, sf):
    rows = {(r.n, r.p, r.markers): r for r in QUERIES["program_overhead"](spark, sf).collect()}
    sizes, ranks, (few, many) = (sorted({k[i] for k in rows}) for i in range(3))
    lines = spark.read.parquet(f"{sf}/lineitem.parquet")
    kinds = [lines.select("l_returnflag", "l_linestatus", *more).distinct().count() for more in ([], ["l_linenumber"], ["l_quantity"])]
    assert sizes == sorted(kinds) and ranks == sorted(lines.selectExpr(f"l_orderkey % {d} AS r").distinct().count() for d in (16, 64, 256, 1024))
    assert few == lines.selectExpr("year(l_shipdate) AS y").distinct().count() and len(rows) == 24
    for (n, p, m), r in rows.items():
        assert r.online > r.finalize_only  # several markers cost more than one clustering
        if m == few:
            assert rows[n, p, many].online > r.online
    assert rows[sizes[0], ranks[0], few].unclustered < rows[sizes[0], ranks[0], few].online  # tiny traces on few ranks
    assert rows[sizes[-1], ranks[-1], few].unclustered_total > 30 * rows[sizes[-1], ranks[-1], few].online_total
    ratio = [rows[sizes[-1], p, few].unclustered_total / rows[sizes[-1], p, few].online_total for p in ranks]
    assert ratio == sorted(ratio)


def test_sketch_counts_everything(spark, sf):
    rows = QUERIES["delta_hist_approx"](spark, sf).collect()
    exact = QUERIES["delta_hist"](spark, sf).groupBy("rank", "marker", "site").agg(F.sum("n").alias("n")).collect()
    assert {(r.rank, r.marker, r.site): r.n for r in rows} == {(r.rank, r.marker, r.site): float(r.n) for r in exact}


def test_baselines_cover_all_sites(spark):
    t = skeletons.two_phase(spark)
    sites = {r.site for r in t.select("site").distinct().collect()}
    for merged in (engine.unclustered(t), engine.finalize_only_trace(t, 2)):
        rows = merged.filter("site is not null").collect()
        assert {r.site for r in rows} == sites
        assert sum(r.n for r in {x for row in rows for x in row.ranks}) >= 4 and max(r.n_ranks for r in rows) == 4


def test_suggested_marker(spark, sf):
    shares = {r.candidate: r.lead_share for r in QUERIES["marker_suggest"](spark, sf).collect()}
    assert set(shares) == {"year", "quarter"}


@pytest.mark.parametrize("form", ["parquet", "csv", "json"])
def test_traces_survive_files(spark, sf, tmp_path, form):
    t = fx.trace(spark, sf, "f2")
    files.write_trace(t, str(tmp_path / form), form)
    back = files.read_trace(spark, str(tmp_path / form), form)
    assert back.count() == t.count() and back.exceptAll(t.select(back.columns)).count() == 0


def test_runs_are_written(spark, tmp_path):
    run = engine.online(skeletons.two_phase(spark), engine.Options(k=1))
    files.write_run(run, str(tmp_path))
    assert files.read_online(spark, str(tmp_path)).count() == run.online.count()


def test_sql_functions(spark):
    sqlfunctions.register(spark)
    row = spark.sql("SELECT site_digest('abc') AS d, stack_signature(array('f', 'g')) AS s, path_weight(11) AS w").first()
    assert row.d == 72080724648076539 and row.w == 2 and row.s != 0
    rows = rsd.fold([1, 2, 1, 2, 3])
    depth, reps, site = zip(*rows)
    frame = spark.createDataFrame([(list(depth), list(reps), list(site))], "depth array<int>, reps array<bigint>, site array<bigint>")
    frame.createOrReplaceTempView("folded")
    got = spark.sql("SELECT e.seq, e.site FROM folded, LATERAL expand_descriptors(depth, reps, site) e ORDER BY seq").collect()
    assert [r.site for r in got] == [1, 2, 1, 2, 3]


def test_late_events_are_counted_and_retries_dropped(spark, tmp_path):
    rows = [(i, f"2024-01-0{d} 0{i % 9}:00:00", 1, "view", 1.0, "{}") for d in (1, 8) for i in range(d * 10, d * 10 + 3)]
    late = [(900, "2024-01-01 05:00:00", 1, "click", 1.0, "{}")]
    for n, part in enumerate((rows, rows[-1:] + late)):
        frame = spark.createDataFrame(part, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
        frame.coalesce(1).write.mode("append").parquet(str(tmp_path / f"in{n}"))
    folder = tmp_path / "in"
    folder.mkdir()

    def feed(n):
        for i, f in enumerate(sorted((tmp_path / f"in{n}").glob("part-*.parquet"))):
            (folder / f"{n}-{i}.parquet").write_bytes(f.read_bytes())

    seen = []
    feed(0)
    for n in (0, 1):
        if n:
            feed(1)
        events = streaming.read_events(spark, str(folder), "*.parquet")
        q, step = streaming.online_query(events, str(tmp_path / "last"), str(tmp_path / "check"), also=lambda b, _: seen.extend(b.collect()))
        q.awaitTermination()
        dropped = streaming.late_events(q)
    assert dropped >= 1
    unique = streaming.read_events(spark, str(folder), "*.parquet", retries="30 days")
    q = unique.writeStream.format("memory").queryName("unique_events").outputMode("append").option("checkpointLocation", str(tmp_path / "c2")).trigger(availableNow=True).start()
    q.awaitTermination()
    ids = [r.event_id for r in spark.table("unique_events").collect()]
    assert len(ids) == len(set(ids)) == 7
