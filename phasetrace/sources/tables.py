"""Readers of the given tables, and what turns their rows into traces.

A trace has the columns rank, marker, seq, op, site, src, dst, dt: who, which interval, the event's number in its interval
from 1, its kind, its call site's digest, its end-points, and the time since the rank's event before (0 at first).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.digest import site_digest, stack_signature

TRACE = ["rank", "marker", "seq", "op", "site", "src", "dst", "dt"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def as_trace(rows: DataFrame, rank: Column, marker: Column, order: list[Column], op: Column, src: Column, dst: Column, time: Column | None = None) -> DataFrame:
    """Numbers events by `order` within their interval and takes times from the rank's event before. One exchange, on rank:
    a window by rank and marker needs no other."""
    named = rows.select(
        rank.cast("long").alias("rank"), marker.cast("long").alias("marker"), F.struct(*[c.alias(f"o{i}") for i, c in enumerate(order)]).alias("o"),
        op.cast("string").alias("op"), src.cast("long").alias("src"), dst.cast("long").alias("dst"), (time if time is not None else F.lit(0)).cast("long").alias("time"),
    )
    by_rank, by_interval = Window.partitionBy("rank").orderBy("marker", "o"), Window.partitionBy("rank", "marker").orderBy("o")
    return named.select(
        "rank", "marker", F.row_number().over(by_interval).cast("long").alias("seq"), "op", site_digest(F.col("op")).alias("site"), "src", "dst",
        F.coalesce(F.col("time") - F.lag("time").over(by_rank), F.lit(0).cast("long")).alias("dt"),
    )


def _days(c: str) -> Column:
    return F.datediff(F.col(c).cast("date"), F.lit("1970-01-01").cast("date"))


LINE_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]


def steady(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers as ranks, years of shipping as intervals, six kinds of lines: one path everywhere."""
    ranks = max(table(spark, sf_dir, "supplier").count(), 1)
    return as_trace(
        table(spark, sf_dir, "lineitem"), F.col("l_suppkey"), F.year("l_shipdate"), [F.col(c) for c in LINE_ORDER],
        F.concat("l_returnflag", "l_linestatus"), F.col("l_suppkey"), F.col("l_partkey") % ranks, _days("l_shipdate"),
    )


def phased(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers as ranks, quarters as intervals, return flags as sites: phases come and go."""
    ranks = max(table(spark, sf_dir, "supplier").count(), 1)
    return as_trace(
        table(spark, sf_dir, "lineitem"), F.col("l_suppkey"), F.year("l_shipdate") * 4 + F.quarter("l_shipdate"), [F.col(c) for c in LINE_ORDER],
        F.col("l_returnflag"), F.col("l_suppkey"), F.col("l_partkey") % ranks, _days("l_shipdate"),
    )


def _k() -> Column:
    return F.get_json_object("props", "$.k").cast("long")


def restless(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users as ranks and five days as an interval: no interval repeats the one before."""
    return as_trace(
        table(spark, sf_dir, "events"), F.col("user_id"), F.floor((_days("ts") - 3) / 5), [F.col("ts"), F.col("event_id")], F.col("event_type"), F.col("user_id"), _k(),
        F.unix_micros(F.col("ts").cast("timestamp")),
    )


def _of_regions(spark: SparkSession, sf_dir: str, events: DataFrame) -> DataFrame:
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    nations = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    return events.join(customers, F.col("user_id") == F.col("c_custkey")).join(nations, F.col("c_nationkey") == F.col("n_nationkey"))


def regional(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Regions of users as ranks and days as intervals: a long lead phase."""
    rows = _of_regions(spark, sf_dir, table(spark, sf_dir, "events"))
    return as_trace(rows, F.col("n_regionkey"), _days("ts"), [F.col("ts"), F.col("event_id")], F.col("event_type"), F.col("user_id"), _k(), F.unix_micros(F.col("ts").cast("timestamp")))


def regional_events(spark: SparkSession, sf_dir: str, events: DataFrame) -> DataFrame:
    """(ts, rank, op, src, dst) of the same events, which may come as a stream."""
    rows = _of_regions(spark, sf_dir, events)
    return rows.select("ts", F.col("n_regionkey").cast("long").alias("rank"), F.col("event_type").alias("op"), F.col("user_id").cast("long").alias("src"), _k().alias("dst"))


def ordered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nations of customers as ranks and quarters as intervals: a change at the end of the run."""
    customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    rows = table(spark, sf_dir, "orders").join(customers, F.col("o_custkey") == F.col("c_custkey"))
    return as_trace(
        rows, F.col("c_nationkey"), F.year("o_orderdate") * 4 + F.quarter("o_orderdate"), [F.col("o_orderdate"), F.col("o_orderkey")],
        F.concat("o_orderstatus", "o_orderpriority"), F.col("o_custkey"), F.col("o_custkey") % 25, _days("o_orderdate"),
    )


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as ranks and turns as events: loops of two."""
    rows = table(spark, sf_dir, "conversations")
    return as_trace(rows, F.col("conv_id"), F.lit(1), [F.col("turn")], F.col("role"), F.col("conv_id"), F.col("turn"))


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as ranks and their lines as events. seq is the line's number, so no order has to be made."""
    rows = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("rank"), F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("i", "op"))
    zero = F.lit(0).cast("long")
    return rows.select("rank", F.lit(1).cast("long").alias("marker"), (F.col("i") + 1).cast("long").alias("seq"), "op", site_digest(F.col("op")).alias("site"), F.col("rank").alias("src"), zero.alias("dst"), zero.alias("dt"))


def tag_stacks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages as ranks and opening tags as events, with the tags then open as stack frames, outermost first."""
    tags = F.regexp_extract_all(F.lower(F.coalesce("html", F.lit(""))), F.lit(r"</?[a-z][a-z0-9]*"), F.lit(0))
    rows = table(spark, sf_dir, "pages").select(F.col("page_id").cast("long").alias("rank"), tags.alias("tags"))
    # depth first: an opening tag pushes, a closing one pops what is on top
    empty = F.array().cast("array<string>")
    step = F.aggregate(
        "tags", F.struct(empty.alias("open"), F.array().cast("array<array<string>>").alias("out")),
        lambda a, t: F.when(t.startswith("</"), F.struct(F.slice(a.open, 1, F.greatest(F.size(a.open) - 1, F.lit(0))).alias("open"), a.out.alias("out"))).otherwise(
            F.struct(F.concat(a.open, F.array(F.substr(t, F.lit(2)))).alias("open"), F.concat(a.out, F.array(F.concat(a.open, F.array(F.substr(t, F.lit(2)))))).alias("out"))),
        lambda a: a.out,
    )
    stacks = rows.select("rank", F.posexplode(step).alias("i", "frames"))
    return stacks.select(
        "rank", (F.col("i") + 1).cast("long").alias("seq"), F.element_at("frames", -1).alias("op"), "frames",
        stack_signature(F.col("frames")).alias("plain"), stack_signature(F.col("frames"), depth_aware=True).alias("deep"),
    )


def type_stacks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines' parts as stacks: the words of a part's type as frames, outermost first, then its brand."""
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("rank"), F.concat(F.split("p_type", " "), F.array("p_brand")).alias("frames"))


def two_phase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four groups of suppliers as ranks and quarters as intervals: until July 1998 all run one loop over the return flags, from then on a loop
    with two branches, one for even ranks and one for odd ones. seq is the line's number in its order, so no order has to be made."""
    rank = F.pmod("l_suppkey", F.lit(4)).cast("long")
    branch = F.when(F.col("l_shipdate") < F.lit("1998-07-01").cast("timestamp_ntz"), "first_").when(rank % 2 == 0, "then_").otherwise("else_")
    op = F.concat(branch, "l_returnflag")
    return table(spark, sf_dir, "lineitem").select(
        rank.alias("rank"), (F.year("l_shipdate") * 4 + F.quarter("l_shipdate")).cast("long").alias("marker"), F.col("l_linenumber").cast("long").alias("seq"), op.alias("op"), site_digest(op).alias("site"),
        F.col("l_suppkey").cast("long").alias("src"), F.col("l_partkey").cast("long").alias("dst"), F.lit(0).cast("long").alias("dt"),
    )


def request_loops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users as ranks, whose every event is a request and its answer, and a purchase a barrier beside: (so often (send, recv), barrier) again and
    again. seq is time, event and place, so no order has to be made."""
    calls = F.when(F.col("event_type") == "purchase", F.array(F.lit("send"), F.lit("recv"), F.lit("barrier"))).otherwise(F.array(F.lit("send"), F.lit("recv")))
    rows = table(spark, sf_dir, "events").select(F.col("user_id").cast("long").alias("rank"), "ts", "event_id", "props", F.posexplode(calls).alias("place", "op"))
    return rows.select(
        "rank", F.lit(1).cast("long").alias("marker"), F.struct("ts", "event_id", "place").alias("seq"), "op", site_digest(F.col("op")).alias("site"), F.col("rank").alias("src"), _k().alias("dst"),
        F.lit(0).cast("long").alias("dt"),
    )


#: The most ranks that `dealt` deals lines to; smaller numbers divide it.
MOST = 1024


def dealt(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(p): how many ranks have lines where the table's orders are dealt out to 16, 64, 256 and 1,024 ranks: strong scaling of one job."""
    ranks = table(spark, sf_dir, "lineitem").select(F.pmod("l_orderkey", F.lit(MOST)).alias("rank")).distinct()
    sizes = spark.range(2, 6).select(F.pow(F.lit(4), F.col("id")).cast("long").alias("size"))
    return ranks.crossJoin(F.broadcast(sizes)).groupBy("size").agg(F.count_distinct(F.col("rank") % F.col("size")).alias("p")).select("p")


def line_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(grain, n): the call sites of the lines' program at three grains: kinds of lines, with their number in the order, with their quantity."""
    lines = table(spark, sf_dir, "lineitem").select(F.concat("l_returnflag", "l_linestatus").alias("kind"), "l_linenumber", "l_quantity").distinct()
    at = lambda c: F.concat("kind", F.lit("|"), F.col(c).cast("string"))
    counts = lines.agg(F.array(F.count_distinct("kind"), F.count_distinct(at("l_linenumber")), F.count_distinct(at("l_quantity"))).alias("n"))
    return counts.select(F.posexplode("n").alias("grain", "n"))


def line_markers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row (years, quarters, weeks): the intervals of shipping by three units of the calendar."""
    days = table(spark, sf_dir, "lineitem").select("l_shipdate").distinct()
    return days.agg(*[F.count_distinct(F.date_trunc(unit, "l_shipdate")).alias(f"{unit}s") for unit in ("year", "quarter", "week")])
