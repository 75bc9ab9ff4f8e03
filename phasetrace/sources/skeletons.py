"""Skeleton programs: templates of an iteration's events for classes of ranks, run for a number of iterations.

The shapes (ranks, classes, iterations, stride, warm-up) are those of the experiments; the templates are plain stencils.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.digest import site_digest


@dataclass(frozen=True)
class Skeleton:
    """classes: 1, 2 (master and workers), 3 (columns of a grid) or 9 (rows times columns). warmup: leading intervals that each show
    a path of their own. ragged: the inner loop's count depends on the rank. skew: times differ between ranks. barriers:
    timesteps after which an extra barrier is called. noise: by how many percent, at most, a rank's times lie over or under the template's."""

    name: str
    classes: int
    iterations: int
    stride: int = 1
    warmup: int = 0
    ragged: bool = False
    skew: bool = False
    barriers: tuple[int, ...] = ()
    work: int = 1000
    noise: int = 5

    @property
    def markers(self) -> int:
        return self.iterations // self.stride


# Iterations, stride and number of clusters of the experiments' programs, and the warm-up that fits their state counts.
PROGRAMS = {
    "bt": Skeleton("bt", 3, 250, 25, 0),
    "lu": Skeleton("lu", 9, 300, 20, 2),
    "sp": Skeleton("sp", 3, 500, 20, 2),
    "ocean": Skeleton("ocean", 3, 20, 1, 2, ragged=True),
    "wavefront": Skeleton("wavefront", 9, 10, 1, 1, skew=True),
    "lu_weak": Skeleton("lu_weak", 9, 250, 25, 0),
    "farm_126": Skeleton("farm_126", 2, 288, 32, 1),
    "farm_251": Skeleton("farm_251", 2, 144, 16, 1),
    "farm_501": Skeleton("farm_501", 2, 72, 8, 1),
    "farm_1001": Skeleton("farm_1001", 2, 36, 4, 1),
}


def side(ranks: int) -> int:
    return int(ranks**0.5)


def rank_class(rank: Column, ranks: int, classes: int) -> Column:
    """The class of a rank: 0 for all; master and workers; first, inner, last column; or rows times columns of the square grid."""
    if classes == 1:
        return F.lit(0).cast("long")
    if classes == 2:
        return (rank > 0).cast("long")
    n = side(ranks)
    part = lambda x: F.when(x == 0, 0).when(x == n - 1, 2).otherwise(1).cast("long")
    column = part(rank % n)
    return column if classes == 3 else part(F.floor(rank / n)) * 3 + column


def template(classes: int) -> list[tuple[int, int, str, int]]:
    """(class, place, op, offset): what a rank of a class calls in each iteration. A rank talks to those neighbours that it has."""
    if classes == 1:
        return [(0, 1, "send", 1), (0, 2, "recv", -1), (0, 3, "reduce", 0)]
    if classes == 2:
        return [(0, 1, "dispatch", 1), (0, 2, "collect", 1), (0, 3, "report", 0), (1, 1, "fetch", -1), (1, 2, "store", -1), (1, 3, "report", 0)]
    out = []
    for c in range(classes):
        row, column = (c // 3, c % 3) if classes == 9 else (1, c)
        near = [("west", -1, column > 0), ("east", 1, column < 2), ("north", -2, row > 0), ("south", 2, row < 2)]
        calls = [(f"{verb}_{name}", off) for name, off, there in near if there and (classes == 9 or off in (-1, 1)) for verb in ("send", "recv")]
        out += [(c, i, op, off) for i, (op, off) in enumerate([*calls, ("reduce", 0)], 1)]
    return out


def trace(spark: SparkSession, ranks_of: DataFrame, ranks: int, program: Skeleton) -> DataFrame:
    """The program's trace, every iteration an interval. ranks_of: a column rank with 0..ranks-1."""
    rows = template(program.classes)
    calls = spark.createDataFrame(rows, "class long, place long, op string, off long")
    steps = spark.range(1, program.iterations + 1).select(F.col("id").alias("marker"))
    base = ranks_of.filter(F.col("rank") < ranks).select("rank", rank_class(F.col("rank"), ranks, program.classes).alias("class"))
    n = side(ranks)
    grid = base.crossJoin(F.broadcast(steps)).join(F.broadcast(calls), "class")
    if program.ragged:
        loops = F.when(F.col("op") == "reduce", 1 + F.col("rank") % 3 + F.col("marker") % 2).otherwise(1)
        grid = grid.withColumn("turn", F.explode(F.sequence(F.lit(1), loops.cast("int"))))
    else:
        grid = grid.withColumn("turn", F.lit(1))
    shift = F.when(F.abs("off") == 2, F.sign("off").cast("long") * n).otherwise(F.col("off"))
    skew = (F.col("rank") * 37) % 101 * 4 if program.skew else F.lit(0)
    off = (F.col("rank") * 37) % 21 - 10  # a rank's own imbalance in tenths of the noise, and what differs from call to call
    jitter = (F.col("rank") * 7 + F.col("marker") * 13 + F.col("place") * 5) % 11
    cost = F.floor(F.col("place") * program.work * (off * program.noise + 1000) / 1000) + jitter + skew
    events = grid.select("rank", "marker", (F.col("place") * 100 + F.col("turn")).cast("long").alias("seq"), "op", (F.col("rank") + shift).alias("dst"), cost.cast("long").alias("dt"))
    extra = []
    if program.warmup:
        warm = base.crossJoin(F.broadcast(spark.range(1, program.warmup + 1).select(F.col("id").alias("w"))))
        extra.append(warm.select("rank", ((F.col("w") - 1) * program.stride + 1).alias("marker"), F.lit(1).cast("long").alias("seq"), F.concat(F.lit("warm_"), F.col("w").cast("string")).alias("op"), F.col("rank").alias("dst"), F.lit(program.work).cast("long").alias("dt")))
    if program.barriers:
        stops = spark.createDataFrame([(b,) for b in program.barriers], "marker long")
        extra.append(base.crossJoin(F.broadcast(stops)).select("rank", "marker", F.lit(1_000_000).cast("long").alias("seq"), F.lit("extra_barrier").alias("op"), F.col("rank").alias("dst"), F.lit(program.work).cast("long").alias("dt")))
    for e in extra:
        events = events.unionByName(e)
    return events.select("rank", "marker", "seq", "op", site_digest(F.col("op")).alias("site"), F.col("rank").alias("src"), "dst", "dt")


def strided(program_trace: DataFrame, program: Skeleton) -> DataFrame:
    """The trace with an interval for each stride; iterations after the last full stride belong to none and go."""
    kept = program_trace.filter(F.col("marker") <= program.markers * program.stride)
    return kept.withColumn("seq", F.col("marker") * 10_000_000 + F.col("seq")).withColumn("marker", (F.floor((F.col("marker") - 1) / program.stride) + 1).cast("long"))


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("rank"))


def largest_square(ranks: DataFrame, most: int = 1024) -> int:
    return side(min(ranks.count(), most)) ** 2


def two_phase(spark: SparkSession) -> DataFrame:
    """Four ranks, eight intervals: a loop that all run alike, then one with two branches."""
    base = spark.range(4).select(F.col("id").alias("rank")).crossJoin(spark.range(1, 9).select(F.col("id").alias("marker"))).crossJoin(spark.range(1, 4).select(F.col("id").alias("seq")))
    branch = F.when(F.col("rank") % 2 == 0, "then").otherwise("else")
    op = F.when(F.col("marker") <= 4, F.concat(F.lit("first_"), F.col("seq").cast("string"))).otherwise(F.concat(branch, F.lit("_"), F.col("seq").cast("string")))
    return base.select("rank", "marker", "seq", op.alias("op"), site_digest(op).alias("site"), F.col("rank").alias("src"), F.lit(1).cast("long").alias("dst"), F.lit(10).cast("long").alias("dt"))


def alternating(spark: SparkSession, ranks: DataFrame, n: int, markers: int = 300) -> DataFrame:
    """A phase change at every other marker: paths in pairs."""
    base = ranks.filter(F.col("rank") < n).crossJoin(F.broadcast(spark.range(1, markers + 1).select(F.col("id").alias("marker"))))
    op = F.concat(F.lit("phase_"), (F.floor((F.col("marker") - 1) / 2) % 2).cast("string"))
    return base.select("rank", "marker", F.lit(1).cast("long").alias("seq"), op.alias("op"), site_digest(op).alias("site"), F.col("rank").alias("src"), F.lit(1).cast("long").alias("dst"), F.lit(5).cast("long").alias("dt"))


def nested_loops(spark: SparkSession, outer: int = 1000, inner: int = 100) -> DataFrame:
    """One rank: outer times (inner times (send, recv), barrier)."""
    per = 2 * inner + 1
    i = F.col("id") % per
    op = F.when(i == per - 1, "barrier").when(i % 2 == 0, "send").otherwise("recv")
    zero = F.lit(0).cast("long")
    return spark.range(outer * per).select(zero.alias("rank"), F.lit(1).cast("long").alias("marker"), (F.col("id") + 1).alias("seq"), op.alias("op"), site_digest(op).alias("site"), zero.alias("src"), zero.alias("dst"), zero.alias("dt"))
