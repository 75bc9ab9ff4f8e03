"""Rank lists: sets of ranks as a start and axes of (members, stride), at most two."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

Encoded = tuple[int, int, tuple[tuple[int, int], ...]]


def encode_1d(rows: DataFrame, key: list[str]) -> DataFrame:
    """(key, start, n, stride) of runs of consecutive ranks, from rows (key, rank): gaps and islands. A single rank has stride 0."""
    w = Window.partitionBy(*key).orderBy("rank")
    runs = rows.select(*key, "rank").distinct().withColumn("island", F.col("rank") - F.row_number().over(w))
    out = runs.groupBy(*key, "island").agg(F.min("rank").alias("start"), F.count(F.lit(1)).alias("n"))
    return out.select(*key, "start", "n", F.when(F.col("n") > 1, 1).otherwise(0).cast("long").alias("stride"))


def decode_1d(runs: DataFrame, key: list[str]) -> DataFrame:
    ranks = F.transform(F.sequence(F.lit(0).cast("long"), F.col("n") - 1), lambda i: F.col("start") + i * F.col("stride"))
    return runs.select(*key, F.explode(ranks).alias("rank"))


def lists(rows: DataFrame, key: list[str]) -> DataFrame:
    """(key, n_ranks, ranks) of rows (key, rank): the set of ranks as its runs (start, n, stride), in order. What a row holds grows with the
    number of runs, not of ranks."""
    runs = encode_1d(rows, key)
    return runs.groupBy(*key).agg(F.sum("n").alias("n_ranks"), F.sort_array(F.collect_list(F.struct("start", "n", "stride"))).alias("ranks"))


def text(ranks: Column) -> Column:
    """Runs as start:n, joined by commas."""
    return F.array_join(F.transform(ranks, lambda r: F.concat(r["start"].cast("string"), F.lit(":"), r["n"].cast("string"))), ",")


def spelled(ranks: Column) -> Column:
    """The ranks of runs one by one: for a replay of each rank."""
    return F.flatten(F.transform(ranks, lambda r: F.transform(F.sequence(F.lit(0).cast("long"), r["n"] - 1), lambda i: r["start"] + i * r["stride"])))


def _runs(ranks: list[int]) -> list[tuple[int, int, int]]:
    """Greedy runs (start, members, stride) of a sorted list."""
    out, i = [], 0
    while i < len(ranks):
        if i + 1 == len(ranks):
            out.append((ranks[i], 1, 0))
            break
        step, j = ranks[i + 1] - ranks[i], i + 1
        while j + 1 < len(ranks) and ranks[j + 1] - ranks[j] == step:
            j += 1
        if j == i + 1 and j + 1 < len(ranks):  # two alone: the second may begin a longer run
            out.append((ranks[i], 1, 0))
            i += 1
        else:
            out.append((ranks[i], j - i + 1, step))
            i = j + 1
    return out


def encode(ranks: list[int]) -> list[Encoded]:
    """(dimensions, start, axes) entries that together hold the ranks: runs, and runs of equal runs."""
    runs, out, i = _runs(sorted(set(ranks))), [], 0
    while i < len(runs):
        start, n, stride = runs[i]
        j = i
        while j + 1 < len(runs) and runs[j + 1][1:] == (n, stride) and (j == i or runs[j + 1][0] - runs[j][0] == runs[i + 1][0] - start):
            j += 1
        if j > i and n > 1:
            out.append((2, start, ((n, stride), (j - i + 1, runs[i + 1][0] - start))))
            i = j + 1
        else:
            out.append((1, start, ((n, stride),)))
            i += 1
    return out


def decode(entries: list[Encoded]) -> list[int]:
    out: list[int] = []
    for _, start, axes in entries:
        places = [start]
        for n, stride in axes:
            places = [p + i * stride for p in places for i in range(n)]
        out += places
    return sorted(set(out))


def union(a: list[Encoded], b: list[Encoded]) -> list[Encoded]:
    return encode(decode(a) + decode(b))


def contains(entries: list[Encoded], rank: int) -> bool:
    """Membership without expanding: at most two axes."""
    for _, start, axes in entries:
        (n, stride), *more = axes
        for shift in range(more[0][0]) if more else (0,):
            off = rank - start - (shift * more[0][1] if more else 0)
            if off == 0 or (stride and off % stride == 0 and 0 <= off // stride < n):
                return True
    return False


def written(entries: list[Encoded]) -> str:
    return ";".join(f"<{d} {s} " + " ".join(f"{n} {t}" for n, t in axes) + ">" for d, s, axes in entries)
