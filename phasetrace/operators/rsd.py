"""Repeat descriptors: runs, bodies of a fixed length, and nests of both."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

KEY = ["rank", "marker"]


def run_length(trace: DataFrame) -> DataFrame:
    """(rank, marker, pos, site, op, reps): runs of one site, by gaps and islands."""
    w, by_site = Window.partitionBy(*KEY).orderBy("seq"), Window.partitionBy(*KEY, "site").orderBy("seq")
    runs = trace.select(*KEY, "seq", "site", "op").withColumn("island", F.row_number().over(w) - F.row_number().over(by_site))
    out = runs.groupBy(*KEY, "site", "op", "island").agg(F.min("seq").alias("at"), F.count(F.lit(1)).alias("reps"))
    return out.select(*KEY, F.row_number().over(Window.partitionBy(*KEY).orderBy("at")).cast("long").alias("pos"), "site", "op", "reps")


def expand_runs(runs: DataFrame) -> DataFrame:
    """(rank, marker, seq, site) of every event again."""
    before = Window.partitionBy(*KEY).orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    placed = runs.withColumn("base", F.coalesce(F.sum("reps").over(before), F.lit(0)))
    return placed.select(*KEY, F.explode(F.sequence(F.col("base") + 1, F.col("base") + F.col("reps"))).alias("seq"), "site")


def fixed_period(trace: DataFrame, period: int) -> DataFrame:
    """(rank, marker, start, reps, length): stretches where every event equals the one `period` before; reps counts whole bodies."""
    w = Window.partitionBy(*KEY).orderBy("seq")
    same = trace.select(*KEY, "seq", F.coalesce(F.col("site") == F.lag("site", period).over(w), F.lit(False)).alias("same"))
    islands = same.withColumn("island", F.sum((~F.col("same")).cast("int")).over(w)).filter("same")
    out = islands.groupBy(*KEY, "island").agg(F.min("seq").alias("first"), F.count(F.lit(1)).alias("n"))
    return out.select(*KEY, (F.col("first") - period).alias("start"), F.floor((F.col("n") + period) / period).cast("long").alias("reps"), (F.col("n") + period).alias("length"))


class Folder:
    """Folds a sequence into nested descriptors as it comes. What is held is the folded form; only its tail is looked at.

    Every distinct site or descriptor has a number, so bodies compare as lists of numbers.
    """

    def __init__(self, window: int = 16):
        self.window = window
        self.names: dict[tuple, int] = {}
        self.made: list[tuple] = []
        self.items: list[int] = []

    def _number(self, thing: tuple) -> int:
        number = self.names.setdefault(thing, len(self.made))
        if number == len(self.made):
            self.made.append(thing)
        return number

    def add(self, site) -> None:
        self.items.append(self._number(("event", site)))
        while self._fold():
            pass

    def _fold(self) -> bool:
        items = self.items
        for n in range(1, min(self.window, len(items) - 1) + 1):
            body = items[-n:]
            before = self.made[items[-n - 1]]
            if before[0] == "loop" and list(before[2]) == body:
                items[-n - 1 :] = [self._number(("loop", before[1] + 1, before[2]))]
                return True
            if len(items) >= 2 * n and items[-2 * n : -n] == body:
                items[-2 * n :] = [self._number(("loop", 2, tuple(body)))]
                return True
        return False

    def rows(self) -> list[tuple[int, int, int | None]]:
        """(depth, reps, site) in pre-order; a descriptor has no site, its body stands one deeper."""
        return [r[:3] for r in self.counted()]

    def counted(self) -> list[tuple[int, int, int | None, int]]:
        """The same with how often each one runs in all: the product of the counts around it."""
        out: list[tuple[int, int, int | None, int]] = []

        def walk(items: Iterable[int], depth: int, times: int) -> None:
            for i in items:
                thing = self.made[i]
                if thing[0] == "event":
                    out.append((depth, 1, thing[1], times))
                else:
                    out.append((depth, thing[1], None, times * thing[1]))
                    walk(thing[2], depth + 1, times * thing[1])

        walk(self.items, 0, 1)
        return out


def fold(sites: Iterable, window: int = 16) -> list[tuple[int, int, int | None]]:
    folder = Folder(window)
    for s in sites:
        folder.add(s)
    return folder.rows()


def unfold(rows: list[tuple[int, int, int | None]]) -> list:
    """The sequence that was folded."""
    out, i = [], 0
    while i < len(rows):
        depth, reps, site = rows[i]
        if site is not None:
            out.append(site)
            i += 1
            continue
        j = i + 1
        while j < len(rows) and rows[j][0] > depth:
            j += 1
        out += unfold(rows[i + 1 : j]) * reps
        i = j
    return out


NESTED = pa.schema([("rank", pa.int64()), ("marker", pa.int64()), ("pos", pa.int64()), ("depth", pa.int32()), ("reps", pa.int64()), ("mult", pa.int64()), ("site", pa.int64())])


def nest(trace: DataFrame, window: int = 16) -> DataFrame:
    """(rank, marker, pos, depth, reps, mult, site): nested descriptors in pre-order; mult is how often a row runs in all.

    Sorted intervals stream through the folder, which holds the folded form of one interval, so an interval of any number
    of events fits as long as it folds.
    """
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, folder = None, Folder(window)

        def done() -> pa.RecordBatch:
            depth, reps, site, mult = zip(*folder.counted())
            n = len(depth)
            return pa.RecordBatch.from_arrays([pa.array(x, type=f.type) for x, f in zip(([key[0]] * n, [key[1]] * n, range(1, n + 1), depth, reps, mult, site), NESTED)], schema=NESTED)

        for batch in batches:
            for rank, marker, site in zip(*(batch.column(i).to_pylist() for i in range(3))):
                if (rank, marker) != key:
                    if key is not None:
                        yield done()
                    key, folder = (rank, marker), Folder(window)
                folder.add(site)
        if key is not None:
            yield done()

    ordered = trace.select(*KEY, "site", "seq").repartition(*KEY).sortWithinPartitions(*KEY, "seq")
    return ordered.mapInArrow(run, "rank long, marker long, pos long, depth int, reps long, mult long, site long")


def expand(nested: DataFrame) -> DataFrame:
    """(rank, marker, seq, site) of every event again, one interval's folded rows at a time."""
    import pandas as pd

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("pos")
        rows = [(int(d), int(r), None if s is None else int(s)) for d, r, s in zip(pdf["depth"], pdf["reps"], pdf["site"])]
        sites = unfold(rows)
        return pd.DataFrame({"rank": pdf["rank"].iloc[0], "marker": pdf["marker"].iloc[0], "seq": range(1, len(sites) + 1), "site": [str(s) for s in sites]})

    exact = nested.withColumn("site", F.col("site").cast("string"))  # pandas would make floats of nullable longs
    out = exact.groupBy(*KEY).applyInPandas(run, "rank long, marker long, seq long, site string")
    return out.withColumn("site", F.col("site").cast("long"))


def ratio(trace: DataFrame, runs: DataFrame) -> DataFrame:
    """(rank, marker, n_raw, n_runs, n_site, ratio)."""
    raw = trace.groupBy(*KEY).agg(F.count(F.lit(1)).alias("n_raw"), F.count_distinct("site").alias("n_site"))
    short = runs.groupBy(*KEY).agg(F.count(F.lit(1)).alias("n_runs"))
    return raw.join(short, KEY).select(*KEY, "n_raw", "n_runs", "n_site", F.round(F.col("n_runs") / F.col("n_raw"), 6).alias("ratio"))


def delta_histogram(trace: DataFrame, bins: int = 8, low: float = 0, high: float = 64) -> DataFrame:
    """(rank, marker, site, bin, n, total): times before events as counts and sums by equal bins; beyond `high` is the last bin plus one."""
    bin_ = F.least(F.greatest(F.floor((F.col("dt") - low) / ((high - low) / bins)) + 1, F.lit(0)), F.lit(bins + 1)).cast("long")
    return trace.groupBy(*KEY, "site", bin_.alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.sum("dt").alias("total"))


def log_bin(dt: Column) -> Column:
    """The bin of a time in histograms that need no bounds: 0 for none, else its number of binary digits."""
    return F.when(dt > 0, F.length(F.bin(dt))).otherwise(0).cast("long")


def delta_sketch(trace: DataFrame, bins: int = 8) -> DataFrame:
    """(rank, marker, site, hist): an approximate histogram of times in one pass, with bins that follow the data: (x, y) pairs of centre and count."""
    return trace.groupBy(*KEY, "site").agg(F.histogram_numeric(F.col("dt").cast("double"), F.lit(bins)).alias("hist"))


def structure_digest(rows: DataFrame, key: list[str]) -> DataFrame:
    """(key, digest, n): one digest of a folded form; equal forms need no alignment."""
    text = F.concat_ws("|", F.col("depth").cast("string"), F.col("reps").cast("string"), F.coalesce(F.col("site").cast("string"), F.lit("-")))
    parts = rows.groupBy(*key).agg(F.array_sort(F.collect_list(F.struct("pos", text.alias("t")))).alias("p"))
    return parts.select(*key, F.md5(F.concat_ws(";", F.transform("p", lambda p: p.t)).cast("binary")).alias("digest"), F.size("p").cast("long").alias("n"))
