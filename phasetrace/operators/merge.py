"""Merging compressed traces of several ranks, and the growing online trace."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.digest import site_digest
from ..functions.lineage import cut
from . import endpoint, ranklist, rsd

#: One item of a merged trace: depth, count and runs in all of a descriptor or event, its site, and the forms that have it.
Item = tuple[int, int, int, int | None, tuple[int, ...]]


def align(a: list[Item], b: list[Item]) -> list[Item]:
    """Merges two traces: items that are equal but for their forms unite in a longest common subsequence, the others keep their order. What one
    form has of the result, in order, is its own trace again."""
    n, m = len(a), len(b)
    if [x[:-1] for x in a] == [x[:-1] for x in b]:
        return [(*x[:-1], tuple(sorted({*x[-1], *y[-1]}))) for x, y in zip(a, b)]
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n - 1, -1, -1):
        for j in range(m - 1, -1, -1):
            best[i][j] = best[i + 1][j + 1] + 1 if a[i][:-1] == b[j][:-1] else max(best[i + 1][j], best[i][j + 1])
    out, i, j = [], 0, 0
    while i < n and j < m:
        if a[i][:-1] == b[j][:-1]:
            out.append((*a[i][:-1], tuple(sorted({*a[i][-1], *b[j][-1]}))))
            i, j = i + 1, j + 1
        elif best[i + 1][j] >= best[i][j + 1]:
            out.append(a[i])
            i += 1
        else:
            out.append(b[j])
            j += 1
    return [*out, *a[i:], *b[j:]]


def by_structure(segments: DataFrame, key: list[str]) -> tuple[DataFrame, DataFrame]:
    """The fast path: folded traces (key, rank, pos, depth, reps, site) with equal forms unite without alignment.

    Returns forms (key, digest, n, first, size) and their rows (key, digest, pos, depth, reps, site), those of the first rank.
    """
    digests = rsd.structure_digest(segments, [*key, "rank"])
    forms = digests.groupBy(*key, "digest").agg(F.first("n").alias("n"), F.min("rank").alias("first"), F.count(F.lit(1)).alias("size"))
    rows = segments.join(forms.select(*key, "digest", F.col("first").alias("rank")), [*key, "rank"])
    return forms, rows.select(*key, "digest", "pos", "depth", "reps", "site")


TREE = "segment long, node long, pos long, depth int, reps long, mult long, site string, forms array<long>"


def tree(rows: DataFrame, radix: int = 2) -> DataFrame:
    """Merges the traces of each segment over a tree. rows: (segment, node, pos, depth, reps, mult, site, forms), nodes numbered from 0.

    Each round merges `radix` neighbours; there are as many rounds as the number of nodes has digits. Callers give forms as
    nodes, a few for each segment, so a group is a few short traces; ranks aren't carried along.
    """
    rows = rows.select("segment", "node", "pos", F.col("depth").cast("int").alias("depth"), "reps", "mult", F.col("site").cast("string").alias("site"), "forms")
    nodes = rows.agg(F.max("node")).first()[0]
    nodes = 0 if nodes is None else nodes + 1

    def join(pdf: pd.DataFrame) -> pd.DataFrame:
        merged: list[Item] = []
        for _, part in pdf.sort_values(["node", "pos"]).groupby("node", sort=True):
            items = [(int(d), int(r), int(x), s, tuple(int(f) for f in fs)) for d, r, x, s, fs in zip(part["depth"], part["reps"], part["mult"], part["site"], part["forms"])]
            merged = align(merged, items) if merged else items
        n = len(merged)
        depth, reps, mult, site, forms = zip(*merged)
        return pd.DataFrame({"segment": [int(pdf["segment"].iloc[0])] * n, "node": [int(pdf["node"].iloc[0])] * n, "pos": range(1, n + 1), "depth": depth, "reps": reps, "mult": mult, "site": site, "forms": [list(f) for f in forms]})

    while nodes > 1:
        up = F.floor(F.col("node") / radix).cast("long")
        rows = rows.withColumn("up", up).groupBy("segment", "up").applyInPandas(join, TREE).withColumn("node", up)
        nodes = -(-nodes // radix)
    return rows.drop("node").withColumn("site", F.col("site").cast("long"))


class Merged:
    """The merge of leads' folded traces, with what the ranks of each cluster share: `rows` (segment, epoch, pos, depth, reps, mult, site, forms),
    a form being its smallest lead, and `covers` (segment, epoch, form, lead, size)."""

    def __init__(self, folded: DataFrame, member_rows: DataFrame, radix: int = 2):
        keyed = folded.select("segment", "epoch", "rank", "pos", "depth", "reps", "mult", "site")
        digests = rsd.structure_digest(keyed, ["segment", "epoch", "rank"])
        forms = digests.groupBy("segment", "epoch", "digest").agg(F.min("rank").alias("form"))
        sizes = member_rows.groupBy("epoch", "lead").agg(F.count(F.lit(1)).alias("size"))
        self.covers = cut(
            digests.join(forms, ["segment", "epoch", "digest"]).select("segment", "epoch", "form", F.col("rank").alias("lead"), "n").join(sizes, ["epoch", "lead"])
        )
        few = self.covers.select("segment", "form").distinct()
        nodes = few.withColumn("node", (F.row_number().over(Window.partitionBy("segment").orderBy("form")) - 1).cast("long"))
        own = keyed.join(nodes.withColumnRenamed("form", "rank"), ["segment", "rank"])
        merged = tree(own.select("segment", "node", "pos", "depth", "reps", "mult", "site", F.array("rank").alias("forms")), radix)
        self.rows = cut(merged.join(keyed.select("segment", "epoch").distinct(), "segment"))
        self.member_rows = member_rows

    def _of_forms(self) -> DataFrame:
        """(segment, forms, lead, epoch, size): the clusters behind each set of forms that some row has."""
        sets = self.rows.select("segment", "forms").distinct()
        return sets.withColumn("form", F.explode("forms")).join(self.covers.drop("n"), ["segment", "form"])

    def ranks(self) -> DataFrame:
        """(segment, forms, n_ranks, ranks): the rank list of each set of forms: their clusters' ranks."""
        return ranklist.lists(self._of_forms().join(self.member_rows, ["epoch", "lead"]).select("segment", "forms", "rank"), ["segment", "forms"])

    def measured(self, stats: DataFrame, runs: DataFrame) -> DataFrame:
        """(gseg, forms, site, op, peer, hist): what was measured of a site by the leads behind a set of forms, over a run of equal segments. A
        lead's times count once for each rank of its cluster. peer is null where end-points differ: that parameter is filtered."""
        key = ["gseg", "forms", "site"]
        rows = self._of_forms().join(runs, "segment").join(stats.withColumnRenamed("rank", "lead"), ["segment", "lead"])
        bins = rows.groupBy(*key, "bin").agg(
            F.sum(F.col("n") * F.col("size")).alias("n"), F.sum(F.col("total") * F.col("size")).alias("total"), F.min("op").alias("op"), F.min("low").alias("low"), F.max("high").alias("high")
        )
        hist = F.sort_array(F.collect_list(F.struct("bin", "n", "total"))).alias("hist")
        out = bins.groupBy(*key).agg(F.min("op").alias("op"), F.min("low").alias("low"), F.max("high").alias("high"), hist)
        return out.select(*key, "op", F.when(F.col("low") == F.col("high"), F.col("low")).alias("peer"), "hist")


def site_stats(lead_events: DataFrame) -> DataFrame:
    """(segment, rank, site, bin, n, total, op, low, high) of the events that leads traced: times by bins, and the range of relative end-points."""
    peer = endpoint.relative(F.col("rank"), F.col("dst"))
    return lead_events.groupBy("segment", "rank", "site", rsd.log_bin(F.col("dt")).alias("bin")).agg(
        F.count(F.lit(1)).alias("n"), F.sum("dt").cast("long").alias("total"), F.min("op").alias("op"), F.min(peer).alias("low"), F.max(peer).alias("high")
    )


def lead_merge(folded: DataFrame, member_rows: DataFrame, radix: int = 2) -> DataFrame:
    """Merges leads' folded traces (segment, epoch, rank, pos, depth, reps, mult, site) after each took over its cluster's ranks: (segment, epoch,
    pos, depth, reps, mult, site, n_ranks, ranks). Leads with one form unite first; forms are the nodes of the tree."""
    merged = Merged(folded, member_rows, radix)
    return merged.rows.join(merged.ranks(), ["segment", "forms"]).drop("forms")


def online_trace(folded: DataFrame, member_rows: DataFrame, lead_events: DataFrame, radix: int = 2, fold: bool = True) -> DataFrame:
    """The online trace: (gseg, times, segment, epoch, pos, depth, reps, mult, site, op, peer, leads, n_ranks, ranks, hist).

    Segments stand in order, one after the other; with fold, a segment equal to the one before it, ranks included, raises that
    one's count instead and adds its times to the histograms. A replay needs no other table.
    """
    return measured_trace(folded, member_rows, site_stats(lead_events), radix, fold)


ONLINE = ["gseg", "times", "segment", "epoch", "pos", "depth", "reps", "mult", "site", "op", "peer", "leads", "n_ranks", "ranks", "hist"]


def measured_trace(folded: DataFrame, member_rows: DataFrame, stats: DataFrame, radix: int = 2, fold: bool = True) -> DataFrame:
    """The online trace from what `site_stats` gives of the leads' events, for callers that hold no single events."""
    merged = Merged(folded, member_rows, radix)
    ranks = cut(merged.ranks())
    full = merged.rows.join(ranks, ["segment", "forms"])
    runs = cut(_runs(_digests(full), fold))
    first = runs.groupBy("gseg").agg(F.min("segment").alias("segment"), F.count(F.lit(1)).alias("times"))
    measured = merged.measured(stats, runs.select("segment", "gseg"))
    return full.join(first, "segment").join(measured, ["gseg", "forms", "site"], "left").withColumnRenamed("forms", "leads").select(*ONLINE)


def grown(segments: DataFrame, fold: bool = True) -> DataFrame:
    """The online trace of segments that were merged one by one, each as online trace rows of its own: equal ones in a row become one, with the
    histograms of all of them; an end-point that differs between them is filtered."""
    runs = _runs(_digests(segments), fold)
    first = runs.groupBy("gseg").agg(F.min("segment").alias("segment"), F.count(F.lit(1)).alias("times"))
    rows = segments.drop("gseg", "times").join(runs, "segment")
    bins = rows.select("gseg", "pos", F.explode("hist").alias("b")).groupBy("gseg", "pos", "b.bin").agg(F.sum("b.n").alias("n"), F.sum("b.total").alias("total"))
    hists = bins.groupBy("gseg", "pos").agg(F.sort_array(F.collect_list(F.struct("bin", "n", "total"))).alias("hist"))
    same = (F.min("peer") == F.max("peer")) & (F.count("peer") == F.count(F.lit(1)))
    peers = rows.groupBy("gseg", "pos").agg(F.when(same, F.min("peer")).alias("peer"))
    out = rows.drop("hist", "peer").join(first, ["gseg", "segment"])
    return out.join(peers, ["gseg", "pos"]).join(hists, ["gseg", "pos"], "left").select(*ONLINE)


def _digests(full: DataFrame) -> DataFrame:
    """(segment, digest) of merged segments, over structure and ranks."""
    text = F.concat_ws("|", F.col("depth").cast("string"), F.col("reps").cast("string"), F.coalesce(F.col("site").cast("string"), F.lit("-")), F.md5(ranklist.text(F.col("ranks"))))
    return full.groupBy("segment").agg(F.md5(F.concat_ws(";", F.transform(F.array_sort(F.collect_list(F.struct("pos", text.alias("t")))), lambda p: p.t)).cast("binary")).alias("digest"))


def _runs(digests: DataFrame, fold: bool) -> DataFrame:
    """(segment, gseg): runs of equal segments. One row for each segment of a run of the program: one task."""
    w = Window.orderBy("segment")
    new = (~F.col("digest").eqNullSafe(F.lag("digest").over(w)) | (F.row_number().over(w) == 1)) if fold else F.lit(True)
    return digests.select("segment", F.sum(new.cast("long")).over(w).alias("gseg"))


def fold_segments(digests: DataFrame, fold: bool = True) -> DataFrame:
    """(segment, gseg, times) of the first segment of each run of equal ones."""
    return _runs(digests, fold).groupBy("gseg").agg(F.min("segment").alias("segment"), F.count(F.lit(1)).alias("times")).select("segment", "gseg", "times")


def end_events(ranks: DataFrame, end_marker: Column, op: str = "end_call") -> DataFrame:
    """The end call of each rank, as an interval of its own."""
    zero = F.lit(0).cast("long")
    return ranks.select(
        "rank", end_marker.cast("long").alias("marker"), F.lit(1).cast("long").alias("seq"), F.lit(op).alias("op"), site_digest(F.lit(op)).alias("site"), F.col("rank").alias("src"), F.col("rank").alias("dst"), zero.alias("dt")
    )


def finalize(trace: DataFrame, end_marker: int, op: str = "end_call") -> DataFrame:
    """The trace with the end call's own event for every rank: the path differs from all before, so no vote is held."""
    event = end_events(trace.select("rank").distinct(), F.lit(end_marker), op)
    return trace.select(event.columns).unionByName(event)


__all__ = ["Merged", "align", "by_structure", "end_events", "finalize", "fold_segments", "grown", "lead_merge", "measured_trace", "online_trace", "site_stats", "tree"]
