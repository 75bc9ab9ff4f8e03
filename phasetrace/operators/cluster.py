"""Clustering of ranks by their signatures, and the choice of leads."""

from __future__ import annotations

import itertools
import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.lineage import cut
from . import ranklist


CANDIDATE = ["epoch", "path_sig", "src_sig", "dst_sig", "lead", "size"]


def at_marker(signatures: DataFrame, marker: int) -> DataFrame:
    """The signatures of one marker as those of epoch 1."""
    return signatures.filter(F.col("marker") == marker).withColumn("epoch", F.lit(1).cast("long"))


def at_clusterings(signatures: DataFrame, phases: DataFrame) -> DataFrame:
    """The signatures at the markers where clustering happens, with their epoch."""
    chosen = phases.filter("state = 'C'").select("marker", "epoch")
    return signatures.join(chosen, "marker")


def collapse(signatures: DataFrame, also: tuple[str, ...] = ()) -> DataFrame:
    """Ranks with one and the same triple are one candidate, led by the smallest; `also` names more columns in which they must agree. End-points
    are relative, so the ranks of a run share a few triples, and what follows works on these; merged before the exchange."""
    return signatures.groupBy("epoch", "path_sig", "src_sig", "dst_sig", *also).agg(F.min("rank").alias("lead"), F.count(F.lit(1)).alias("size")).select(*CANDIDATE, *also)


def path_groups(signatures: DataFrame) -> DataFrame:
    """(epoch, path_sig, size, first, ranks): ranks that share a path signature, as a rank list."""
    lists = ranklist.lists(signatures.select("epoch", "path_sig", "rank"), ["epoch", "path_sig"])
    return lists.select("epoch", "path_sig", F.col("n_ranks").alias("size"), F.element_at("ranks", 1)["start"].alias("first"), "ranks")


def quota(groups: DataFrame, k: int, mode: str = "spread") -> DataFrame:
    """(epoch, path_sig, quota): how many leads each path group has. K grows to the number of paths if they outnumber it. 'floor' gives
    every group the whole part; 'spread' deals the remainder to the largest groups."""
    by_epoch, by_size = Window.partitionBy("epoch"), Window.partitionBy("epoch").orderBy(F.desc("size"), "path_sig")
    paths = F.count(F.lit(1)).over(by_epoch)
    grown = F.greatest(F.lit(k).cast("long"), paths)
    share = F.floor(grown / paths)
    extra = (F.row_number().over(by_size) <= grown - share * paths).cast("long") if mode == "spread" else F.lit(0).cast("long")
    return groups.select("epoch", "path_sig", "size", (share + extra).cast("long").alias("quota"))


def distance(a: tuple[Column, Column], b: tuple[Column, Column], metric: str = "l1") -> Column:
    dx, dy = F.abs(a[0].cast("double") - b[0].cast("double")), F.abs(a[1].cast("double") - b[1].cast("double"))
    if metric == "l2":
        return F.sqrt(dx * dx + dy * dy)
    return F.greatest(dx, dy) if metric == "linf" else dx + dy


def leaf(k: int, radix: int = 2) -> Column:
    """The leaf of the tree that a candidate stands in: radix * k ranks share one, so it never holds more candidates."""
    return F.floor(F.col("lead") / (radix * k)).cast("long")


def distances(candidates: DataFrame, metric: str = "l1", k: int | None = None, radix: int = 2) -> DataFrame:
    """Distances between candidates of one path group, a < b; with k, of those that meet in a leaf of the tree, which are a bounded number."""
    rows = candidates.withColumn("node", leaf(k, radix) if k else F.lit(0).cast("long"))
    a, b = rows.alias("a"), rows.alias("b")
    pair = (F.col("a.epoch") == F.col("b.epoch")) & (F.col("a.path_sig") == F.col("b.path_sig")) & (F.col("a.node") == F.col("b.node")) & (F.col("a.lead") < F.col("b.lead"))
    d = distance((F.col("a.src_sig"), F.col("a.dst_sig")), (F.col("b.src_sig"), F.col("b.dst_sig")), metric)
    return a.join(b, pair).select(F.col("a.epoch").alias("epoch"), F.col("a.path_sig").alias("path_sig"), F.col("a.lead").alias("a"), F.col("b.lead").alias("b"), F.round(d, 6).alias("dist"))


# --- choices among the few candidates of a node -----------------------------------------------------------------------


def _matrix(points: np.ndarray, metric: str) -> np.ndarray:
    d = np.abs(points[:, None, :] - points[None, :, :])
    if metric == "l2":
        return np.sqrt((d**2).sum(-1))
    return d.max(-1) if metric == "linf" else d.sum(-1)


def farthest(points: np.ndarray, k: int, metric: str = "l1") -> list[int]:
    """Places of k points: the first one, then always the one farthest from those chosen; ties to the earlier place."""
    chosen = [0]
    d = _matrix(points, metric)
    gap = d[0].copy()
    while len(chosen) < min(k, len(points)):
        gap[chosen] = -1
        chosen.append(int(np.argmax(gap)))
        gap = np.minimum(gap, d[chosen[-1]])
    return chosen


def medoid(points: np.ndarray, k: int, metric: str = "l1", most: int = 20_000) -> list[int]:
    """The k points of least summed distance to their nearest one: all choices if there are few, else improved by swaps."""
    n, d = len(points), _matrix(points, metric)
    k = min(k, n)
    if k == n:
        return list(range(n))
    if math.comb(n, k) <= most:
        return list(min(itertools.combinations(range(n), k), key=lambda c: (round(float(d[list(c)].min(0).sum()), 9), c)))
    chosen = farthest(points, k, metric)
    cost = d[chosen].min(0).sum()
    while True:
        swaps = ((float(d[(trial := [*chosen[:i], j, *chosen[i + 1 :]])].min(0).sum()), trial) for i in range(k) for j in range(n) if j not in chosen)
        best, trial = min(swaps, key=lambda s: (round(s[0], 9), sorted(s[1])))
        if best >= cost - 1e-9:
            return sorted(chosen)
        cost, chosen = best, trial


def hierarchical(points: np.ndarray, k: int, metric: str = "l1") -> list[int]:
    """Joins the two clusters of least mean distance until k are left; each is represented by its point nearest to the others."""
    d = _matrix(points, metric)
    clusters = [[i] for i in range(len(points))]
    while len(clusters) > k:
        pairs = ((float(d[np.ix_(a, b)].mean()), i, j) for (i, a), (j, b) in itertools.combinations(enumerate(clusters), 2))
        _, i, j = min(pairs, key=lambda p: (round(p[0], 9), p[1], p[2]))
        clusters[i] = sorted(clusters[i] + clusters.pop(j))
    return sorted(min(c, key=lambda i: (round(float(d[i, c].sum()), 9), i)) for c in clusters)


def random_choice(ranks: list[int], k: int, seed: int = 0) -> list[int]:
    import hashlib

    order = sorted(range(len(ranks)), key=lambda i: (hashlib.md5(f"{ranks[i]}|{seed}".encode()).hexdigest(), ranks[i]))
    return sorted(order[:k])


def choose(points: np.ndarray, ranks: np.ndarray, k: int, method: str = "farthest", metric: str = "l1", seed: int = 0) -> list[int]:
    """Places, in order, of k of one path group's candidates, which stand in order of their ranks, by one of four methods."""
    if len(points) <= k:
        return list(range(len(points)))
    if method == "random":
        return random_choice(ranks.tolist(), k, seed)
    return sorted({"farthest": farthest, "medoid": medoid, "hierarchical": hierarchical}[method](points, k, metric))


def pick(group: pd.DataFrame, k: int, method: str = "farthest", metric: str = "l1", seed: int = 0) -> pd.DataFrame:
    """k rows of one path group's candidates (lead, src_sig, dst_sig)."""
    group = group.sort_values("lead").reset_index(drop=True)
    return group.iloc[choose(group[["src_sig", "dst_sig"]].astype(float).to_numpy(), group["lead"].to_numpy(), k, method, metric, seed)]


def tree_depth(ranks: int, k: int, radix: int = 2) -> int:
    """Levels of the reduction over 0..ranks-1: a leaf stands for radix * k ranks, every node joins what `radix` nodes kept."""
    leaves, levels = max(1, -(-ranks // (radix * k))), 1
    while leaves > 1:
        leaves, levels = -(-leaves // radix), levels + 1
    return levels


#: Rows that a group of the reduction may see, by which several levels share an exchange.
TOGETHER = 4096


def tree_topk(candidates: DataFrame, quotas: DataFrame, k: int, radix: int = 2, method: str = "farthest", metric: str = "l1", seed: int = 0) -> DataFrame:
    """Leads (epoch, path_sig, src_sig, dst_sig, lead, size) by a tree: each node keeps at most the quota of each path.

    A candidate's place in the tree follows from its lead's rank alone, so nothing is sorted or numbered, and the result doesn't depend on
    tasks. A node sees radix * k rows, or as many more as there are more paths than k, whatever the number of ranks. A group of an
    exchange handles a subtree of several levels, whose leaves hold `TOGETHER` rows at most; inside, levels follow one by one.
    """
    rows = candidates.select(*CANDIDATE).withColumn("src_sig", F.col("src_sig").cast("double")).withColumn("dst_sig", F.col("dst_sig").cast("double")).join(quotas.select("epoch", "path_sig", "quota"), ["epoch", "path_sig"])
    rows = rows.withColumn("node", leaf(k, radix))
    most = candidates.agg(F.max("lead")).first()[0]
    schema = rows.schema
    left = tree_depth(0 if most is None else most + 1, k, radix)
    at_once = max(1, 1 + math.floor(math.log(max(TOGETHER // (radix * k), 1), radix)))

    def keep(levels: int):
        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            path, lead, allowed, node = (pdf[c].to_numpy() for c in ("path_sig", "lead", "quota", "node"))
            points, at = pdf[["src_sig", "dst_sig"]].to_numpy(dtype=float), np.arange(len(pdf))
            for i in range(levels):
                if i:
                    node = node // radix
                at = at[np.lexsort((lead[at], path[at], node[at]))]
                edges = np.flatnonzero((np.diff(node[at]) != 0) | (np.diff(path[at]) != 0)) + 1
                at = np.concatenate([g if len(g) <= allowed[g[0]] else g[choose(points[g], lead[g], int(allowed[g[0]]), method, metric, seed)] for g in np.split(at, edges)])
            return pdf.iloc[at].assign(node=node[at])

        return run

    while left:
        levels = min(left, at_once)
        subtree = F.floor(F.col("node") / radix ** (levels - 1))
        rows = rows.groupBy("epoch", subtree.alias("subtree")).applyInPandas(keep(levels), schema).withColumn("node", F.floor(F.col("node") / radix).cast("long"))
        left -= levels
    return rows.select(*CANDIDATE)


def flat_topk(candidates: DataFrame, quotas: DataFrame, method: str = "farthest", metric: str = "l1", seed: int = 0, rounds: int | None = None) -> DataFrame:
    """Leads without a tree, from all candidates of a path group at once: the ceiling of quality. Farthest points take a round for each
    lead, in which every group finds its next one by an aggregate; random ones are the first by a digest of rank and seed."""
    rows = candidates.join(quotas.select("epoch", "path_sig", "quota"), ["epoch", "path_sig"])
    if method == "random":
        w = Window.partitionBy("epoch", "path_sig").orderBy(F.md5(F.concat(F.col("lead").cast("string"), F.lit(f"|{seed}")).cast("binary")), "lead")
        return rows.withColumn("n", F.row_number().over(w)).filter("n <= quota").select(*CANDIDATE)
    if method != "farthest":
        raise ValueError("without a tree: farthest or random")
    rounds = rounds or int(quotas.agg(F.max("quota")).first()[0] or 1)
    key = ["epoch", "path_sig"]
    seeds = rows.groupBy(*key).agg(F.min("lead").alias("chosen"))
    rows = cut(rows.join(seeds, key).withColumn("picked", F.when(F.col("lead") == F.col("chosen"), 1)).drop("chosen").withColumn("gap", F.lit(float("inf"))))
    for n in range(2, rounds + 1):
        last = rows.filter(F.col("picked") == n - 1).select(*key, F.col("src_sig").alias("sx"), F.col("dst_sig").alias("sy"))
        rows = rows.join(last, key, "left").withColumn("gap", F.least("gap", F.coalesce(distance((F.col("src_sig"), F.col("dst_sig")), (F.col("sx"), F.col("sy")), metric), F.lit(float("inf"))))).drop("sx", "sy")
        best = rows.filter("picked is null").groupBy(*key).agg(F.max(F.struct("gap", -F.col("lead"))).alias("b")).select(*key, (-F.col("b.col2")).alias("next"))
        rows = rows.join(best, key, "left").withColumn("picked", F.when((F.col("lead") == F.col("next")) & (F.col("quota") >= n), n).otherwise(F.col("picked"))).drop("next")
        rows = cut(rows)  # each round reads the one before three times
    return rows.filter("picked is not null").select(*CANDIDATE)


def assign(candidates: DataFrame, leads: DataFrame, metric: str = "l1") -> DataFrame:
    """(epoch, path_sig, cand, lead, dist): the nearest lead of the same path for each candidate; ties to the smaller rank. A path has few
    leads, so an equi-join on the path gives candidates times leads of a path."""
    few = leads.select("epoch", "path_sig", F.col("lead").alias("to"), F.col("src_sig").alias("lx"), F.col("dst_sig").alias("ly"))
    d = F.round(distance((F.col("src_sig"), F.col("dst_sig")), (F.col("lx"), F.col("ly")), metric), 6)
    rows = candidates.join(few, ["epoch", "path_sig"]).withColumn("d", d)
    return rows.groupBy("epoch", "path_sig", F.col("lead").alias("cand")).agg(F.min(F.struct("d", "to")).alias("b")).select("epoch", "path_sig", "cand", F.col("b.to").alias("lead"), F.col("b.d").alias("dist"))


def members(signatures: DataFrame, candidates: DataFrame, assigned: DataFrame, also: tuple[str, ...] = ()) -> DataFrame:
    """(epoch, rank, lead) of every rank."""
    own = candidates.select("epoch", "path_sig", "src_sig", "dst_sig", *also, F.col("lead").alias("cand"))
    return signatures.join(own, ["epoch", "path_sig", "src_sig", "dst_sig", *also]).join(assigned.select("epoch", "path_sig", "cand", "lead"), ["epoch", "path_sig", "cand"]).select("epoch", "rank", "lead")


def lead_table(member_rows: DataFrame) -> DataFrame:
    """(epoch, lead, size, ranks): one row for each cluster, its ranks as a rank list."""
    return ranklist.lists(member_rows.select("epoch", "lead", "rank"), ["epoch", "lead"]).select("epoch", "lead", F.col("n_ranks").alias("size"), "ranks")


def check_coverage(signatures: DataFrame, leads: DataFrame) -> DataFrame:
    """One row: how many path groups have no lead."""
    return signatures.select("epoch", "path_sig").distinct().join(leads, ["epoch", "path_sig"], "left_anti").agg(F.count(F.lit(1)).alias("uncovered"))


def clusters(
    signatures: DataFrame, k: int, method: str = "farthest", metric: str = "l1", radix: int = 2, quota_mode: str = "spread", tree: bool = True, seed: int = 0, also: tuple[str, ...] = (),
) -> tuple[DataFrame, DataFrame]:
    """Leads, and members (epoch, rank, lead), of signatures with an epoch."""
    cands = cut(collapse(signatures, also))
    quotas = quota(cands.groupBy("epoch", "path_sig").agg(F.sum("size").alias("size")), k, quota_mode)
    leads = cut(tree_topk(cands, quotas, k, radix, method, metric, seed) if tree else flat_topk(cands, quotas, method, metric, seed))
    return leads, members(signatures, cands, assign(cands, leads, metric), also)
