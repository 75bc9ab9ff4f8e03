"""Named traces over the given tables, and the runs that several queries share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import cluster, phase, signature, vote
from ..sources import skeletons, tables

TRACES = {"f1": tables.steady, "f2": tables.phased, "f3": tables.restless, "f4": tables.regional, "f5": tables.ordered, "conv": tables.turns, "docs": tables.lines}
#: Natural logs arrive in an order that is noise, so their digests don't depend on it.
ORDER = {"f1": "canonical", "f2": "canonical", "f3": "canonical", "f4": "canonical", "f5": "canonical", "conv": "mod10", "docs": "mod10"}


def trace(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return TRACES[name](spark, sf_dir)


def signatures(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return signature.path_signature(trace(spark, sf_dir, name), order=ORDER[name])


def triples(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return signature.interval_signatures(trace(spark, sf_dir, name), ORDER[name])


def votes(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return vote.count(signatures(spark, sf_dir, name))


def phases(spark: SparkSession, sf_dir: str, name: str, policy: str = "narrative") -> DataFrame:
    return phase.machine(votes(spark, sf_dir, name), policy)


def clustered(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Signature triples at the markers that cluster."""
    return cluster.at_clusterings(triples(spark, sf_dir, name), phases(spark, sf_dir, name))


def one_lead_a_path(keyed: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Leads and members when every path group has one lead."""
    return cluster.clusters(keyed, 1)


def path_leads(keyed: DataFrame) -> DataFrame:
    """(epoch, path_sig, lead, size): the smallest rank of each path group."""
    return keyed.groupBy("epoch", "path_sig").agg(F.min("rank").alias("lead"), F.count(F.lit(1)).alias("size"))


def program(spark: SparkSession, sf_dir: str, name: str, ranks: int | None = None) -> tuple[DataFrame, int]:
    """A skeleton's trace by strides, and its number of ranks: the largest square of the customers, at most 1024."""
    people = skeletons.customers(spark, sf_dir)
    spec = skeletons.PROGRAMS[name]
    n = ranks or skeletons.largest_square(people)
    if name.startswith("farm") and not ranks:
        n = min(int(name.split("_")[1]), people.count())
    return skeletons.strided(skeletons.trace(spark, people, n, spec), spec), n
