"""Exact dedup by progressive refinement, on DataFrame functions alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BLANK, cut, only, own_text, texts, with_groups, without

PREFIX = 256


def normalised(column="text"):
    """The text without blanks; null counts as empty."""
    return F.regexp_replace(F.coalesce(F.col(column), F.lit("")), f"{BLANK}+", "")


def _keys(docs: DataFrame, prefix: int, digest: bool) -> DataFrame:
    """A few numbers for each row: its code points, the normalised text's length and the digest of its first characters; with `digest`
    that of all of it."""
    rows = texts(docs).select("doc_id", own_text().alias("own"), F.length(F.coalesce("text", F.lit(""))).cast("long").alias("n_chars"), normalised().alias("t"))
    more = [F.sha2("t", 256).alias("digest")] if digest else []
    return cut(rows.select("doc_id", "own", "n_chars", F.length("t").cast("long").alias("size"), F.xxhash64(F.substring("t", 1, prefix)).alias("head"), *more))


def _refined(keys: DataFrame, total: int) -> DataFrame:
    """The rows that have a companion of the same length and, among these, the same first characters."""
    heads = keys.groupBy("size", "head").agg(F.count(F.lit(1)).alias("alike")).filter("alike > 1")
    return with_groups(keys, heads, ["size", "head"], "alike", total).drop("alike")


def _groups(rows: DataFrame) -> DataFrame:
    """(digest, group_size, keep_id, keep_own) of digests that two and more rows have. Counts and the first row of each length are combined
    before the exchange."""
    first = F.min(F.struct((-F.col("n_chars")).alias("longest"), F.col("doc_id").isNull().alias("absent"), "doc_id", "own"))
    out = rows.groupBy("digest").agg(F.count(F.lit(1)).alias("group_size"), first.alias("first")).filter("group_size > 1")
    return out.select("digest", "group_size", F.col("first.doc_id").alias("keep_id"), F.col("first.own").alias("keep_own"))


def exact_groups(docs: DataFrame, prefix: int = PREFIX) -> DataFrame:
    """(doc_id, own, digest, keep_id, keep_own, group_size) of each row that shares its text without blanks with another row.

    Rows are told apart by the length of the normalised text, then by the digest of its first `prefix` characters; only texts
    that still have a companion are read again, for the digest of everything. A group keeps the row with most code points in
    the original text, then the smallest doc_id (a null one only where no row has another). Null texts equal empty ones. Rows
    with one doc_id are told apart by `own`, a digest of their texts as they stand; rows that are equal in both stay together.
    Empty tables give no groups. What travels are a few numbers of each row; rows of a group with a large share of the
    corpus are spread over tasks.
    """
    keys = _keys(docs, prefix, False)
    left = cut(_refined(keys, keys.count()))
    full = cut(only(docs, left).select(F.col("doc_id").cast("long").alias("doc_id"), own_text().alias("own"), F.length(F.coalesce("text", F.lit(""))).cast("long").alias("n_chars"), F.sha2(normalised(), 256).alias("digest")))
    return with_groups(full.drop("n_chars"), _groups(full), ["digest"], "group_size", full.count())


def exact_dedup(docs: DataFrame, prefix: int = PREFIX) -> DataFrame:
    """A row for each row of docs: doc_id, keep_id, group_size, kept, text_sha256 (of the normalised text).

    The same refinement; as every row's digest is part of the result, it is taken in the one reading of the texts. `kept` holds for
    the keeper, and for rows that equal it in doc_id and text as it stands. Null texts count as empty; other columns of docs don't matter.
    """
    keys = _keys(docs, prefix, True)
    total = keys.count()
    groups = _groups(_refined(keys, total))
    out = with_groups(keys.select("doc_id", "own", "digest"), groups, ["digest"], "group_size", total, "left")
    return out.select(
        "doc_id", F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id")).alias("keep_id"), F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
        (F.col("group_size").isNull() | (F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("own") == F.col("keep_own")))).alias("kept"), F.col("digest").alias("text_sha256"),
    )


def drop_exact(docs: DataFrame) -> DataFrame:
    """docs without the copies; all columns stay. Rows of one doc_id with one and the same text are one document and stay together."""
    gone = exact_groups(docs).filter(~(F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("own") == F.col("keep_own"))))
    return without(docs, gone)


__all__ = ["exact_groups", "exact_dedup", "drop_exact", "normalised"]
