"""Helpers that the training-data operators share."""

from __future__ import annotations

import functools
import operator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.lineage import cut, discard, shared_folder

#: ASCII white space as a Java character class: space, tab to carriage return.
BLANK = r"[\x20\x09-\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def texts(docs: DataFrame) -> DataFrame:
    """doc_id and text alone: other columns, whatever their names, never get in the way."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


#: Rows that may be broadcast: a few numbers each, so 25 MB or so. Beyond, rows are dealt out by key.
LIGHT = 1 << 18
#: Groups that may be called hot: those of over total / HOT rows, so there are fewer than HOT.
HOT = 1000


def own_text(text: Column | str = "text") -> Column:
    """Tells rows with one doc_id apart: a digest of the text as it stands, null as empty."""
    return F.xxhash64(F.coalesce((F.col(text) if isinstance(text, str) else text).cast("string"), F.lit("")))


def light(table: DataFrame, most: int = LIGHT) -> DataFrame:
    """A written table as the small side of a join with texts: broadcast if a count of its rows allows it, else hashed partition by
    partition, so that texts are dealt out but never sorted."""
    return F.broadcast(table) if table.count() <= most else table.hint("shuffle_hash")


def _marked(docs: DataFrame, marks: DataFrame, how: str) -> DataFrame:
    marks = cut(marks.select(F.col("doc_id").alias("__doc"), F.col("own").alias("__own")).distinct())
    return docs.join(light(marks), docs["doc_id"].cast("long").eqNullSafe(F.col("__doc")) & (own_text(docs["text"]) == F.col("__own")), how)


def without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """docs less the rows that `gone` (doc_id, own) names; all columns stay."""
    return _marked(docs, gone, "left_anti")


def only(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """The rows of docs that `wanted` (doc_id, own) names."""
    return _marked(docs, wanted, "left_semi")


def with_groups(rows: DataFrame, groups: DataFrame, key: list[str], size: str, total: int, how: str = "inner", hot: int = HOT) -> DataFrame:
    """rows joined with the one row of `groups` of their key; `size` is the column with a group's number of rows, `total` all rows.

    A key with a large share of all rows would fill one task. Fewer than `hot` keys have over total / hot rows, so these groups are
    broadcast, whatever the data; their rows get a salt that spreads them in the join that the other rows need.
    """
    least = max(total // hot, 1)
    values = [c for c in groups.columns if c not in key]
    few = groups.filter(F.col(size) > least).select(*[F.col(c).alias(f"__few_{c}") for c in groups.columns])
    rest = groups.filter(F.col(size) <= least).select(*[F.col(c).alias(f"__rest_{c}") for c in groups.columns], (F.col(size) > least).cast("long").alias("__rest_salt"))
    names = rows.columns
    marked = rows
    same = [F.col(k).eqNullSafe(F.col(f"__few_{k}")) for k in key]
    marked = marked.join(F.broadcast(few), functools.reduce(operator.and_, same), "left")
    found = F.col(f"__few_{size}").isNotNull()
    marked = marked.withColumn("__salt", F.when(found, F.pmod(F.xxhash64(*names), F.lit(1 << 30)) + 1).otherwise(F.lit(0).cast("long")))
    same = [F.col(k) == F.col(f"__rest_{k}") for k in key] + [F.col("__salt") == F.col("__rest_salt")]
    out = marked.join(rest, functools.reduce(operator.and_, same), "left")
    if how == "inner":
        out = out.filter(found | F.col(f"__rest_{size}").isNotNull())
    return out.select(*names, *[F.when(found, F.col(f"__few_{c}")).otherwise(F.col(f"__rest_{c}")).alias(c) for c in values])


def hex_of_long(column: Column) -> Column:
    """A long's 16 lowercase hex digits, as an unsigned number."""
    return F.lower(F.lpad(F.hex(column), 16, "0"))


def batch_of(schema: pa.Schema, columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, schema)], schema=schema
    )


def text_slices(batch: pa.RecordBatch, column: str = "text", most: int = 1 << 20):
    """Slices of a batch whose texts hold about `most` bytes, a single longer text alone, so memory follows the longest text, not the batch."""
    data = batch.column(column)
    if not len(data):
        return
    wide = np.int64 if pa.types.is_large_string(data.type) else np.int32
    ends = np.cumsum(np.diff(np.frombuffer(data.buffers()[1], dtype=wide)[data.offset : data.offset + len(data) + 1]).astype(np.int64))
    at = 0
    while at < len(data):
        base = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, base + most, side="right")))
        yield batch.slice(at, to - at)
        at = to


__all__ = ["BLANK", "batch_of", "cut", "discard", "hex_of_long", "light", "only", "own_text", "shared_folder", "table", "text_slices", "texts", "with_groups", "without"]
