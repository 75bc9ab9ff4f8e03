"""Encoding, decoding and counting of tokens in tables of documents."""

from __future__ import annotations

import functools
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import bpe
from .common import batch_of, cut, text_slices, texts

# --- encoding and decoding by the automaton -------------------------------------------------------------------------

ENCODED = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.binary())])
DIGESTS = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])


def encode(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, n_tokens, ids): ids as little-endian unsigned 32-bit integers. Whole texts; null and empty ones have no ids. Every row by
    itself, so repeated rows, null doc_ids and empty tables need no rule, and other columns don't matter."""
    path = vocabulary or bpe.vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = bpe.codec(path)
        for batch in batches:
            for part in text_slices(batch):
                ids = [codec.encode(t) for t in part.column("text").to_pylist()]
                yield batch_of(ENCODED, [part.column("doc_id"), [len(x) // 4 for x in ids], ids])

    return texts(docs).mapInArrow(run, "doc_id long, n_tokens long, ids binary")


def decode(encoded: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, text) from (doc_id, ids); null ids give null."""
    path = vocabulary or bpe.vocabulary_path()
    schema = pa.schema([("doc_id", pa.int64()), ("text", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = bpe.codec(path)
        for batch in batches:
            yield batch_of(schema, [batch.column("doc_id"), [None if x is None else codec.decode(x) for x in batch.column("ids").to_pylist()]])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """Digests of each document's ids and of what they decode to, in one pass: neither ids nor texts leave the task. Rows as in `encode`."""
    path = vocabulary or bpe.vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec, sha = bpe.codec(path), hashlib.sha256
        for batch in batches:
            for part in text_slices(batch):
                ids = [codec.encode(t) for t in part.column("text").to_pylist()]
                yield batch_of(
                    DIGESTS,
                    [part.column("doc_id"), [len(x) // 4 for x in ids], [sha(x).hexdigest() for x in ids], [sha(codec.decode(x).encode()).hexdigest() for x in ids]],
                )

    return texts(docs).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


# --- a fast encoder for operators that only need the ids ---------------------------------------------------------------

_LONG = re.compile(r"\S{4000}|\s{4000}")


class Encoder:
    """Ids by a rank file, for texts whose pieces aren't extremely long; the automaton, whose time is linear, takes those."""

    def __init__(self, path: str):
        import tiktoken

        self.path = path
        ranks, added = bpe.labels(path)
        self.fast = tiktoken.Encoding("ids", pat_str=bpe.SPLIT.pattern, mergeable_ranks=ranks, special_tokens=added)

    def encode(self, text: str | None) -> np.ndarray:
        if not text:
            return np.zeros(0, dtype=np.uint32)
        if len(text) >= 4000 and _LONG.search(text):
            return np.frombuffer(bpe.codec(self.path).encode(text), dtype="<u4")  # compiled when first needed
        return np.asarray(self.fast.encode_to_numpy(text, allowed_special="all"), dtype=np.uint32)


@functools.lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    return Encoder(path)


# --- separator scan ---------------------------------------------------------------------------------------------------

#: Tokens in a block of a flat file, and the id that ends a document.
BLOCK, SEPARATOR = 1 << 16, 50256
#: Bytes of an id in a flat file.
WIDTH = 2
BLOCKS = pa.schema([("file", pa.int64()), ("block", pa.int64()), ("ids", pa.binary())])
SCANNED = pa.schema([("file", pa.int64()), ("block", pa.int64()), ("n_ids", pa.int64()), ("ends", pa.list_(pa.int64()))])


def _typed(width: int) -> str:
    if width not in (1, 2, 4, 8):
        raise ValueError("ids of 1, 2, 4 or 8 bytes")
    return f"<u{width}"


def flat_files(docs: DataFrame, vocabulary: str | None = None, block: int = BLOCK, separator: int = SEPARATOR, width: int = WIDTH) -> tuple[DataFrame, DataFrame]:
    """Writes flat token files to the shared folder, one for each partition of docs: ids as little-endian integers of `width` bytes, every
    document closed by the separator, in the order of the rows. An id that `width` bytes can't hold is an error. Returns blocks (file, block, ids), which know nothing of documents,
    and the manifest (file, ordinal, doc_id). Both come from one pass, so they agree whatever is run again."""
    path = vocabulary or bpe.vocabulary_path()
    schema = pa.schema([*BLOCKS, ("doc_ids", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        ids_of, file, number, rest, at = encoder(path), TaskContext.get().partitionId(), 0, b"", 0
        end = _packed(np.array([separator]), width)
        for batch in batches:
            for part in text_slices(batch):
                flat = b"".join([rest, *[x for t in part.column("text").to_pylist() for x in (_plain_ids(ids_of, t, separator, width), end)]])
                size = width * block
                whole = len(flat) // size
                blocks = [flat[size * i : size * (i + 1)] for i in range(whole)]
                rest = flat[size * whole :]
                yield batch_of(schema, [[file] * (whole + 1), [at, *range(number, number + whole)], [None, *blocks], [part.column("doc_id").to_pylist(), *[None] * whole]])
                number += whole
                at += len(part)
        if rest:
            yield batch_of(schema, [[file], [number], [rest], [None]])

    both = cut(texts(docs).mapInArrow(run, "file long, block long, ids binary, doc_ids array<long>"), compression="zstd")
    manifest = both.filter("doc_ids is not null").select("file", F.col("block").alias("from"), F.posexplode("doc_ids").alias("i", "doc_id"))
    return both.filter("ids is not null").drop("doc_ids"), manifest.select("file", (F.col("from") + F.col("i")).alias("ordinal"), "doc_id")


def _packed(ids: np.ndarray, width: int) -> bytes:
    if len(ids) and int(ids.max()) >= 1 << (8 * width):
        raise OverflowError(f"id {int(ids.max())} doesn't fit {width} bytes")
    return ids.astype(_typed(width)).tobytes()


def _plain_ids(ids_of: Encoder, text: str | None, separator: int, width: int) -> bytes:
    """A text's ids; the separator's own string in a text is ordinary text here, or the text would end early."""
    ids = ids_of.encode(text)
    if (ids == separator).any():
        ids = np.asarray(ids_of.fast.encode_ordinary(text), dtype=np.uint32)
    return _packed(ids, width)


def read_flat_files(spark: SparkSession, path: str, width: int = WIDTH, block: int = BLOCK) -> DataFrame:
    """Blocks (file, block, ids) of flat files of little-endian ids of `width` bytes under a path; ids stay as they are, so the scan needs the
    same width. Files up to the 2 GB that Spark reads as one value; larger ones are for the writer to split. A file whose size is
    no multiple of `width` is an error."""
    _typed(width)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, content in zip(batch.column("file").to_pylist(), batch.column("content")):
                data = content.as_buffer()
                if len(data) % width:
                    raise ValueError(f"{len(data)} bytes hold no whole ids of {width} bytes")
                for i, at in enumerate(range(0, len(data), width * block)):
                    yield batch_of(BLOCKS, [[file], [i], [data[at : at + width * block].to_pybytes()]])

    files = spark.read.format("binaryFile").load(path).select(F.xxhash64("path").alias("file"), "content")
    return files.mapInArrow(run, "file long, block long, ids binary")


def separator_scan(blocks: DataFrame, separator: int = SEPARATOR, group: int = 1024, width: int = WIDTH) -> DataFrame:
    """Token counts of the documents of flat files: (file, ordinal, n_tokens), without separators. `width`: bytes of an id.

    Each block is searched at once for separators. A document's end lies at (tokens in earlier blocks + place in the
    block); its length is the distance from the end before. Both carries, tokens and last end, come from a prefix
    scan in two levels: groups of `group` blocks, then blocks within a group, so no task holds a large file's blocks.
    A file's last document may lack a separator; no document follows the last separator. Empty files have none.
    """
    kind = _typed(width)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = [np.frombuffer(x, dtype=kind) for x in batch.column("ids").to_pylist()]
            yield batch_of(SCANNED, [batch.column("file"), batch.column("block"), [len(x) for x in ids], [np.flatnonzero(x == separator) for x in ids]])

    scanned = cut(
        blocks.select("file", "block", "ids").mapInArrow(run, "file long, block long, n_ids long, ends array<long>").withColumn("part", F.floor(F.col("block") / group))
    )
    size = F.size("ends").cast("long")
    within, across = Window.partitionBy("file", "part").orderBy("block"), Window.partitionBy("file").orderBy("part")
    before = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    parts = scanned.groupBy("file", "part").agg(
        F.sum("n_ids").alias("part_ids"), F.sum(size).alias("part_ends"), F.max(F.when(size > 0, F.struct("block", F.element_at(F.when(size > 0, F.col("ends")), -1).alias("end")))).alias("last"),
        F.max("block").alias("last_block"),
    )
    # ids of the part up to its last end: what stands after that end is carried on
    tail = (
        scanned.join(parts.select("file", "part", F.col("last.block").alias("last_at")), ["file", "part"])
        .groupBy("file", "part").agg(F.sum(F.when(F.col("block") < F.col("last_at"), F.col("n_ids")).otherwise(0)).alias("ids_before_last"))
    )
    parts = parts.join(tail, ["file", "part"]).select(
        "file", "part",
        F.coalesce(F.sum("part_ids").over(before(across)), F.lit(0)).alias("base"),
        F.coalesce(F.sum("part_ends").over(before(across)), F.lit(0)).alias("docs_before"),
        F.when(F.col("last").isNotNull(), F.col("ids_before_last") + F.col("last.end")).alias("last_end"),
        (F.max("part").over(Window.partitionBy("file"))).alias("final_part"),
    ).withColumn("part_last", F.last(F.col("base") + F.col("last_end"), ignorenulls=True).over(before(across)))
    placed = (
        scanned.join(parts.drop("last_end"), ["file", "part"])
        .withColumn("base", F.col("base") + F.coalesce(F.sum("n_ids").over(before(within)), F.lit(0)))
        .withColumn("docs_before", F.col("docs_before") + F.coalesce(F.sum(size).over(before(within)), F.lit(0)))
        .withColumn("end", F.when(size > 0, F.col("base") + F.element_at(F.when(size > 0, F.col("ends")), -1)))
        .withColumn("carry", F.coalesce(F.last("end", ignorenulls=True).over(before(within)), "part_last", F.lit(-1).cast("long")))
        .withColumn("final", (F.col("part") == F.col("final_part")) & (F.lead("block").over(within).isNull()))
    )
    marks = F.transform("ends", lambda e: e + F.col("base"))
    # an unclosed last document ends where its file does
    open_end = F.when(F.col("final") & (F.coalesce("end", "carry") < F.col("base") + F.col("n_ids") - 1), F.array(F.col("base") + F.col("n_ids"))).otherwise(F.array().cast("array<bigint>"))
    ends = placed.select("file", "docs_before", "carry", F.concat(marks, open_end).alias("marks")).select(
        "file", "docs_before", F.posexplode(F.transform("marks", lambda e, i: e - F.when(i == 0, F.col("carry")).otherwise(F.element_at("marks", F.greatest(i, F.lit(1)))) - 1)).alias("i", "n_tokens")
    )
    return ends.select("file", (F.col("docs_before") + F.col("i")).alias("ordinal"), "n_tokens")


def count_tokens(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, file, ordinal, n_tokens): documents written to flat token files and counted there by the separator scan.

    doc_id joins by place (file, ordinal). Null texts count as empty: 0 tokens; a doc_id that repeats has a row each time.
    """
    blocks, manifest = flat_files(docs, vocabulary)
    return manifest.join(separator_scan(blocks), ["file", "ordinal"]).select("doc_id", "file", "ordinal", "n_tokens")
