"""Substring dedup by relative Lempel-Ziv parsing over words.

The reference is everything that stands earlier: smaller doc_ids, then earlier starts. Its index holds the windows of
`window` words that repeat anywhere, each with the document that has it first. A document is parsed greedily: from a place
whose window stands earlier, a factor is copied word by word for as long as the next window, the one that ends one word
later, can be copied as well. Windows across a factor's end are looked up on their own, so a factor from another source may
begin inside the one before; what factors cover together are the duplicate spans. Other words are literals. Every factor
has `window` words at least. `sources` tells which document each factor's first window is copied from.

How the index is built without comparing documents:

1. A document whose whole sequence of words stands under a smaller doc_id is one factor. Only first copies go on.
2. Every window is named by its anchor, the `gram` words of least digest within it: equal windows have equal anchors. An
   anchor that occurs once in the corpus settles all its windows; their places go back to their documents. This leaves
   about as many rows as there are windows that do repeat.
3. Windows of repeated anchors are keyed by a 64-bit digest and keep their smallest doc_id. All rows of a key are merged
   before the exchange, so a passage that a third of all documents share is one row for each task.
4. What goes back to a document are the windows that it is the first to have; every other candidate is a copy. So no join
   meets all occurrences of a passage.

Two different windows of a corpus are taken for equal with a chance of about (windows with repeated anchors)^2 / 2^65.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BLANK, batch_of, text_slices, texts
from .words import grams, window_starts, words

WINDOW, GRAM = 20, 5
ANCHORS = pa.schema([("anchor", pa.int64()), ("doc", pa.int64()), ("text_key", pa.int64()), ("at", pa.int32())])
WINDOWS = pa.schema([("win", pa.int64()), ("doc", pa.int64())])
PARSED = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("factors", pa.list_(pa.struct([("start", pa.int64()), ("length", pa.int64()), ("head", pa.int64())]))), ("kept_sha256", pa.string()), ("kept", pa.string())])


def anchor_places(digest: np.ndarray, starts: np.ndarray, window: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """The digests of all grams, and for each window start the place of its anchor (the leftmost of least digest)."""
    g = grams(digest, gram)
    least, place = g[starts], starts.copy()
    for j in range(1, window - gram + 1):
        other = g[starts + j]
        less = other < least
        least[less], place[less] = other[less], (starts + j)[less]
    return g, place


def _anchors(window: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                w = words(part.column("text"))
                starts = window_starts(w.first, window)
                if not len(starts):
                    continue
                g, place = anchor_places(w.digest, starts, window, gram)
                place = place[np.concatenate([[True], np.diff(place) != 0])]
                at = np.searchsorted(w.first, place, side="right") - 1
                doc, key = (part.column(c).to_numpy(zero_copy_only=False)[at] for c in ("doc", "text_key"))
                yield batch_of(ANCHORS, [g[place].view(np.int64), doc, key, (place - w.first[at]).astype(np.int32)])

    return run


def _candidates(w, lists: pa.Array, window: int, gram: int):
    """Window starts whose anchors occur elsewhere too, and the text each lies in."""
    starts = window_starts(w.first, window)
    if not len(starts):
        return starts, starts
    _, place = anchor_places(w.digest, starts, window, gram)
    alone = np.zeros(len(w.digest) + 1, dtype=bool)
    n = np.diff(lists.offsets.to_numpy())
    alone[lists.flatten().to_numpy(zero_copy_only=False) + np.repeat(w.first[:-1], n)] = True
    starts = starts[~alone[place]]
    return starts, np.searchsorted(w.first, starts, side="right") - 1


def _windows(window: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                w = words(part.column("text"))
                starts, at = _candidates(w, part.column("alone").fill_null([]), window, gram)
                if len(starts):
                    yield batch_of(WINDOWS, [grams(w.digest, window)[starts].view(np.int64), part.column("doc").to_numpy(zero_copy_only=False)[at]])

    return run


def greedy_factors(dup: np.ndarray, heads: np.ndarray, first: np.ndarray, window: int) -> dict[int, list[dict]]:
    """Factors of each text from the starts of its copyable windows, in order: a factor goes on while the next start is copyable."""
    out: dict[int, list[dict]] = {}
    if not len(dup):
        return out
    text = np.searchsorted(first, dup, side="right") - 1
    edge = np.flatnonzero((np.diff(dup) != 1) | (np.diff(text) != 0)) + 1
    for a, b in zip([0, *edge.tolist()], [*edge.tolist(), len(dup)]):
        i = int(text[a])
        out.setdefault(i, []).append({"start": int(dup[a] - first[i]), "length": b - a + window - 1, "head": int(heads[a])})
    return out


def _parse(window: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                w = words(part.column("text"))
                n = len(part)
                counts = np.diff(w.first)
                dup = heads = np.zeros(0, dtype=np.int64)
                starts, at = _candidates(w, part.column("alone").fill_null([]), window, gram)
                if len(starts):
                    key = grams(w.digest, window)[starts]
                    firsts = part.column("firsts").fill_null([])
                    owner = np.repeat(np.arange(n), np.diff(firsts.offsets.to_numpy()))
                    own = firsts.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
                    # a start is new if its document is the first to have the window, and it is the first such start there
                    order = np.lexsort((starts, key, at))
                    again = np.zeros(len(starts), dtype=bool)
                    again[order[1:]] = (key[order[1:]] == key[order[:-1]]) & (at[order[1:]] == at[order[:-1]])
                    new = np.zeros(len(starts), dtype=bool)
                    bounds = np.searchsorted(owner, np.arange(n + 1))
                    for d in np.unique(at):
                        mine = slice(*np.searchsorted(at, [d, d + 1]))
                        new[mine] = np.isin(key[mine], own[bounds[d] : bounds[d + 1]])
                    found = again | ~new
                    dup, heads = starts[found], key[found].view(np.int64)
                factors = greedy_factors(dup, heads, w.first, window)
                for i in np.flatnonzero(~part.column("first_copy").to_numpy(zero_copy_only=False).astype(bool) & (counts >= window)).tolist():
                    factors[i] = [{"start": 0, "length": int(counts[i]), "head": None}]
                gone = np.zeros(len(w.digest), dtype=bool)  # what the factors cover; other words are literals
                for i, found in factors.items():
                    for f in found:
                        gone[w.first[i] + f["start"] : w.first[i] + f["start"] + f["length"]] = True
                sums = np.concatenate([[0], np.cumsum(gone)])
                removed = sums[w.first[1:]] - sums[w.first[:-1]]
                spans, texts_left = [factors.get(i, []) for i in range(n)], []
                for i in range(n):
                    a, b = w.first[i], w.first[i + 1]
                    if removed[i]:
                        kept = b" ".join([w.bytes_of(j) for j in (np.flatnonzero(~gone[a:b]) + a).tolist()])
                    else:
                        kept = b" ".join((part.column("text")[i].as_py() or "").encode().split())
                    texts_left.append(kept)
                yield batch_of(PARSED, [part.column("doc_id"), counts, removed, pa.array(spans, type=PARSED.field("factors").type), [hashlib.sha256(k).hexdigest() for k in texts_left], pa.array(texts_left, type=pa.binary()).cast(pa.string())])

    return run


WRITTEN = "doc_id long, n_words long, n_removed long, factors array<struct<start: long, length: long, head: long>>, kept_sha256 string, kept string"


class Reference:
    """The parts that parsing shares: rows with their first copies, places of anchors that occur once, and the index of windows."""

    def __init__(self, docs: DataFrame, window: int, gram: int):
        rows = texts(docs).withColumn("doc", F.coalesce("doc_id", F.lit(-(2**63)))).withColumn("text_key", F.xxhash64(F.coalesce("text", F.lit(""))))
        self.sequence = F.unhex(F.sha2(F.trim(F.regexp_replace(F.coalesce("text", F.lit("")), f"{BLANK}+", " ")), 256))
        self.rows, self.first = rows, rows.groupBy(self.sequence.alias("sequence")).agg(F.min("doc").alias("doc"))
        flagged = rows.join(self.first.groupBy("doc").agg(F.lit(True).alias("is_first")), "doc", "left").withColumn("first_copy", F.coalesce("is_first", F.lit(False))).drop("is_first")
        # places count in one text's words: rows with one doc_id, or none, are told apart by the digests of their texts
        alone = (
            flagged.filter("first_copy").select("doc", "doc_id", "text", "text_key").mapInArrow(_anchors(window, gram), "anchor long, doc long, text_key long, at int")
            .groupBy("anchor").agg(F.count(F.lit(1)).alias("n"), F.min("doc").alias("doc"), F.min("text_key").alias("text_key"), F.min("at").alias("at"))
            .filter("n = 1").select("doc", "text_key", "at").repartition("doc")
            .groupBy("doc", "text_key").agg(F.collect_list("at").alias("places")).groupBy("doc").agg(F.collect_list(F.struct("text_key", "places")).alias("texts"))
        )
        own = F.try_element_at(F.filter("texts", lambda t: t["text_key"] == F.col("text_key")), F.lit(1))["places"]
        self.listed = flagged.join(alone, "doc", "left").withColumn("alone", own).drop("texts", "text_key")
        self.index = self.listed.filter("first_copy").select("doc", "doc_id", "text", "alone").mapInArrow(_windows(window, gram), "win long, doc long").groupBy("win").agg(F.min("doc").alias("doc"))

    def parsed(self, window: int, gram: int) -> DataFrame:
        new = self.index.groupBy("doc").agg(F.collect_list("win").alias("firsts"))
        done = self.listed.join(new, "doc", "left").select("doc_id", "text", "first_copy", "alone", "firsts")
        return done.mapInArrow(_parse(window, gram), WRITTEN)


def parse(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """(doc_id, n_words, n_removed, factors, kept_sha256, kept) of every row of docs; kept is the text that is left, its words joined with one space; factors are (start, length) in words with the digest of
    their first window, null for a document that is a copy as a whole.

    Words are runs without ASCII blanks; null texts have none. Whole texts of any length. Rows with one doc_id are
    neither earlier nor later than each other, a null doc_id counts as the smallest.
    """
    return Reference(docs, window, gram).parsed(window, gram)


def sources(docs: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """(doc_id, start, length, source): each factor with the document that is the first to have its first window (for whole copies: the
    words of all of it). One row for each factor is joined with the index, so it is as large as the parse, not as the corpus."""
    reference = Reference(docs, window, gram)
    factors = reference.parsed(window, gram).select("doc_id", F.explode("factors").alias("f")).select("doc_id", "f.start", "f.length", "f.head")
    copied = factors.filter("head is not null").join(reference.index.select(F.col("win").alias("head"), F.col("doc").alias("source")), "head").drop("head")
    whole = factors.filter("head is null").drop("head")
    own = reference.rows.select("doc_id", reference.sequence.alias("sequence")).join(reference.first.withColumnRenamed("doc", "source"), "sequence").filter(~F.col("doc_id").eqNullSafe(F.col("source"))).drop("sequence")
    return copied.unionByName(whole.join(own, "doc_id"))
