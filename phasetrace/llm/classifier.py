"""Quality classifier by positive-unlabelled learning."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import batch_of, cut, text_slices, texts
from .words import words

#: Bounds of the sample that the model is fitted on: trusted positives, and unlabelled texts.
POSITIVES, UNLABELLED = 20_000, 40_000
_CLASSES = [[b] for b in range(33, 127) if not chr(b).isalnum()] + [list(range(65, 91)), list(range(97, 123)), list(range(48, 58)), [32], [10], list(range(128, 256)), list(range(0, 9)) + [127]]
_CLASS = np.full(256, len(_CLASSES), dtype=np.int64)
for _i, _bytes in enumerate(_CLASSES):
    _CLASS[_bytes] = _i
WIDTH = len(_CLASSES) + 1 + 6
FEATURES = pa.schema([("doc_id", pa.int64()), ("features", pa.list_(pa.float32()))])


def features(column: pa.Array) -> np.ndarray:
    """Of each text: shares of byte classes, the number and length of words, and how often words repeat."""
    column = column.cast(pa.string()).fill_null("")
    n = len(column)
    w = words(column)
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    sizes = np.diff(offsets)
    kinds = len(_CLASSES) + 1
    counts = np.empty((n, kinds))
    at = offsets - offsets[0]
    for i in range(n):
        counts[i] = np.bincount(_CLASS[w.data[at[i] : at[i + 1]]], minlength=kinds)
    shares = np.log1p(50 * counts / np.maximum(sizes, 1)[:, None])
    n_words = np.diff(w.first)
    owner = np.repeat(np.arange(n), n_words)
    some = np.maximum(n_words, 1)
    order = np.lexsort((w.digest, owner))
    fresh = np.ones(len(order), dtype=bool)
    fresh[1:] = (w.digest[order[1:]] != w.digest[order[:-1]]) | (owner[order[1:]] != owner[order[:-1]])
    distinct = np.bincount(owner[order[fresh]], minlength=n)
    same = np.zeros(len(owner), dtype=bool)
    same[1:] = (w.digest[1:] == w.digest[:-1]) & (owner[1:] == owner[:-1])
    pair = np.zeros(len(owner), dtype=np.int64)
    if len(owner) > 1:
        with np.errstate(over="ignore"):
            two = w.digest[:-1] * np.uint64(3) + w.digest[1:]
        inside = np.flatnonzero(owner[1:] == owner[:-1])
        o = inside[np.lexsort((two[inside], owner[inside]))]
        again = np.flatnonzero((two[o[1:]] == two[o[:-1]]) & (owner[o[1:]] == owner[o[:-1]]))
        pair[o[1:][again]] = 1
    lengths = (w.end - w.start).astype(float)
    rest = [
        np.log1p(n_words), np.bincount(owner, lengths, n) / some / 8, distinct / some,
        np.bincount(owner, same, n) / some, np.bincount(owner, pair, n) / some, np.log1p(np.bincount(owner, lengths > 30, n)),
    ]
    return np.concatenate([shares, np.stack(rest, axis=1)], axis=1)


@dataclass
class Model:
    centre: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    bias: float

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.centre) / self.scale, -8, 8) @ self.weights + self.bias
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit(positive: np.ndarray, unlabelled: np.ndarray, prior: float, steps: int = 400, rate: float = 0.05, decay: float = 1e-4) -> Model:
    """A linear model of least non-negative unbiased risk under the sigmoid loss, by Adam over the whole sample.

    The risk is prior * loss of positives as positive, plus what unlabelled texts lose as negative less prior * what positives
    lose as negative. That difference stands for the negatives' risk; where it falls below zero, the model fits noise, and
    the step undoes it instead. The loss is bounded, so far points don't drown that difference. The same sample gives the
    same model.
    """
    width = positive.shape[1] if len(positive) else WIDTH
    if not len(positive) or not len(unlabelled):
        return Model(np.zeros(width), np.ones(width), np.zeros(width), 0.0)
    centre, scale = unlabelled.mean(0), unlabelled.std(0) + 1e-3
    p, u = np.clip((positive - centre) / scale, -8, 8), np.clip((unlabelled - centre) / scale, -8, 8)
    p, u = np.c_[p, np.ones(len(p))], np.c_[u, np.ones(len(u))]
    theta = np.zeros(width + 1)
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    sig = lambda z: 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    for t in range(1, steps + 1):
        sp, su = sig(p @ theta), sig(u @ theta)
        up = -prior * (p.T @ (sp * (1 - sp))) / len(p)
        down = u.T @ (su * (1 - su)) / len(u) + up
        grad = (up + down if su.mean() >= prior * sp.mean() else -down) + decay * np.r_[theta[:-1], 0]
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        theta -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return Model(centre, scale, theta[:-1], float(theta[-1]))


def held_out(doc_id: Column | str = "doc_id") -> Column:
    """Rows whose labels are never learned from: crc32 of the doc_id as text leaves 1 modulo 3."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def _table(docs: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                x = features(part.column("text")).astype(np.float32)
                values = pa.ListArray.from_arrays(np.arange(0, x.size + 1, WIDTH, dtype=np.int32), pa.array(x.ravel()))
                yield batch_of(FEATURES, [part.column("doc_id"), values])

    return texts(docs).mapInArrow(run, "doc_id long, features array<float>")


def _rows(df: DataFrame) -> np.ndarray:
    got = df.select("features").toArrow()["features"].combine_chunks()
    return got.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, WIDTH)


def _bounded(df: DataFrame, most: int) -> DataFrame:
    """All rows, or of more than `most` about that many, chosen by a digest of doc_id."""
    n = df.count()
    return df if n <= most else df.filter(F.pmod(F.xxhash64(F.col("doc_id"), F.lit("sample")), F.lit(1 << 30)) < int((1 << 30) * most / n))


def train(table: DataFrame, labels: DataFrame, positives: int = POSITIVES, unlabelled: int = UNLABELLED) -> Model:
    """Fits on rows that aren't held out. The prior is the share of label 1 among the labelled ones. The samples are bounded by
    `positives` and `unlabelled` rows of WIDTH numbers, which reach the driver; everything else covers all rows."""
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).filter(~held_out() & F.col("quality").isNotNull())
    counts = marks.agg(F.avg("quality")).first()[0]
    trusted = marks.filter("quality = 1").select("doc_id").distinct()
    known = table.filter(~held_out())
    return fit(_rows(_bounded(known.join(trusted, "doc_id", "left_semi"), positives)), _rows(_bounded(known, unlabelled)), float(counts or 0.5))


def quality_scores(docs: DataFrame, labels: DataFrame, positives: int = POSITIVES, unlabelled: int = UNLABELLED) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row of docs, by its text alone. Null texts count as empty.

    Without positives every score is 0.5. Repeated rows score alike; labels of held-out rows are never read.
    """
    table = cut(_table(docs))
    model = train(table, labels, positives, unlabelled)
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column("features").flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, WIDTH)
            yield batch_of(schema, [batch.column("doc_id"), model.score(x)])

    scored = table.mapInArrow(run, "doc_id long, score double")
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs that the classifier predicts to be good; all columns stay."""
    model = train(cut(_table(docs)), labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                yield part.filter(pa.array(model.score(features(part.column("text"))) >= 0.5))

    return docs.mapInArrow(run, docs.schema)
