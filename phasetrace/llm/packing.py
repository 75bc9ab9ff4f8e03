"""Harmonic packing of token sequences."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import bpe
from .common import batch_of, text_slices, texts
from .tokens import encoder

CAPACITY, END = 2048, 1
#: Shortest power of two that documents are cut to; what is left of a document is shorter than this.
SHORTEST = 64
PIECES = pa.schema(
    [("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64()), ("ids", pa.list_(pa.int32()))]
)
WRITTEN = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids array<int>"


def cuts(n: int, capacity: int = CAPACITY, shortest: int = SHORTEST) -> list[tuple[int, int]]:
    """Pieces (start, length) of a document of n ids: whole sequences, then falling powers of two, then a rest below `shortest`."""
    out, at = [(i, capacity) for i in range(0, n - capacity + 1, capacity)], n - n % capacity
    size = capacity // 2
    while size >= shortest:
        if n - at >= size:
            out.append((at, size))
            at += size
        size //= 2
    return [*out, (at, n - at)] if n > at else out


class Numbers:
    """Numbers of one worker's sequences, which no other worker uses."""

    def __init__(self, worker: int):
        self.next = worker << 40

    def new(self) -> int:
        self.next += 1
        return self.next - 1


def pack(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, end: int = END) -> DataFrame:
    """Packs every document's ids, closed by `end`, into sequences of at most `capacity` ids; a row for each piece, with its ids.

    Pieces fall into classes of lengths in (capacity / (k + 1), capacity / k]; a sequence of class k takes k of them.
    Each partition is a worker that fills its own sequences: no exchange, and what it holds is a few numbers for each
    class. Pieces are whole sequences, powers of two, or a rest shorter than 64 ids, whose class wastes under 1/32.
    A power-of-two class of which a worker has too few pieces at the end gives its sequences up in powers of two (see
    `_finish`), so only unfinished sequences of rests are padded. Null and empty texts are the end id alone.
    """
    path = vocabulary or bpe.vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        ids_of, numbers = encoder(path), Numbers(TaskContext.get().partitionId())
        waiting: dict[int, list[list]] = {}  # pieces of a class of which no full sequence has formed
        tail = np.array([end], dtype="<u4").tobytes()
        for batch in batches:
            for part in text_slices(batch):
                rows: list[list] = []
                for doc, text in zip(part.column("doc_id").to_pylist(), part.column("text").to_pylist()):
                    flat = ids_of.encode(text).astype("<u4").tobytes() + tail
                    n = len(flat) // 4
                    for start, length in cuts(n, capacity):
                        k = capacity // length
                        group = waiting.setdefault(k, [])
                        piece = flat[4 * start : 4 * (start + length)]
                        group.append([doc, start, length, zlib.crc32(piece), n, np.frombuffer(piece, dtype="<i4")])
                        if len(group) == k:
                            rows += _placed(group, numbers.new())
                            waiting[k] = []
                if rows:
                    yield batch_of(PIECES, [list(c) for c in zip(*rows)])
        if rows := _finish(waiting, numbers, capacity):
            yield batch_of(PIECES, [list(c) for c in zip(*rows)])

    return texts(docs).mapInArrow(run, WRITTEN)


def _placed(group: list[list], sequence: int) -> list[list]:
    out, at = [], 0
    for piece in group:
        out.append([*piece[:5], sequence, at, piece[5]])
        at += piece[2]
    return out


def _finish(waiting: dict[int, list[list]], numbers: Numbers, capacity: int) -> list[list]:
    """Sequences from what no class could fill: powers of two together, which need no padding, then the short rests, longest first."""
    rows: list[list] = []
    rest: list[list] = []
    for k, group in sorted(waiting.items()):
        even = [p for p in group if p[2] & (p[2] - 1) == 0]
        rest += [p for p in group if p[2] & (p[2] - 1)]
        while even:  # equal lengths: as many as the largest power of two that is there
            take = 1 << (len(even).bit_length() - 1)
            lengths = {p[2] for p in even[:take]}
            if len(lengths) > 1:
                size = max(lengths)
                even.sort(key=lambda p: p[2] != size)
                take = 1 << (sum(p[2] == size for p in even).bit_length() - 1)
            rows += _placed(even[:take], numbers.new())
            even = even[take:]
    rest.sort(key=lambda p: -p[2])
    bins: list[tuple[int, list[list]]] = []
    for piece in rest:
        for i, (used, group) in enumerate(bins):
            if used + piece[2] <= capacity:
                group.append(piece)
                bins[i] = (used + piece[2], group)
                break
        else:
            bins.append((piece[2], [piece]))
    for _, group in bins:
        rows += _placed(group, numbers.new())
    return rows
