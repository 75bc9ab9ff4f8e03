"""Quality rules: counts within a text, and lines that too many documents of one host share."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch_of, cut, text_slices, with_groups
from .words import grams, window_starts, words

WINDOW = 8
#: A line goes if over this share of a host's documents has it and over LEAST do, or if over MOST do; a document goes if less than KEEP of
#: its words stay. Measured: in hosts of 500 documents (sf0.1) one line stands in 43 to 66 of them and no other in more than 24; in hosts of
#: 50 (sf0.01) the same line in 4 to 11 and no other in more than 5. MOST is what SHARE allows a host of 500.
SHARE, LEAST, MOST, KEEP = 0.06, 5, 30, 0.3
_SYMBOLS = np.zeros(256, dtype=np.int32)
_SYMBOLS[[ord(c) for c in "#*$%&|<>"]] = 1  # fixed values: the symbols that are counted
_LEAD = np.array([0 if 0x80 <= b < 0xC0 else 1 for b in range(256)], dtype=np.int32)  # bytes that begin a code point
STATS = pa.schema([("doc_id", pa.int64()), ("row", pa.int64()), ("host", pa.string()), *[(c, pa.int64()) for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")], ("lines", pa.list_(pa.struct([("line", pa.int64()), ("words", pa.int64())])))])


def _sums(flags: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    return total[bounds[1:]] - total[bounds[:-1]]


def _line_key(words_of_line: list[bytes]) -> bytes:
    return b" ".join(words_of_line).lower()


def text_counts(column: pa.Array) -> tuple[list, list]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of each text, and each text's distinct normalised lines with
    their words, repeats included. A line is normalised by joining its words with one space and lower-casing A-Z."""
    import xxhash

    column = column.cast(pa.string()).fill_null("")
    w = words(column)
    n_words = np.diff(w.first)
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    bounds = offsets - offsets[0]
    symbols = _sums(_SYMBOLS[w.data], bounds)
    lead = np.concatenate([[0], np.cumsum(_LEAD[w.data], dtype=np.int64)])
    chars = _sums(lead[w.end] - lead[w.start], w.first)
    starts = window_starts(w.first, WINDOW)
    covered = np.zeros(len(w.digest) + 1, dtype=np.int64)
    if len(starts):
        key, at = grams(w.digest, WINDOW)[starts], np.searchsorted(w.first, starts, side="right")
        order = np.lexsort((key, at))
        same = (key[order[1:]] == key[order[:-1]]) & (at[order[1:]] == at[order[:-1]])
        twice = np.zeros(len(starts), dtype=bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        np.add.at(covered, starts[twice], 1)
        np.add.at(covered, starts[twice] + WINDOW, -1)
    repeated = _sums(np.cumsum(covered[:-1]) > 0, w.first)
    dups, lines = [], []
    for text in column.to_pylist():
        seen: set[bytes] = set()
        again, kept = 0, {}
        for line in text.encode().split(b"\n"):
            parts = line.split()
            if parts:
                again += line in seen
                seen.add(line)
                key = xxhash.xxh64_intdigest(_line_key(parts)) - (1 << 63)
                kept[key] = kept.get(key, 0) + len(parts)
        dups.append(again)
        lines.append([{"line": k, "words": v} for k, v in kept.items()])
    return [n_words, chars, symbols, dups, repeated], lines


def _stats(docs: DataFrame, host: str) -> DataFrame:
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(F.col(host).cast("string"), F.lit("")).alias("host"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        row = TaskContext.get().partitionId() << 40
        for batch in batches:
            for part in text_slices(batch):
                counts, lines = text_counts(part.column("text"))
                yield batch_of(STATS, [part.column("doc_id"), np.arange(row, row + len(part)), part.column("host"), *counts, pa.array(lines, type=STATS.field("lines").type)])
                row += len(part)

    return cut(plain.mapInArrow(run, "doc_id long, row long, host string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, lines array<struct<line: long, words: long>>"))


def _common_lines(stats: DataFrame, share: float, least: int, most: int) -> tuple[DataFrame, DataFrame]:
    """Each row's lines, and the lines (host, line, n) that go, n being their documents. A host with a large share of the documents
    has a large share of the lines; its row is broadcast."""
    hosts = stats.groupBy("host").agg(F.count(F.lit(1)).alias("n_docs"))
    entries = stats.select("row", "host", F.explode("lines").alias("l")).select("row", "host", "l.line", "l.words")
    often = entries.groupBy("host", "line").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > min(least, most))
    common = with_groups(often, hosts, ["host"], "n_docs", stats.count()).filter((F.col("n") > most) | ((F.col("n") > least) & (F.col("n") > share * F.col("n_docs"))))
    return entries, cut(common.select("host", "line", "n"))


def quality_rules(docs: DataFrame, host: str = "source", share: float = SHARE, least: int = LEAST, keep: float = KEEP, most: int = MOST) -> DataFrame:
    """A row for each row of docs: its counts, base_failed, words_left after common lines went, and kept.

    Normalised lines are counted by host, once for each document. A line goes where its documents exceed `most`, or
    both `least` and `share` of the host's documents; a document is rejected if less than `keep` of its words are left. Null texts count
    as empty, a null host is a host of its own; rows with one doc_id are separate documents. One pass over the texts
    makes counts and line digests; only digests travel, and line counts are combined before they do. A line that a large share of
    all documents have is one key, so its entries are spread.
    """
    stats = _stats(docs, host)
    entries, common = _common_lines(stats, share, least, most)
    lost = with_groups(entries, common, ["host", "line"], "n", stats.count()).groupBy("row").agg(F.sum("words").alias("lost"))
    left = F.col("n_words") - F.coalesce("lost", F.lit(0))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return stats.drop("lines").join(lost, "row", "left").select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        failed.alias("base_failed"), left.alias("words_left"), (~failed & (left >= keep * F.col("n_words"))).alias("kept"),
    )


def without_common_lines(docs: DataFrame, host: str = "source", share: float = SHARE, least: int = LEAST, most: int = MOST) -> DataFrame:
    """docs with the lines that `quality_rules` counts as common taken out of the texts; columns and rows stay, n_chars follows the text."""
    _, common = _common_lines(_stats(docs, host), share, least, most)
    gone = common.groupBy("host").agg(F.collect_list("line").alias("_gone")).withColumnRenamed("host", "_host")
    schema, names = docs.schema, docs.columns
    kinds = [names.index(c) for c in ("n_chars",) if c in names and schema[c].dataType.simpleString() in ("bigint", "int")]

    def clean(text: str | None, lines: set[int]) -> str | None:
        import xxhash

        if not text or not lines:
            return text
        keep = [x for x in text.split("\n") if not (parts := x.encode().split()) or xxhash.xxh64_intdigest(_line_key(parts)) - (1 << 63) not in lines]
        return "\n".join(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets: dict[str, set[int]] = {}
        for batch in batches:
            for part in text_slices(batch, "text"):
                hosts, lists = part.column(len(names)).to_pylist(), part.column(len(names) + 1)
                for i, h in enumerate(hosts):
                    if h not in sets:
                        sets[h] = set(lists[i].as_py() or [])
                where = names.index("text")
                old = part.column(where).to_pylist()
                new = [clean(t, sets[h]) for t, h in zip(old, hosts)]
                columns = list(part.columns)[: len(names)]
                columns[where] = pa.array(new, type=part.schema.field(where).type)
                for i in kinds:
                    columns[i] = pa.array([n if x == y else len(y) for x, y, n in zip(old, new, columns[i].to_pylist())], type=part.schema.field(i).type)
                yield pa.RecordBatch.from_arrays(columns, schema=pa.schema([part.schema.field(i) for i in range(len(names))]))

    keyed = docs.withColumn("_host", F.coalesce(F.col(host).cast("string"), F.lit("")))
    return keyed.join(gone, "_host", "left").select(*names, "_host", "_gone").mapInArrow(run, schema)


__all__ = ["quality_rules", "text_counts", "without_common_lines"]
