"""SimHash near-dedup: fingerprints, links within a radius by exact tiles, and components of the links."""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import batch_of, cut, discard, hex_of_long, own_text, text_slices, texts, with_groups, without

SHINGLE, SEED, RADIUS = 3, 42, 3
#: Bits of the parts a fingerprint is cut into; of len(PARTS) parts, RADIUS differing bits leave len(PARTS) - RADIUS whole.
PARTS = (13, 13, 13, 13, 12)
#: Rows of a tile side, the longest run that isn't cut into tiles, and rows held at once.
TILE, RUN, HELD = 512, 2048, 1 << 16
FINGERPRINT = pa.schema([("doc_id", pa.int64()), ("own", pa.int64()), ("fp", pa.int64())])
LINK = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def fingerprint(text: str | None, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """The 64-bit fingerprint of one text as a signed integer: a bit is set if over half the shingles' digests have it."""
    parts = (text or "").encode().lower().split()  # of bytes: A-Z and ASCII blanks alone
    if not parts:
        return 0
    flat = b" ".join(parts)
    ends = np.cumsum([len(p) + 1 for p in parts])
    begins = np.concatenate([[0], ends[:-1]]).tolist()
    n = max(1, len(parts) - shingle + 1)
    stops = (ends - 1).tolist()[-n:]
    digest = xxhash.xxh64_digest
    counts = np.zeros(64, dtype=np.int64)
    for at in range(0, n, 1 << 15):
        raw = b"".join([digest(flat[a:b], seed) for a, b in zip(begins[at : min(at + (1 << 15), n)], stops[at : at + (1 << 15)])])
        counts += np.unpackbits(np.frombuffer(raw, dtype=np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int32)
    return int(np.packbits(2 * counts > n).view(">i8")[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """(doc_id, own, fp) for every row; null and blank texts have fingerprint zero. `own` tells rows with one doc_id apart."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch):
                yield batch_of(FINGERPRINT, [part.column("doc_id"), part.column("own"), [fingerprint(t, shingle, seed) for t in part.column("text").to_pylist()]])

    return texts(docs).select("doc_id", own_text().alias("own"), "text").mapInArrow(run, "doc_id long, own long, fp long")


def forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """For each of n nodes the smallest node it is linked to, over any number of links."""
    low = np.arange(n)
    while True:
        least = np.minimum(low[a], low[b])
        new = low.copy()
        np.minimum.at(new, a, least)
        np.minimum.at(new, b, least)
        new = np.minimum(new, new[new])
        if (new == low).all():
            return low
        low = new


def tile_links(values: np.ndarray, group: np.ndarray, radius: int = RADIUS, tile: int = TILE) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of places in `values` of one group (groups stand together) with at most `radius` differing bits.

    Groups are compared in tiles, after sorting by population count; tiles whose counts differ by more than the radius
    are skipped, as so many bits differ at least.
    """
    bits = np.bitwise_count(values).astype(np.int16)
    order = np.lexsort((bits, group))
    values, bits, group = values[order], bits[order], group[order]
    edges = np.flatnonzero(np.diff(group)) + 1
    begins, stops = np.concatenate([[0], edges]), np.concatenate([edges, [len(values)]])
    found: list[tuple[np.ndarray, np.ndarray]] = []
    sizes = stops - begins
    # small groups: all at once, each row with the one d places on
    small = np.repeat(sizes <= 64, sizes)
    for d in range(1, min(64, int(sizes[sizes <= 64].max(initial=0)))):
        i = np.flatnonzero(small[:-d] & (group[:-d] == group[d:]))
        if not len(i):
            break
        i = i[np.bitwise_count(values[i] ^ values[i + d]) <= radius]
        found.append((i, i + d))
    for begin, stop in zip(begins[sizes > 64], stops[sizes > 64]):
        for x in range(begin, stop, tile):
            to_x = min(x + tile, stop)
            for y in range(x, stop, tile):
                if bits[y] - bits[to_x - 1] > radius:
                    break
                to_y = min(y + tile, stop)
                i, j = np.nonzero(np.bitwise_count(values[x:to_x, None] ^ values[None, y:to_y]) <= radius)
                i, j = i + x, j + y
                found.append((i[i < j], j[i < j]))
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return order[np.concatenate([f[0] for f in found])], order[np.concatenate([f[1] for f in found])]


def _keys(fp: Column, parts: tuple[int, ...], radius: int) -> Column:
    """One key for each choice of parts that could be the ones without a differing bit."""
    pieces, at = [], 0
    for width in parts:
        pieces.append(F.shiftrightunsigned(fp, at).bitwiseAND(F.lit((1 << width) - 1)))
        at += width
    keys = []
    for n, choice in enumerate(itertools.combinations(range(len(parts)), len(parts) - radius)):
        key = F.lit(n).cast("long")
        for i in choice:
            key = F.shiftleft(key, parts[i]).bitwiseOR(pieces[i])
        keys.append(key)
    return F.array(*keys)


def links(nodes: DataFrame, radius: int = RADIUS, parts: tuple[int, ...] = PARTS) -> DataFrame:
    """Links (a, b), a < b, that join what lies within `radius` bits, from rows (node, fp) with distinct fp.

    Two fingerprints within the radius agree on all bits of some len(parts) - radius parts, so only rows with such a key
    in common are compared. Keys with many rows are cut further, by population count and a hash, and every pair of
    these cells whose counts allow a link is one unit of work, so no task holds a whole group. Each unit gives the links
    of a spanning forest rather than all of its pairs; components stay the same.
    """
    keyed = nodes.select("node", "fp", F.explode(_keys(F.col("fp"), parts, radius)).alias("key"))
    sizes = keyed.groupBy("key").count().filter("count > 1")
    shared = keyed.join(sizes, "key")
    plain = shared.filter(F.col("count") <= RUN).select("key", F.lit(0).cast("long").alias("unit"), "node", "fp")
    wide = F.ceil(F.col("count") / RUN).cast("long")
    cells = (
        shared.filter(F.col("count") > RUN)
        .withColumn("wide", wide).withColumn("bits", F.bit_count("fp").cast("long"))
        .withColumn("cell", F.col("bits") * F.col("wide") + F.pmod(F.xxhash64("node"), F.col("wide")))
        .withColumn("other_bits", F.explode(F.sequence(F.greatest(F.col("bits") - radius, F.lit(0)), F.least(F.col("bits") + radius, F.lit(64)))))
        .withColumn("other", F.explode(F.sequence(F.col("other_bits") * F.col("wide"), (F.col("other_bits") + 1) * F.col("wide") - 1)))
        .select("key", F.xxhash64(F.least("cell", "other"), F.greatest("cell", "other")).alias("unit"), "node", "fp")
    )
    units = plain.unionByName(cells).repartition("key", "unit").sortWithinPartitions("key", "unit")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.zeros(0, np.int64)] * 4

        def joined(rows: list[np.ndarray]) -> pa.RecordBatch | None:
            key, unit, node, fp = rows
            group = np.concatenate([[0], np.cumsum((np.diff(key) != 0) | (np.diff(unit) != 0))])
            i, j = tile_links(fp.view(np.uint64), group, radius)
            if not len(i):
                return None
            names, at = np.unique(node, return_inverse=True)
            low = forest(len(names), at[i], at[j])
            moved = np.flatnonzero(low != np.arange(len(names)))
            return batch_of(LINK, [names[low[moved]], names[moved]])

        for batch in batches:
            held = [np.concatenate([h, c.to_numpy(zero_copy_only=False)]) for h, c in zip(held, batch.columns)]
            if len(held[0]) < HELD:
                continue
            # the last unit may go on in the next batch
            last = np.flatnonzero((held[0] != held[0][-1]) | (held[1] != held[1][-1]))
            stop = last[-1] + 1 if len(last) else 0
            if stop and (out := joined([h[:stop] for h in held])) is not None:
                yield out
            held = [h[stop:] for h in held]
        if len(held[0]) and (out := joined(held)) is not None:
            yield out

    return units.mapInArrow(run, "a long, b long").distinct()


def _shorter(edges: DataFrame, total: int) -> DataFrame:
    """One round: every node points its larger neighbours to its smallest one, then its smaller neighbours to the smallest. A hub is one
    key of these joins, so its edges are spread."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least("a", F.min("b")).alias("low"), F.count(F.lit(1)).alias("degree"))
    large = with_groups(both, least, ["a"], "degree", 2 * total).filter("b > a").select(F.col("low").alias("a"), "b").distinct()
    lows = large.groupBy("b").agg(F.min("a").alias("low"), F.count(F.lit(1)).alias("degree"))
    small = with_groups(large, lows, ["b"], "degree", 2 * total)
    ends = F.array(F.struct(F.col("low").alias("a"), "b"), F.struct(F.col("low").alias("a"), F.col("a").alias("b")))
    return small.select(F.explode(ends).alias("e")).select("e.a", "e.b").filter("a < b").distinct()


def components(edges: DataFrame, rounds: int = 120) -> DataFrame:
    """(node, component) of every node that has a link; component is its smallest node. edges: (a, b) with a < b.

    Two steps alternate until nothing changes. Links only ever get shorter, the number of rounds grows with the logarithm of a
    component's length, and the table is cut through the shared folder after each round, when the one before goes. Only counts
    reach the driver.
    """
    edges = cut(edges.filter("a < b").select("a", "b").distinct())
    state = None
    for _ in range(rounds):
        now = tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if now == state or not now[0]:
            break
        state, before = now, edges
        edges = cut(_shorter(before, now[0]))
        discard(before)
    else:
        raise RuntimeError("components didn't settle")
    return edges.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("component")).unionByName(edges.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct())


def _named(docs: DataFrame, shingle: int, seed: int, radius: int, parts: tuple[int, ...]) -> DataFrame:
    """(doc_id, own, fp, best) of every row; best is the first row (absent, doc_id, own) of its component.

    Equal fingerprints are one node, named by the fingerprint itself, so that rows without a doc_id, or with one that repeats, never
    stand for each other. A row's own class is looked up by its fingerprint, which a third of all rows may share.
    """
    prints = cut(fingerprints(docs, shingle, seed))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("absent"), "doc_id", "own"))
    nodes = cut(prints.groupBy("fp").agg(first.alias("first"), F.count(F.lit(1)).alias("rows")))
    found = components(links(nodes.select(F.col("fp").alias("node"), "fp"), radius, parts))
    classes = nodes.join(found, F.col("fp") == F.col("node"), "left").select("fp", "first", "rows", F.coalesce("component", "fp").alias("component"))
    best = classes.groupBy("component").agg(F.min("first").alias("best"), F.count(F.lit(1)).alias("prints"))
    named = cut(with_groups(classes, best, ["component"], "prints", nodes.count()).select("fp", "best", "rows"))
    return with_groups(prints, named, ["fp"], "rows", prints.count())


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, seed: int = SEED, radius: int = RADIUS, parts: tuple[int, ...] = PARTS) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row of docs; component_id is the smallest doc_id of the component.

    Null and blank texts share fingerprint zero and are linked like any other. A doc_id that repeats keeps a row each time. A null
    doc_id names no component, so component_id is null only where no row of it has a doc_id. An empty table gives no rows.
    """
    return _named(docs, shingle, seed, radius, parts).select("doc_id", hex_of_long(F.col("fp")).alias("fingerprint"), F.col("best.doc_id").alias("component_id"))


def drop_near(docs: DataFrame) -> DataFrame:
    """docs with one document of each component, the one with the smallest doc_id; all columns stay.

    Of rows with that doc_id and different texts one stays, by the digest of its text; rows that are equal in both are one document
    and stay together. Null doc_ids come last.
    """
    named = _named(docs, SHINGLE, SEED, RADIUS, PARTS)
    return without(docs, named.filter(~(F.col("doc_id").eqNullSafe(F.col("best.doc_id")) & (F.col("own") == F.col("best.own")))).select("doc_id", "own"))
