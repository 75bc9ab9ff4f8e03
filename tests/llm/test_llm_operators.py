"""The training-data operators against plain versions, on the small tables and on awkward rows."""

import hashlib
import math
import os
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from phasetrace.llm import bpe, classifier, common, dedup, licenses, packing, quality, rlz, secrets, simhash, tokens
from phasetrace.llm import queries as llm

WORD = re.compile(r"[^\x20\x09-\x0D]+")
PASSAGE = " ".join(f"w{i}" for i in range(40))


def awkward():
    base = " ".join(f"alpha{i % 97} beta{i % 89}" for i in range(120))
    rows = [
        (0, None), (1, ""), (2, " \t\n"), (3, base), (4, base), (5, base.replace("alpha3 ", "gamma ")), (6, base.replace(" ", "  ")), (7, PASSAGE),
        (8, "start " + PASSAGE + " end"), (9, "a " * 300), (10, PASSAGE + " x " + PASSAGE), (11, "token = abcdefgh AKIA" + "B1" * 8 + " " + "0a" * 20 + " password:short"),
        (12, "Released under the MIT License.\nmore"), (13, "é ß K İ " * 12), (14, "under the mit license under\tthe MIT license! cc-by-nc"), (15, "x" * 3000 + " " + "y" * 9),
        (16, "<|endoftext|> a<|endoftext|>b"), (17, "secret='Zk9qR7vX2mW4tB8nL1pC6yD3' id 123e4567-e89b-12d3-a456-426614174000"), (18, base), (18, base + " tail"), (None, PASSAGE), (None, None),
        (19, "one\x1ctwo\x85three　four"), (-5, PASSAGE), (20, "\n".join(["same line here"] * 5)),
    ]
    return [(i, t, "en", f"src{(i or 0) % 2}", len(t or "")) for i, t in rows]


@pytest.fixture(scope="module")
def docs(spark):
    clash = spark.createDataFrame(awkward(), "doc_id long, text string, lang string, source string, n_chars long")
    return clash.withColumn("doc", F.lit(1)).withColumn("size", F.lit("x")).withColumn("node", F.lit(2)).withColumn("count", F.lit(3)).repartition(3)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


@pytest.fixture(scope="module")
def real(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def by_id(rows):
    return sorted((tuple(r) for r in rows), key=lambda r: tuple((x is not None, x) if not isinstance(x, list) else (True, str(x)) for x in r))


def both(docs, real):
    return [[(r.doc_id, r.text) for r in d.select("doc_id", "text").collect()] for d in (docs, real)]


def test_secrets(docs, real, empty):
    enc = secrets._encoding(secrets.vocabulary_path())
    for d in (docs, real):
        want = []
        for i, t in ((r.doc_id, r.text) for r in d.select("doc_id", "text").collect()):
            t = t or ""
            spans = [(m.start(), 0, m.end()) for m in re.finditer(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t, re.A) if len(m[2]) >= 8]
            spans += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 16]
            spans += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 32]
            base = ",".join(f"{secrets.KINDS[k]}:{a}:{b}" for a, k, b in sorted(spans))
            want.append((i, *(sum(k == n for _, k, _ in spans) for n in range(3)), hashlib.sha256(base.encode()).hexdigest()))
        got = secrets.secret_spans(d).collect()
        assert by_id([(r.doc_id, r.n_assign, r.n_access, r.n_hex, r.base_sha256) for r in got]) == by_id(want)
    assert secrets.dense("Zk9qR7vX2mW4tB8nL1pC6yD3", enc) and not secrets.dense("123e4567-e89b-12d3-a456-426614174000", enc)
    assert not secrets.dense("internationalization2024", enc)
    assert secrets.secret_spans(empty).count() == 0


def test_secrets_without_digits(spark):
    enc, rng = secrets._encoding(secrets.vocabulary_path()), np.random.default_rng(11)
    letters = list("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ")
    keys = ["".join(rng.choice(letters, int(n))) for n in rng.integers(20, 41, 300)]
    assert sum(secrets.dense(k, enc) for k in keys) > 0.95 * len(keys)
    key = next(k for k in keys if secrets.dense(k, enc))
    plain = ["internationalization", "InternationalizationHelper", "some_long_identifier_name", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "usr/share/doc/packages", "einpfauaueinchpf", "________________"]
    assert not any(secrets.dense(p, enc) for p in plain)
    frame = spark.createDataFrame([(1, f"key {key} end"), (2, " ".join(plain))], "doc_id long, text string")
    assert {r.doc_id: r.n_dense for r in secrets.secret_spans(frame).collect()} == {1: 1, 2: 0}
    assert key not in secrets.redact(frame).filter("doc_id = 1").first().text


def test_redaction_keeps_rows_and_columns(docs):
    out = secrets.redact(docs)
    assert out.columns == docs.columns and out.count() == docs.count()
    row = out.filter("doc_id = 17").first()
    assert "Zk9qR7vX2mW4tB8nL1pC6yD3" not in row.text and "123e4567" in row.text and row.n_chars == len(row.text)
    assert secrets.redact(out).filter("text like '%REDACTED%REDACTED%'").count() == 1


def brute_substrings(rows, size=20):
    seen = {}
    words = [(i if i is not None else -(2**63), WORD.findall(t or "")) for i, t in rows]
    for i, w in words:
        for s in range(len(w) - size + 1):
            key = tuple(w[s : s + size])
            seen[key] = min(seen.get(key, (i, s)), (i, s))
    out = []
    for (i, _), (order, w) in zip(rows, words):
        gone = [False] * len(w)
        for s in range(len(w) - size + 1):
            if seen[tuple(w[s : s + size])] < (order, s):
                gone[s : s + size] = [True] * size
        out.append((i, len(w), sum(gone), hashlib.sha256(" ".join(x for x, g in zip(w, gone) if not g).encode()).hexdigest()))
    return out


def test_substrings(docs, real, empty, spark):
    for d, rows in zip((docs, real), both(docs, real)):
        got = rlz.parse(d)
        assert by_id([(r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in got.collect()]) == by_id(brute_substrings(rows))
        for r in got.collect():
            covered = {w for f in r.factors for w in range(f.start, f.start + f.length)}
            assert len(covered) == r.n_removed and all(f.length >= 20 for f in r.factors)
    rng = np.random.default_rng(3)
    tangled = [(int(i), " ".join(rng.choice(list("abc"), int(rng.integers(0, 90))))) for i in rng.permutation(60)]
    tangled += [(100 + i, tangled[i][1][: 60 + i] + " z " + tangled[i + 1][1]) for i in range(20)]
    frame = spark.createDataFrame(tangled, "doc_id long, text string").repartition(5)
    assert by_id([(r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in rlz.parse(frame).collect()]) == by_id(brute_substrings(tangled))
    assert rlz.parse(empty).count() == 0


@pytest.mark.parametrize("parts", [1, 2])
@pytest.mark.parametrize("twice", [None, 7])
def test_two_texts_with_one_id(spark, parts, twice):
    long, short = " ".join(f"long{i}" for i in range(1000)), " ".join(f"short{i}" for i in range(30))
    rows = [(twice, long), (twice, short), (1, PASSAGE), (50, "x " + PASSAGE), (51, PASSAGE + " y")]
    frame = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).repartition(parts)
    order = [(r.doc_id, r.text) for r in frame.collect()]
    got = rlz.parse(frame).collect()
    want = brute_substrings(order)
    assert by_id([(r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in got]) == by_id(want)
    assert sum(r.n_removed for r in got) == 80


def test_sources_stand_earlier(real):
    words = {r.doc_id: WORD.findall(r.text or "") for r in real.collect()}
    rows = rlz.sources(real).collect()
    assert len(rows) == sum(len(r.factors) for r in rlz.parse(real).collect()) and rows
    for r in rows:
        head = words[r.doc_id][r.start : r.start + 20]
        places = [s for s in range(len(words[r.source])) if words[r.source][s : s + 20] == head]
        assert places and (r.source, places[0]) < (r.doc_id, r.start)


def brute_fingerprint(text):
    w = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not w:
        return 0
    shingles = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or [" ".join(w)]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(ids, prints, radius=3):
    low = {i: i for i in ids}

    def root(i):
        while low[i] != i:
            i = low[i]
        return i

    for a, x in zip(ids, prints):
        for b, y in zip(ids, prints):
            if (x ^ y).bit_count() <= radius:
                r, s = sorted((root(a), root(b)))
                low[s] = r
    return [root(i) for i in ids]


def test_simhash(docs, real, empty):
    for d, rows in zip((docs, real), both(docs, real)):
        prints = [brute_fingerprint(t) for _, t in rows]
        places = brute_components(range(len(rows)), prints)
        want = [(i, f"{p:016x}", min((j for (j, _), q in zip(rows, places) if q == c and j is not None), default=None)) for (i, _), p, c in zip(rows, prints, places)]
        assert by_id(simhash.near_duplicates(d).collect()) == by_id(want)
        assert_one_of_each(simhash.drop_near(d), d, places, rows)
    assert simhash.near_duplicates(empty).count() == 0 and simhash.drop_near(empty).count() == 0


def assert_one_of_each(out, d, groups, rows):
    """Of each group the row with the smallest doc_id stays (null ones last), rows that are equal together; all columns stay."""
    assert out.columns == d.columns
    left = [(r.doc_id, r.text) for r in out.select("doc_id", "text").collect()]
    for g in set(groups):
        mine = [x for x, y in zip(rows, groups) if y == g]
        kept = [x for x in mine if x in left]
        least = min(((i is None, i or 0) for i, _ in mine))
        assert kept and len(set(kept)) == 1 and (kept[0][0] is None, kept[0][0] or 0) == least, (mine, kept)
        assert left.count(kept[0]) == mine.count(kept[0])


def test_dedup_of_rows_with_one_id(spark):
    unique = "long unique text of many words which stands alone here " * 3
    rows = [(0, "short one"), (1, unique), (1, "short one"), (None, "short one"), (None, unique + "tail"), (None, None), (None, ""), (2, " "), (3, "ab c"), (3, "a bc"), (4, "abc"), (5, "other words than these"), (5, "other words than these")]
    for parts in (1, 3):
        frame = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, own string").repartition(parts)
        keys = [re.sub(r"[\x20\x09-\x0D]", "", t or "") for _, t in rows]
        got = by_id((r.doc_id, r.group_size, r.text_sha256) for r in dedup.exact_dedup(frame).collect())
        assert got == by_id((i, keys.count(k), hashlib.sha256(k.encode()).hexdigest()) for (i, _), k in zip(rows, keys))
        left = [(r.doc_id, r.text) for r in dedup.drop_exact(frame).collect()]
        want = [(0, "short one"), (1, unique), (None, unique + "tail"), (2, " "), (5, "other words than these"), (5, "other words than these")]
        assert by_id(x for x in left if x[0] != 3) == by_id(want) and len([x for x in left if x[0] == 3]) == 1
        prints = [brute_fingerprint(t) for _, t in rows]
        assert_one_of_each(simhash.drop_near(frame), frame, brute_components(range(len(rows)), prints), rows)


@pytest.mark.parametrize("hot", [1000, 3])
def test_joins_with_few_large_groups(spark, hot):
    rows = [(k, i) for k, n in (("a", 40), ("b", 7), ("c", 1), ("d", 0)) for i in range(n)] + [("none", 0)]
    frame = spark.createDataFrame(rows, "k string, i long")
    groups = spark.createDataFrame([("a", 40, "A"), ("b", 7, "B"), ("c", 1, "C"), ("d", 0, "D")], "k string, n long, name string")
    got = sorted(map(tuple, common.with_groups(frame, groups, ["k"], "n", len(rows), "left", hot).collect()))
    want = sorted((k, i, *({"a": (40, "A"), "b": (7, "B"), "c": (1, "C")}.get(k, (None, None)))) for k, i in rows)
    assert got == want
    assert common.with_groups(frame, groups, ["k"], "n", len(rows), "inner", hot).count() == 48


@pytest.mark.parametrize("run", [2048, 8])
def test_links_of_crowded_keys(spark, monkeypatch, run):
    monkeypatch.setattr(simhash, "RUN", run)
    rng = np.random.default_rng(5)
    base = int(rng.integers(0, 2**62))
    prints = {base}
    while len(prints) < 260:
        x = base if rng.random() < 0.7 else int(rng.integers(0, 2**63))
        for b in rng.integers(0, 63, int(rng.integers(0, 7))):
            x ^= 1 << int(b)
        prints.add(x)
    nodes = [(i, p) for i, p in enumerate(sorted(prints))]
    edges = simhash.links(spark.createDataFrame(nodes, "node long, fp long"))
    got = {r.node: r.component for r in simhash.components(edges).collect()}
    want = brute_components([i for i, _ in nodes], [p for _, p in nodes])
    assert [got.get(i, i) for i, _ in nodes] == want


def test_components_of_a_path(spark):
    order = np.random.default_rng(1).permutation(300).tolist()
    edges = [(min(a, b), max(a, b)) for a, b in zip(order, order[1:])] + [(1000, 1001)]
    got = {r.node: r.component for r in simhash.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(300)} | {1000: 1000, 1001: 1000}


def test_licenses(docs, real, empty):
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    for d, rows in zip((docs, real), both(docs, real)):
        want = []
        for i, t in rows:
            t = (t or "").translate(low)
            w = word.findall(t)
            places, labels, best = [], set(), 0.0
            for p, label in licenses.PHRASES:
                p = p.split()
                at = [s for s in range(len(w) - len(p) + 1) if w[s : s + len(p)] == p]
                places += at
                labels |= {label} if at else set()
            own = set(labels)
            for line in t.split("\n"):
                have = set(word.findall(line))
                for label, notice in licenses.TEMPLATES:
                    share = len(have & set(notice.split())) / len(set(notice.split()))
                    if share >= licenses.THRESHOLD:
                        own.add(label)
                        best = max(best, share)
            want.append((i, len(w), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(labels)), ",".join(sorted(own)), 1.0 if places else best))
        assert by_id(licenses.license_labels(d).collect()) == by_id(want)
    assert licenses.license_labels(empty).count() == 0


MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights"""
APACHE = """# you may not use this file except in compliance with the License.
# You may obtain a copy of the License at
#
#     http://www.apache.org/licenses/LICENSE-2.0"""


def test_wrapped_and_short_notices(spark):
    filler = " ".join(f"word{i}" for i in range(300))
    gpl = "This work is licensed under the GNU General Public License, version 3."
    cc = "This work is licensed under a Creative Commons Attribution 4.0 International License"
    cases = [
        (f"{filler}\n{MIT}\n{filler}", "mit"), (APACHE, "apache-2"), (MIT.replace("\n", " "), "mit"), ("\n".join(MIT.split()), "mit"), (f"{filler}\n{gpl}", "gpl-3"),
        (gpl.replace(" the ", "\n// the "), "gpl-3"), (gpl.replace("3", "2"), ""), (gpl.replace("GNU General", "Some Other"), ""), (cc, "cc-by"),
        (cc.replace("Attribution", "Attribution-NonCommercial"), "cc-by-nc"), (cc.replace("Attribution", "\nAttribution\nNon-Commercial"), "cc-by-nc"),
        ("Licensed under the Some License, Version 2.0", ""), ("Licensed under the Mozilla Public License, Version 2.0", "mpl-2"),
        ("under the terms of the GNU Lesser General Public\nLicense, version 3", "lgpl-3"), ("licensed\n" + filler + "\nunder the mit\n" + filler + "\nlicense", ""), (filler, ""), (None, ""),
    ]
    frame = spark.createDataFrame([(i, t) for i, (t, _) in enumerate(cases)], "doc_id long, text string")
    got = {r.doc_id: r.labels for r in licenses.license_labels(frame).collect()}
    assert got == {i: want for i, (_, want) in enumerate(cases)}
    assert {r.labels for r in licenses.license_labels(spark.createDataFrame([(1, filler)], "doc_id long, text string")).collect()} == {""}


def test_exact(docs, real, empty):
    for d, rows in zip((docs, real), both(docs, real)):
        groups = defaultdict(list)
        for i, t in rows:
            groups[re.sub(r"[\x20\x09-\x0D]", "", t or "")].append((-len(t or ""), i is None, i or 0, i))
        want = [(i, min(g)[3], len(g), hashlib.sha256(k.encode()).hexdigest()) for k, g in groups.items() for _, _, _, i in g]
        got = dedup.exact_dedup(d)
        assert by_id([(r.doc_id, r.keep_id, r.group_size, r.text_sha256) for r in got.collect()]) == by_id(want)
        if d is real:
            assert {(r.doc_id, r.kept) for r in got.collect()} == {(i, min(g)[3] == i) for g in groups.values() for _, _, _, i in g}
        out = dedup.drop_exact(d)
        assert out.columns == d.columns and out.count() == got.filter("kept").count() == len(groups)
    assert dedup.exact_dedup(empty).count() == 0 and dedup.drop_exact(empty).count() == 0


def test_bpe_matches_the_library(docs, real):
    import tokenizers

    plain = tokenizers.Tokenizer.from_file(bpe.vocabulary_path())
    fast = tokens.encoder(bpe.vocabulary_path())
    for d, rows in zip((docs, real), both(docs, real)):
        want = []
        for i, t in rows:
            ids = plain.encode(t or "", add_special_tokens=False).ids
            assert fast.encode(t).tolist() == ids
            want.append((i, len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256(plain.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
        assert by_id(tokens.round_trip(d).collect()) == by_id(want)
        back = tokens.decode(tokens.encode(d)).collect()
        assert by_id([(r.doc_id, r.text) for r in back]) == by_id([(i, t or "") for i, t in rows])


def test_automaton_reads_only_what_bpe_makes():
    vocabulary = {c: i for i, c in enumerate("abc")}
    merges = [("a", "a"), ("b", "c"), ("a", "b"), ("aa", "b"), ("c", "a"), ("bc", "a")]
    for u, v in merges:
        vocabulary[u + v] = len(vocabulary)
    automaton = bpe.MergeAutomaton(vocabulary, merges)

    def slow(word):
        parts = list(word)
        for u, v in merges:
            i = 0
            while i + 1 < len(parts):
                if parts[i : i + 2] == [u, v]:
                    parts[i : i + 2] = [u + v]
                i += 1
        return parts

    rng = np.random.default_rng(2)
    names = {i: t for t, i in vocabulary.items()}
    automaton.most = 40  # the table begins anew now and then
    long = "".join(rng.choice(list("abc"), 6000))
    assert [names[i] for i in automaton.word(long.encode())] == slow(long) and len(automaton.reading) <= 42
    for _ in range(3000):
        word = "".join(rng.choice(list("abc"), int(rng.integers(1, 12))))
        assert [names[i] for i in automaton.word(word.encode())] == slow(word)


@pytest.mark.parametrize("block", [1 << 16, 7, 1])
def test_separator_scan(docs, empty, block):
    import tokenizers

    plain = tokenizers.Tokenizer.from_file(bpe.vocabulary_path())
    plain.encode_special_tokens = True
    blocks, manifest = tokens.flat_files(docs, block=block)
    got = manifest.join(tokens.separator_scan(blocks, group=3), ["file", "ordinal"]).select("doc_id", "n_tokens").collect()
    want = [(r.doc_id, len(plain.encode(r.text or "", add_special_tokens=False).ids)) for r in docs.collect()]
    assert by_id(got) == by_id(want)
    assert tokens.count_tokens(empty).count() == 0


def test_flat_files_from_disk(spark, tmp_path):
    np.array([1, 2, 50256, 50256, 3, 4, 5], dtype="<u2").tofile(tmp_path / "a.bin")
    np.array([7, 50256], dtype="<u2").tofile(tmp_path / "b.bin")
    got = tokens.separator_scan(tokens.read_flat_files(spark, str(tmp_path), block=2), group=2).collect()
    files = defaultdict(list)
    for r in sorted(got, key=lambda r: r.ordinal):
        files[r.file].append(r.n_tokens)
    assert sorted(files.values()) == [[1], [2, 0, 3]]
    wide = tmp_path / "wide"
    wide.mkdir()
    np.array([70000, 115792, 5, 50256], dtype="<u4").tofile(wide / "c.bin")  # 115792 is 50256 modulo 65536
    got = tokens.separator_scan(tokens.read_flat_files(spark, str(wide), width=4, block=3), group=2, width=4).collect()
    assert [r.n_tokens for r in got] == [3]
    with pytest.raises(OverflowError):
        tokens._packed(np.array([70000]), 2)


def test_quality(docs, real, empty):
    for d, rows in zip((docs, real), both(docs, real)):
        want = []
        for i, t in rows:
            t = t or ""
            w = WORD.findall(t)
            seen, dup = set(), 0
            for line in t.split("\n"):
                if WORD.search(line):
                    dup += line in seen
                    seen.add(line)
            at = defaultdict(list)
            for s in range(len(w) - 7):
                at[tuple(w[s : s + 8])].append(s)
            repeat = {j for p in at.values() if len(p) > 1 for s in p for j in range(s, s + 8)}
            want.append((i, len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), dup, len(repeat), len(w) < 20 or 100 * len(repeat) > 30 * len(w)))
        got = quality.quality_rules(d).collect()
        assert by_id([tuple(r)[:7] for r in got]) == by_id(want)
        assert not any(r.kept and r.base_failed for r in got)
    assert quality.quality_rules(empty).count() == 0


def test_common_lines_go(spark):
    rows = [(i, f"Subscribe to our letter today please\n{'own text of this page number ' + str(i) if i % 2 else ''}", "h") for i in range(60)]
    rows += [(100, "Subscribe to our letter today please", "other")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, source string")
    left = {r.doc_id: r.words_left for r in quality.quality_rules(frame).collect()}
    assert left[0] == 0 and left[1] == 7 and left[100] == 6


def test_common_lines_of_the_given_tables_go(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    size, counts, lines = defaultdict(int), defaultdict(int), {}
    for r in d.collect():
        size[r.source] += 1
        lines[r.doc_id] = r.source, [" ".join(WORD.findall(x)).translate(low) for x in (r.text or "").split("\n") if WORD.search(x)]
        for x in set(lines[r.doc_id][1]):
            counts[r.source, x] += 1
    gone = {k for k, n in counts.items() if n > 30 or n > 5 and n > 0.06 * size[k[0]]}
    want = {i: sum(len(x.split(" ")) for x in ls if (h, x) not in gone) for i, (h, ls) in lines.items()}
    got = quality.quality_rules(d).collect()
    assert {r.doc_id: r.words_left for r in got} == want
    assert len({x for _, x in gone}) == 1 and sum(r.words_left < r.n_words for r in got) > 50


def test_large_and_small_hosts_lose_lines(spark):
    rows = [(i, "read more below" if i < 31 else f"page {i} alone", "large") for i in range(2000)]
    rows += [(3000 + i, "read more below" if i < 6 else f"page {i} alone", "small") for i in range(12)]
    rows += [(4000 + i, "read more below", "tiny") for i in range(5)]
    left = {r.doc_id: r.words_left for r in quality.quality_rules(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()}
    assert {i for i, n in left.items() if n == 0} == {*range(31), *range(3000, 3006)}


def test_packing(docs, real, empty):
    import tokenizers

    plain = tokenizers.Tokenizer.from_file(bpe.vocabulary_path())
    for d, rows in zip((docs, real), both(docs, real)):
        got = packing.pack(d).collect()
        ids = sorted(([*plain.encode(t or "", add_special_tokens=False).ids, 1] for _, t in rows), key=str)
        sequences, total, padded = defaultdict(list), 0, 0
        for r in got:
            sequences[r.sequence_id].append(r)
        for pieces in sequences.values():
            at = 0
            for p in sorted(pieces, key=lambda p: p.offset):
                assert p.offset == at and p.length > 0
                at += p.length
            assert at <= 2048
            total += at
            padded += 0 if at & (at - 1) == 0 else 2048 - at
        assert total == sum(map(len, ids))
        if d is real:
            assert padded < 0.02 * total
            tables = {i: [*plain.encode(t or "", add_special_tokens=False).ids, 1] for i, t in rows}
            ends = defaultdict(int)
            for r in sorted(got, key=lambda r: (r.doc_id, r.start)):
                assert r.start == ends[r.doc_id] and r.doc_tokens == len(tables[r.doc_id])
                piece = tables[r.doc_id][r.start : r.start + r.length]
                assert r.ids_crc32 == zlib.crc32(np.array(piece, dtype="<u4").tobytes())
                ends[r.doc_id] += r.length
            assert ends == {i: len(x) for i, x in tables.items()}
    assert packing.pack(empty).count() == 0


def test_operators_give_their_outputs(docs, real, spark, tmp_path, monkeypatch):
    import corpus_pipeline

    for d in (docs, real):
        for r in packing.pack(d).collect():
            assert len(r.ids) == r.length and zlib.crc32(np.array(r.ids, dtype="<u4").tobytes()) == r.ids_crc32
        for r in rlz.parse(d).collect():
            assert hashlib.sha256(r.kept.encode()).hexdigest() == r.kept_sha256 and len(WORD.findall(r.kept)) == r.n_words - r.n_removed
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out, left = quality.without_common_lines(d), {r.doc_id: r.words_left for r in quality.quality_rules(d).collect()}
    assert out.columns == d.columns and {r.doc_id: len(WORD.findall(r.text or "")) for r in out.collect()} == left
    assert all(r.n_chars == len(r.text or "") for r in out.collect())
    monkeypatch.setattr(corpus_pipeline, "shared_folder", lambda spark: str(tmp_path))
    rows = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    written = spark.read.parquet(f"{next(tmp_path.iterdir())}/harmonic_packing")
    assert rows.columns == written.drop("ids").columns and written.filter("size(ids) = length").count() == rows.count() > 0


def test_classifier(spark, docs, empty):
    sf = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    got = classifier.quality_scores(spark.read.parquet(f"{sf}/documents.parquet"), labels).join(labels, "doc_id").collect()
    for r in got:
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) and 0 <= r.score <= 1 and r.predicted == (r.score >= 0.5)
    out = [r for r in got if r.held_out]
    right = np.mean([r.predicted == r.quality for r in out])
    good, bad = [r.score for r in out if r.quality], [r.score for r in out if not r.quality]
    auc = np.mean([(g > b) + 0.5 * (g == b) for g in good for b in bad])
    assert right > 0.95 and auc > 0.97, (right, auc)
    assert classifier.quality_scores(docs, labels).count() == docs.count()
    assert classifier.quality_scores(empty, labels.limit(0)).count() == 0
    assert classifier.keep_good(docs, labels.limit(0)).count() == docs.count()


def test_pipeline_stage_by_stage(spark, tmp_path):
    import corpus_pipeline

    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    columns = docs.columns
    for name, stage in corpus_pipeline.STAGES:
        before = {r.doc_id: r for r in docs.collect()}
        out = stage(spark, docs, sf)
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        if name == "harmonic_packing":
            assert {r.doc_id for r in docs.select("doc_id").distinct().collect()} == set(before)
            continue
        after = {r.doc_id: r for r in docs.collect()}
        assert docs.columns == columns
        gone = set(before) - set(after)
        if name == "quality_classifier":
            assert np.mean([labels[i] == 0 for i in gone if i in labels]) > 0.9
            assert np.mean([labels[i] == 1 for i in after if i in labels]) > 0.97
        if name == "exact_dedup":
            groups = defaultdict(list)
            for i, r in before.items():
                groups[re.sub(r"[\x20\x09-\x0D]", "", r.text)].append((-len(r.text), i))
            assert set(after) == {min(g)[1] for g in groups.values()}
        if name == "simhash_near_dedup":
            ids = sorted(before)
            assert set(after) == set(brute_components(ids, [brute_fingerprint(before[i].text) for i in ids]))
        if name == "secret_scan":
            assert not gone and sum(before[i].text != after[i].text for i in after) == sum("[REDACTED]" in r.text for r in after.values())
            assert any("[REDACTED]" in r.text for r in after.values())


def test_very_long_texts(spark, sf):
    rng = np.random.default_rng(9)
    letters = np.array(list("abcdefghijklmnopqrstuvwxyzé"))
    long = " ".join("".join(rng.choice(letters, int(k))) for k in rng.integers(1, 9, 250_000))
    rows = [(1, long), (2, long[:700_000] + "\n" + long[:700_000]), (3, "z" * 1_500_000), (4, " " * 1_200_000), (5, long)]
    frame = spark.createDataFrame([(i, t, "s") for i, t in rows], "doc_id long, text string, source string").repartition(2)
    assert by_id([(r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in rlz.parse(frame).collect()]) == by_id(brute_substrings(rows))
    prints = {r.doc_id: r.fingerprint for r in simhash.near_duplicates(frame).collect()}
    assert prints[1] == prints[5] == f"{simhash.fingerprint(long) % 2**64:016x}"
    counts = {r.doc_id: r for r in quality.quality_rules(frame).collect()}
    assert counts[1].n_words == 250_000 and counts[2].n_repeat_words > 0.99 * counts[2].n_words - 20 and counts[3].word_chars == 1_500_000
    groups = {r.doc_id: r.keep_id for r in dedup.exact_dedup(frame).collect()}
    assert groups == {1: 1, 2: 2, 3: 3, 4: 4, 5: 1}
    ids = {r.doc_id: r for r in tokens.round_trip(frame).collect()}
    assert all(ids[i].decoded_sha256 == hashlib.sha256(t.encode()).hexdigest() for i, t in rows)
    packed = packing.pack(frame).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    counted = {r.doc_id: r.n_tokens for r in tokens.count_tokens(frame).collect()}
    assert {r.doc_id: r.n - 1 for r in packed} == counted == {i: r.n_tokens for i, r in ids.items()}
    for run in (secrets.secret_spans, licenses.license_labels, secrets.redact):
        assert run(frame).count() == 5
    assert classifier.quality_scores(frame, spark.read.parquet(f"{sf}/labels.parquet")).count() == 5


def test_every_operator_has_a_query():
    assert sorted(int(k.split("_")[0][2:]) for k in llm.queries()) == list(range(1, 11))
    assert os.path.exists(bpe.vocabulary_path())


@pytest.mark.parametrize("prior, overfit", [(0.4, False), (0.9, True)])
def test_classifier_against_a_plain_risk(prior, overfit):
    """The same steps with gradients of the plain risk by finite differences; with a large prior its second part falls below zero."""
    rng = np.random.default_rng(3)
    positive, unlabelled = rng.normal(1, 1, (40, 3)), rng.normal(0, 1, (90, 3))
    steps, rate, decay = 30, 0.05, 1e-4
    model = classifier.fit(positive, unlabelled, prior, steps, rate, decay)
    scaled = [np.c_[np.clip((x - unlabelled.mean(0)) / (unlabelled.std(0) + 1e-3), -8, 8), np.ones(len(x))] for x in (positive, unlabelled)]

    def parts(theta):
        as_good = [sum(1 / (1 + math.exp(-float(row @ theta))) for row in x) / len(x) for x in scaled]  # what a good one loses as bad
        return prior * (1 - as_good[0]), as_good[1] - prior * as_good[0]

    def slope(f, theta, h=1e-6):
        return np.array([(f(theta + h * e) - f(theta - h * e)) / (2 * h) for e in np.eye(len(theta))])

    theta, m, v, undone = np.zeros(4), np.zeros(4), np.zeros(4), 0
    for t in range(1, steps + 1):
        if parts(theta)[1] >= 0:
            grad = slope(lambda x: sum(parts(x)), theta)
        else:
            grad, undone = -slope(lambda x: parts(x)[1], theta), undone + 1
        grad = grad + decay * np.r_[theta[:-1], 0]
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        theta = theta - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    assert bool(undone) == overfit
    assert np.allclose(np.r_[model.weights, model.bias], theta, atol=1e-4)
