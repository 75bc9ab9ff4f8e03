"""License scans: phrases, and an exact set-similarity join of text blocks with license notices. DataFrame functions alone."""

from __future__ import annotations

import math
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import texts

#: A word: letters and digits of ASCII in either case, and everything beyond ASCII.
WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"
BREAK = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"
THRESHOLD = 0.85

# The base phrases and their labels.
PHRASES = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))

#: Notices that blocks are joined with. A label may have several.
TEMPLATES = (
    ("mit", "released under the mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files to deal in the software without restriction"),
    ("apache-2", "licensed under the apache license version 2 0"),
    ("apache-2", "you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc-by-nc", "this work is licensed under a creative commons attribution noncommercial 4 0 international license"),
    ("cc-by", "this work is licensed under a creative commons attribution 4 0 international license"),
    ("gpl-3", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"),
    ("bsd-3", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("mpl-2", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"),
    ("unlicense", "this is free and unencumbered software released into the public domain"),
    ("mit", "licensed under the mit license"),
    ("gpl-3", "this work is licensed under the gnu general public license version 3"),
    ("gpl-3", "licensed under the gnu general public license version 3"),
    ("gpl-2", "under the terms of the gnu general public license version 2"),
    ("lgpl-3", "under the terms of the gnu lesser general public license version 3"),
    ("agpl-3", "under the terms of the gnu affero general public license version 3"),
    ("bsd-3", "licensed under the bsd 3 clause license"),
    ("mpl-2", "licensed under the mozilla public license version 2 0"),
    ("isc", "licensed under the isc license"),
    ("cc-by", "this work is licensed under cc by 4 0"),
    ("cc-by-nc", "this work is licensed under a creative commons attribution non commercial 4 0 international license"),
)

#: Words that tell a label from its neighbours: a block needs those of them that its notice has, and none that rules the label out.
TELLING = {
    "mit": "mit", "apache-2": "apache 2", "cc-by-nc": "nc noncommercial commercial", "cc-by": "cc creative attribution", "gpl-3": "gnu 3", "gpl-2": "gnu 2",
    "lgpl-3": "gnu lesser 3", "agpl-3": "gnu affero 3", "bsd-3": "bsd 3", "mpl-2": "mozilla 2", "isc": "isc", "unlicense": "unlicense unencumbered",
}
RULED_OUT = {"cc-by": "nc noncommercial commercial sa sharealike nd noderivatives", "gpl-3": "lesser affero library", "gpl-2": "lesser affero library"}


def room(notice: str) -> int:
    """How many words a notice may take up across line breaks: its own, and a quarter more for what is put in."""
    n = len(notice.split())
    return n + n // 4 + 2


def _spelled(phrase: str) -> str:
    """A pattern for a phrase's consecutive words, letters of ASCII in either case."""
    return f"(?i)(?<!{WORD})" + f"{BREAK}+".join(map(re.escape, phrase.split())) + f"(?!{WORD})"


def _words(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(f"{WORD}+"), F.lit(0))


def _lowered(text: Column) -> Column:
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def token_frequencies(docs: DataFrame, vocabulary: list[str]) -> dict[str, int]:
    """In how many documents of the whole table each word of the notices stands; at most len(vocabulary) numbers reach the driver."""
    have = F.array_intersect(F.split(F.lower("text"), f"{BREAK}+"), F.array(*map(F.lit, vocabulary)))
    counts = texts(docs).select(F.explode(have).alias("w")).groupBy("w").count()
    return {w: 0 for w in vocabulary} | {r["w"]: r["count"] for r in counts.collect()}


def license_labels(docs: DataFrame, templates=TEMPLATES, threshold: float = THRESHOLD) -> DataFrame:
    """A row for each row of docs: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    Blocks are lines, and for each notice all runs of `room` words across line breaks, so a notice may be wrapped. A block
    matches a notice if it has at least `threshold` of the notice's distinct words, its telling words among them, and no
    word that rules its label out. The words of notices are ordered by how many documents of the corpus have them, rarest
    first; a block that matches must have one of a notice's first |T| - o + 1 words (o: the overlap that is needed), at
    least o words of notices, and enough words left after the first that is shared. Only blocks that pass are intersected;
    of the runs only those around one of these words. The notices are a constant of the code, so their index is part of the
    expression: no exchange of texts, and copies or hot sources make no difference.
    score is the largest share of a notice's words found in a block that matches it, and 1 if a phrase stands in the text.
    Null texts count as empty (no words, no labels, score 0).
    """
    notices = [(label, sorted(set(t.split())), room(t)) for label, t in templates]
    barred = {w for label, *_ in notices for w in RULED_OUT.get(label, "").split()}
    vocabulary = sorted({w for _, t, _ in notices for w in t} | barred)
    seen = token_frequencies(docs, vocabulary)
    order = {w: i for i, w in enumerate(sorted(vocabulary, key=lambda w: (seen[w], w)))}
    index = []
    for label, t, size in notices:
        ranks = sorted(order[w] for w in t)
        need = math.ceil(threshold * len(ranks) - 1e-9)
        must = [w for w in TELLING.get(label, "").split() if w in t]
        # a notice of whose words the corpus has too few, or not those that tell, is in no document
        if sum(seen[w] > 0 for w in t) >= need and all(seen[w] for w in must):
            never = [order[w] for w in RULED_OUT.get(label, "").split()]
            index.append((label, ranks, need, ranks[: len(ranks) - need + 1], [order[w] for w in must], never, size))
    name = {i: w for w, i in order.items()}
    # words that no document has need not be looked for
    rare = sorted({name[r] for _, _, _, prefix, *_ in index for r in prefix if seen[name[r]]})
    hint = f"(?i)(?<!{WORD})(?:" + "|".join(map(re.escape, rare)) + f")(?!{WORD})" if rare else "(?!)"
    rank_of = F.create_map(*[F.lit(x) for w in vocabulary for x in (w, order[w])])

    rows = texts(docs).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    any_phrase = "(?:" + "|".join(_spelled(p).removeprefix("(?i)") for p, _ in PHRASES) + ")"
    rows = rows.select(
        "doc_id", "text", F.size(_words(F.col("text"))).cast("long").alias("n_words"),
        F.col("text").rlike(f"(?i){any_phrase}").alias("has_phrase"),
        F.when(F.col("text").rlike(hint), F.filter(F.split("text", "\n"), lambda b: b.rlike(hint))).alias("blocks"),
        F.when(F.col("text").rlike(hint), F.transform(_words(_lowered(F.col("text"))), lambda w: F.coalesce(F.element_at(rank_of, w), F.lit(-1)))).alias("run"),
    )
    parts = {label: F.when(F.col("has_phrase"), F.split("text", _spelled(p))) for p, label in PHRASES}
    rows = rows.select("doc_id", "n_words", "blocks", "run", *[c.alias(f"p_{i}") for i, c in enumerate(parts.values())])

    def ranks(block: Column) -> Column:
        found = F.transform(F.array_distinct(_words(_lowered(block))), lambda w: F.element_at(rank_of, w))
        return F.array_sort(F.filter(found, lambda r: r.isNotNull()))

    looked = F.array(*[F.lit(r) for r in sorted({r for _, _, _, prefix, *_ in index for r in prefix})]).cast("array<int>")
    hits = F.filter(F.transform("run", lambda r, i: F.struct(r.alias("rank"), (i + 1).alias("at"))), lambda h: F.array_contains(looked, h["rank"]))
    rows = rows.withColumn("sets", F.transform("blocks", ranks)).withColumn("hits", hits)

    def overlap(t: list[int], need: int, prefix: list[int], must: list[int], never: list[int]):
        whole, head = F.array(*map(F.lit, t)), F.array(*map(F.lit, prefix))

        def telling(b: Column) -> Column:
            told = F.lit(True)
            for r in must:
                told &= F.array_contains(b, r)
            return told & ~F.arrays_overlap(b, F.array(*map(F.lit, never))) if never else told

        def of_set(b: Column) -> Column:
            first = F.array_min(F.array_intersect(b, head))
            room = 1 + F.least(F.lit(len(t)) - F.array_position(whole, first), F.size(b) - F.array_position(b, first))
            passes = (F.size(b) >= need) & F.arrays_overlap(b, head) & (room >= need) & telling(b)
            have = F.size(F.array_intersect(b, whole))
            return F.when(passes & (have >= need), have.cast("double") / len(t)).otherwise(0.0)

        def of_run(b: Column) -> Column:
            have = F.size(F.array_intersect(b, whole))
            return F.when(telling(b) & (have >= need), have.cast("double") / len(t)).otherwise(0.0)

        return of_set, of_run

    def best_of(t: list[int], need: int, prefix: list[int], must: list[int], never: list[int], size: int) -> Column:
        of_set, of_run = overlap(t, need, prefix, must, never)
        head = F.array(*map(F.lit, prefix))
        near = F.transform(F.filter("hits", lambda h: F.array_contains(head, h["rank"])), lambda h: F.sequence(F.greatest(F.lit(1), h["at"] - size + 1), h["at"]))
        across = F.transform(F.array_distinct(F.flatten(near)), lambda at: of_run(F.slice("run", at, F.lit(size))))
        return F.greatest(F.array_max(F.transform("sets", of_set)), F.array_max(across))

    found = [(label, best_of(*rest)) for label, *rest in index]
    best = [c for _, c in found]
    rows = rows.withColumn("best", F.when(F.col("sets").isNotNull(), F.array(*[F.coalesce(b, F.lit(0.0)) for b in best]).cast("array<double>")))

    n = [F.coalesce(F.size(f"p_{i}") - 1, F.lit(0)) for i in range(len(PHRASES))]
    n = [F.when(F.col(f"p_{i}").isNull(), 0).otherwise(c) for i, c in enumerate(n)]
    long = F.lit(None).cast("long")
    firsts = [F.when(c > 0, F.size(_words(F.element_at(f"p_{i}", 1))).cast("long")).otherwise(long) for i, c in enumerate(n)]
    lasts = [F.when(c > 0, F.col("n_words") - F.size(_words(F.element_at(f"p_{i}", -1))) - len(PHRASES[i][0].split())).otherwise(long) for i, c in enumerate(n)]
    base = F.filter(F.array(*[F.when(c > 0, F.lit(label)) for c, (_, label) in zip(n, PHRASES)]), lambda x: x.isNotNull())
    own = F.filter(
        F.array(*[F.when(F.element_at("best", i + 1) > 0, F.lit(label)) for i, (label, _) in enumerate(found)]).cast("array<string>"), lambda x: x.isNotNull()
    )
    total = sum(n[1:], n[0]).cast("long")
    return rows.select(
        "doc_id", "n_words", total.alias("n_base"), F.least(*firsts).alias("first_word"), F.greatest(*lasts).alias("last_word"),
        F.array_join(F.array_sort(base), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_distinct(F.concat(base, F.coalesce(own, F.array().cast("array<string>"))))), ",").alias("labels"),
        F.when(total > 0, 1.0).otherwise(F.coalesce(F.array_max("best"), F.lit(0.0))).alias("score"),
    )
