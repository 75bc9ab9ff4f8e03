"""DuckDB SQL for the operators that SQL can express."""

from __future__ import annotations

from . import licenses, quality, rlz

# What separates words. SQL's regular expressions spell characters as the operators' do.
BLANKS = r"[\x20\x09-\x0D]+"
_WORDS = r"list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '')"
_LOW = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_TOKENS = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

EXACT = rf"""
WITH n AS (
  SELECT doc_id, length(coalesce(text, '')) AS chars, sha256(regexp_replace(coalesce(text, ''), '{BLANKS}', '', 'g')) AS text_sha256
  FROM documents
), k AS (
  SELECT *, first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY chars DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY text_sha256) AS group_size
  FROM n
)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM k
"""

SUBSTRINGS = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS ws FROM documents),
w AS (SELECT doc_id, s, md5(array_to_string(ws[s : s + {rlz.WINDOW - 1}], ' ')) AS win
      FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - {rlz.WINDOW - 2})) AS s FROM d WHERE len(ws) >= {rlz.WINDOW})),
again AS (SELECT doc_id, s FROM (SELECT *, row_number() OVER (PARTITION BY win ORDER BY doc_id, s) AS nth FROM w) WHERE nth > 1),
runs AS (SELECT doc_id, count(*) AS n FROM (SELECT doc_id, s - lag(s) OVER (PARTITION BY doc_id ORDER BY s) AS step FROM again) WHERE step IS NULL OR step > 1 GROUP BY doc_id),
gone AS (SELECT doc_id, list(DISTINCT i) AS places FROM (SELECT doc_id, unnest(range(s, s + {rlz.WINDOW})) AS i FROM again) GROUP BY doc_id),
kept AS (SELECT d.doc_id, ws, coalesce(places, []) AS places FROM d LEFT JOIN gone g ON g.doc_id = d.doc_id),
flat AS (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS i FROM kept),
cut AS (SELECT doc_id, unnest(places) AS i FROM kept),
rest AS (SELECT doc_id, string_agg(word, ' ' ORDER BY i) AS body FROM flat ANTI JOIN cut USING (doc_id, i) GROUP BY doc_id)
SELECT k.doc_id, len(ws) AS n_words, len(places) AS n_removed, sha256(coalesce(body, '')) AS kept_sha256, coalesce(u.n, 0) AS n_factors
FROM kept k LEFT JOIN rest r ON r.doc_id = k.doc_id LEFT JOIN runs u ON u.doc_id = k.doc_id
"""


def _licenses() -> str:
    phrases = ", ".join(f"('{p}', {len(p.split())}, '{label}')" for p, label in licenses.PHRASES)
    notices = ", ".join(f"('{label}', {sorted(set(t.split()))!r})" for label, t in licenses.TEMPLATES)
    return f"""
WITH d AS (SELECT doc_id, {_LOW} AS low FROM documents),
t AS (SELECT doc_id, low, regexp_extract_all(low, '{_TOKENS}') AS ws FROM d),
p(phrase, size, label) AS (VALUES {phrases}),
n(label, words) AS (VALUES {notices}),
place AS (SELECT doc_id, label, s - 1 AS s
          FROM (SELECT doc_id, ws, unnest(range(1, len(ws) + 1)) AS s FROM t WHERE contains(low, 'license') OR contains(low, 'nc')) JOIN p ON array_to_string(ws[s : s + size - 1], ' ') = phrase),
base AS (SELECT doc_id, count(*) AS n_base, min(s) AS first_word, max(s) AS last_word, list(DISTINCT label) AS labels FROM place GROUP BY doc_id),
block AS (SELECT doc_id, list_distinct(regexp_extract_all(line, '{_TOKENS}')) AS words FROM (SELECT doc_id, unnest(string_split(low, chr(10))) AS line FROM t)),
share AS (SELECT doc_id, label, len(list_intersect(b.words, n.words)) / len(n.words) AS share FROM block b, n WHERE len(b.words) >= {licenses.THRESHOLD} * len(n.words)),
own AS (SELECT doc_id, list(DISTINCT label) AS labels, max(share) AS share FROM share WHERE share >= {licenses.THRESHOLD} GROUP BY doc_id)
SELECT t.doc_id, len(ws) AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word,
       array_to_string(list_sort(coalesce(b.labels, [])), ',') AS base_labels,
       array_to_string(list_sort(list_distinct(list_concat(coalesce(b.labels, []), coalesce(o.labels, [])))), ',') AS labels,
       CASE WHEN n_base > 0 THEN 1.0 ELSE coalesce(share, 0.0) END::DOUBLE AS score
FROM t LEFT JOIN base b ON b.doc_id = t.doc_id LEFT JOIN own o ON o.doc_id = t.doc_id
"""


QUALITY = rf"""
WITH d AS (SELECT doc_id, coalesce(source, '') AS host, coalesce(text, '') AS text, {_WORDS} AS ws FROM documents),
w AS (SELECT doc_id, s, md5(array_to_string(ws[s : s + {quality.WINDOW - 1}], ' ')) AS win
      FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - {quality.WINDOW - 2})) AS s FROM d WHERE len(ws) >= {quality.WINDOW})),
twice AS (SELECT doc_id, s FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, win) AS c FROM w) WHERE c > 1),
rep AS (SELECT doc_id, count(DISTINCT i) AS n FROM (SELECT doc_id, unnest(range(s, s + {quality.WINDOW})) AS i FROM twice) GROUP BY doc_id),
l AS (SELECT doc_id, host, line, list_filter(regexp_split_to_array(line, '{BLANKS}'), lambda x: x <> '') AS parts FROM (SELECT doc_id, host, unnest(string_split(text, chr(10))) AS line FROM d)),
dup AS (SELECT doc_id, sum(c - 1) AS n FROM (SELECT doc_id, line, count(*) AS c FROM l WHERE len(parts) > 0 GROUP BY doc_id, line) GROUP BY doc_id),
k AS (SELECT doc_id, host, translate(array_to_string(parts, ' '), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS line, sum(len(parts)) AS words FROM l WHERE len(parts) > 0 GROUP BY ALL),
common AS (SELECT host, line FROM k JOIN (SELECT host, count(*) AS docs FROM d GROUP BY host) USING (host) GROUP BY host, line, docs HAVING count(*) > {quality.MOST} OR count(*) > {quality.LEAST} AND count(*) > {quality.SHARE} * docs),
lost AS (SELECT doc_id, sum(words) AS n FROM k SEMI JOIN common USING (host, line) GROUP BY doc_id),
c AS (SELECT d.doc_id, len(ws) AS n_words, length(array_to_string(ws, '')) AS word_chars, length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS n_symbols,
             coalesce(dup.n, 0)::BIGINT AS n_dup_lines, coalesce(rep.n, 0) AS n_repeat_words, len(ws) - coalesce(lost.n, 0)::BIGINT AS words_left
      FROM d LEFT JOIN dup ON dup.doc_id = d.doc_id LEFT JOIN rep ON rep.doc_id = d.doc_id LEFT JOIN lost ON lost.doc_id = d.doc_id),
f AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM c)
SELECT *, NOT base_failed AND words_left >= {quality.KEEP} * n_words AS kept FROM f
"""

ORACLES: dict[str, str] = {"op2_substrings": SUBSTRINGS, "op4_licenses": _licenses(), "op5_exact": EXACT, "op8_quality": QUALITY}
