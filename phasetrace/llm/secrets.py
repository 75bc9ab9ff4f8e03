"""Secret scans: fixed patterns, and strings that a tiktoken vocabulary can hardly shorten."""

from __future__ import annotations

import base64
import functools
import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import batch_of, text_slices, texts

VOCABULARY = "byte_bpe_50k.tiktoken"

# The three base patterns and the least length of what they find.
ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
LEAST_ASSIGN, LEAST_ACCESS, LEAST_HEX = 8, 16, 32
KINDS = ("assign", "access", "hex", "dense")

#: What the token test looks at: unbroken strings of at least this length.
CANDIDATE = re.compile(r"[A-Za-z0-9+/_-]{16,}={0,2}")
#: Characters per token below which a string counts as random.
RATIO = 2.0
#: The share of that limit for strings without digits, in both cases and in one. Measured: random letters in both cases have 1.41 characters
#: per token, in one case 1.67; of 1,200 such strings of the given tables the lowest have 1.89 and 1.60, which aren't below the limits.
BOTH_CASES, ONE_CASE = 0.875, 0.8
#: Known digests and identifiers: hexadecimal digests of the usual lengths, identifiers of 8-4-4-4-12 digits, dates, and plain numbers.
_KNOWN = re.compile(
    r"(?:[0-9a-fA-F]{32}|[0-9a-fA-F]{40}|[0-9a-fA-F]{56}|[0-9a-fA-F]{64}|[0-9a-fA-F]{96}|[0-9a-fA-F]{128}"
    r"|[0-9a-fA-F]{8}-(?:[0-9a-fA-F]{4}-){3}[0-9a-fA-F]{12}|[0-9/_=+-]+)\Z"
)
_HEX32 = re.compile(r"[0-9a-f]{32,}")


@functools.lru_cache(maxsize=2)
def _encoding(path: str):
    import tiktoken

    ranks = {}
    with open(path, "rb") as lines:
        for line in lines:
            piece, rank = line.split()
            ranks[base64.b64decode(piece)] = int(rank)
    # A candidate has no blanks, so it is one piece: any pattern that keeps runs of non-blanks whole will do.
    return tiktoken.Encoding("secrets", pat_str=r"\S+|\s+", mergeable_ranks=ranks, special_tokens={})


def vocabulary_path(name: str = VOCABULARY) -> str:
    from phasetrace import _tokenizer_assets

    return _tokenizer_assets.path(name)


def dense(candidate: str, encoding, ratio: float = RATIO) -> bool:
    """Has a string that isn't a known digest, identifier or number few characters per token? Without digits the limit is stricter."""
    if _KNOWN.match(candidate):
        return False
    if not any(c.isdigit() for c in candidate):
        ratio *= ONE_CASE if candidate.islower() or candidate.isupper() else BOTH_CASES
    return len(candidate) < ratio * len(encoding.encode_ordinary(candidate))


def scan(text: str | None, encoding, ratio: float = RATIO) -> list[tuple[int, int, str]]:
    """Spans (start, place of the kind in KINDS, end) of one text, sorted; null counts as empty."""
    if not text:
        return []
    spans = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_ASSIGN]
    if "AKIA" in text:
        spans += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    spans += [(m.start(), 2, m.end()) for m in _HEX32.finditer(text)]  # runs are maximal, so this drops just the short ones
    spans += [(m.start(), 3, m.end()) for m in CANDIDATE.finditer(text) if dense(m[0], encoding, ratio)]
    return sorted(spans)


def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


RESULT = pa.schema(
    [("doc_id", pa.int64()), ("n_assign", pa.int64()), ("n_access", pa.int64()), ("n_hex", pa.int64()), ("n_dense", pa.int64()), ("base_sha256", pa.string()), ("spans", pa.string())]
)


def secret_spans(docs: DataFrame, vocabulary: str | None = None, ratio: float = RATIO) -> DataFrame:
    """A row for each row of docs: doc_id, counts by kind, the digest of the base spans, and all spans.

    A span is kind:start:end in code points, end exclusive. Whole texts are read, null as empty; a null doc_id is
    passed on. No exchange: texts of any length and repeated rows are scanned where they lie.
    """
    path = vocabulary or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoding = _encoding(path)
        for batch in batches:
            for part in text_slices(batch):
                found = [scan(t, encoding, ratio) for t in part.column("text").to_pylist()]
                counts = [[sum(k == kind for _, k, _ in s) for s in found] for kind in range(4)]
                base = [hashlib.sha256(written([x for x in s if x[1] < 3]).encode()).hexdigest() for s in found]
                yield batch_of(RESULT, [part.column("doc_id"), *counts, base, [written(s) for s in found]])

    return texts(docs).mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, n_dense long, base_sha256 string, spans string")


def redact(docs: DataFrame, vocabulary: str | None = None, ratio: float = RATIO, mask: str = "[REDACTED]") -> DataFrame:
    """docs with every secret's characters replaced by `mask`; columns, order of columns and rows stay; n_chars follows the text."""
    path, schema = vocabulary or vocabulary_path(), docs.schema
    names = docs.columns
    counted = {i for i, f in enumerate(schema.fields) if f.name == "n_chars" and f.dataType.simpleString() in ("bigint", "int")}

    def clean(text: str | None, encoding) -> str | None:
        spans = scan(text, encoding, ratio)
        if not spans:
            return text
        out, at = [], 0
        for a, _, b in spans:
            if a >= at:
                out += [text[at:a], mask]
            at = max(at, b)
        return "".join([*out, text[at:]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoding = _encoding(path)
        for batch in batches:
            for part in text_slices(batch, "text"):
                where = names.index("text")
                old = part.column(where).to_pylist()
                new = [clean(t, encoding) for t in old]
                columns = list(part.columns)
                columns[where] = pa.array(new, type=part.schema.field(where).type)
                for i in counted:
                    kept = [n if a == b else len(b) for a, b, n in zip(old, new, columns[i].to_pylist())]
                    columns[i] = pa.array(kept, type=part.schema.field(i).type)
                yield pa.RecordBatch.from_arrays(columns, schema=part.schema)

    return docs.mapInArrow(run, schema)
