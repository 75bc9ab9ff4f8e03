"""Byte-level BPE by a deterministic automaton.

Compilation begins with one state that accepts every sequence of single bytes. Each merge (u, v) is a gadget: where u and then
v could be read, the state after u is replaced by a copy that can't read v, and an arc for the new token uv goes to where v
led. A sequence of tokens is what BPE makes of a word if and only if what the gadgets leave reads it, and it reads just one
sequence for each word, so each prefix of a word has one sequence too. Gadgets are kept as what each copy removed: a state is
named by the token that led to it, and an arc exists if none of the tokens that begin its label was removed before the label
was made.

Words come as bytes, so these arcs, whose labels are tokens, are made deterministic over bytes: a state of the table is the set of
arcs that are being read, each as the token before it and the place in the tree of labels, and it tells which token ends
here. A word is one table look-up for each byte; the tokens are then the ones that end at the word's end, at that token's
beginning, and so on. No arc is tried and taken back. Of the table those rows exist that some word has needed.
"""

from __future__ import annotations

import functools
import json
from array import array
from collections.abc import Iterable

import numpy as np
import regex

_LATE = 1 << 60
_LONG_WORD = 4096
#: Fixed value: the pattern by which byte-level BPE splits texts before merging.
SPLIT = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")


def byte_letters() -> dict[str, int]:
    """The printable letters that stand for bytes in vocabulary files: visible Latin-1 ones for themselves, the rest from 256 on, in order."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class _Moves(dict):
    """state << 8 | byte -> state; a row that isn't there yet is filled in."""

    def __init__(self, automaton: MergeAutomaton):
        self.automaton = automaton

    def __missing__(self, key: int) -> int:
        return self.automaton._row(key)


class MergeAutomaton:
    """Compiled merges. label[id] is the bytes that reading the arc of a token emits."""

    def __init__(self, vocabulary: dict[str, int], merges: Iterable[tuple[str, str]], added: dict[str, int] | None = None, memo: int = 1 << 20, most: int = 1 << 17):
        letters = byte_letters()
        self.label: dict[int, bytes] = {i: bytes(letters[c] for c in t) for t, i in vocabulary.items()}
        self.added = dict(added or {})
        self.label |= {i: t.encode() for t, i in self.added.items()}
        self.token = {b: i for i, b in self.label.items() if i not in self.added.values()}
        self.left: dict[int, int] = {}
        self.right: dict[int, int] = {}
        self.made: dict[int, int] = {}
        self.cut: dict[tuple[int, int], int] = {}
        self.arcs: dict[tuple[int, int], bool] = {}
        self.memo = memo
        self.dead: set[int] = set()
        for rank, (u, v) in enumerate(merges):
            self._gadget(rank, vocabulary[u], vocabulary[v], vocabulary[u + v])
        self.token = {b: i for b, i in self.token.items() if i not in self.dead}
        self.arcs.clear()
        self.most = most
        self.child: dict[int, int] = {}  # the tree of labels: place << 8 | byte -> place
        self.ending: list[int] = [-1]  # the token whose label ends at a place
        for label, token in self.token.items():
            place = 0
            for byte in label:
                key = place << 8 | byte
                place = self.child.get(key, 0)
                if not place:
                    place = self.child[key] = len(self.ending)
                    self.ending.append(-1)
            self.ending[place] = token
        self.inner = {key >> 8 for key in self.child}
        self.size = {token: len(label) for label, token in self.token.items()}
        self.moves = _Moves(self)
        self._begin()

    def _begin(self, *states: tuple) -> None:
        """An empty table: the first state reads an arc from the root with no token before, more are those given."""
        self.moves.clear()
        self.reading: list[tuple[tuple[int, int], ...]] = [((-1, 0),), *states]
        self.ends: list[int] = [-1, *(s[-1][0] for s in states)]  # the token that ends in a state
        self.known: dict[tuple, int] = {s: i for i, s in enumerate(self.reading)}

    def _row(self, key: int) -> int:
        """Fills in where a byte leads: every arc that is being read goes on, and of those that end here one may be read after its token."""
        ends, arcs, byte, row = -1, [], key & 255, key
        for before, place in self.reading[key >> 8]:
            place = self.child.get(place << 8 | byte, 0)
            if not place:
                continue
            token = self.ending[place]
            if token >= 0 and (before < 0 or self.reads(before, token)):
                ends = token
            if place in self.inner:
                arcs.append((before, place))
        if ends < 0:
            raise ValueError("a byte that no token spells")
        arcs.append((ends, 0))
        key = tuple(arcs)
        to = self.known.get(key)
        if to is None:
            to = self.known[key] = len(self.reading)
            self.reading.append(key)
            self.ends.append(ends)
        self.moves[row] = to
        return to

    def _gadget(self, rank: int, u: int, v: int, uv: int) -> None:
        if uv in self.made or (u, v) in self.cut:
            return
        if u in self.dead or v in self.dead or not self._reads(u, v):
            self.dead.add(uv)  # the automaton never reads u and then v, so the merge never happens
        self.cut[u, v] = rank
        self.left[uv], self.right[uv], self.made[uv] = u, v, rank

    def _removed(self, state: int, token: int, before: int) -> bool:
        """Was the arc of `token` taken from the state that `state` names, before a given merge?"""
        until = before
        while True:
            rank = self.cut.get((state, token))
            if rank is not None and rank < until:
                return True
            if state not in self.made:
                return False
            until = min(until, self.made[state])
            state = self.right[state]

    def _reads(self, state: int, token: int) -> bool:
        before = _LATE
        while True:
            if self._removed(state, token, before):
                return False
            if token not in self.made:
                return True
            before = self.made[token] + 1  # a merge of equal tokens takes its own first token from the copy
            token = self.left[token]

    def reads(self, state: int, token: int) -> bool:
        key = (state, token)
        known = self.arcs.get(key)
        if known is None:
            if len(self.arcs) >= self.memo:
                self.arcs.clear()
            known = self.arcs[key] = self._reads(state, token)
        return known

    def word(self, word: bytes) -> tuple[int, ...]:
        """The one sequence of tokens that spells a pre-split word and that the automaton reads."""
        moves, size, state, out = self.moves, self.size, 0, []
        if len(self.reading) > self.most:
            self._begin()  # bounded memory: rows are filled in anew
        if len(word) <= _LONG_WORD:
            ends = self.ends
            path = [state := moves[state << 8 | byte] for byte in word]
            at = len(word)
            while at:
                out.append(ends[path[at - 1]])
                at -= size[out[-1]]
            return tuple(reversed(out))
        ended = array("i")
        for byte in word:
            state = moves[state << 8 | byte]
            ended.append(self.ends[state])
            if len(self.reading) > self.most:
                self._begin(self.reading[state])
                state = 1
        at = len(word)
        while at:
            out.append(ended[at - 1])
            at -= size[out[-1]]
        return tuple(reversed(out))


class _Odd(Exception):
    pass


class _Chunks(dict):
    """Ids, as little-endian 32-bit bytes, of what stands between two single spaces, the first space included."""

    def __init__(self, codec: Codec, most: int):
        self.codec, self.most = codec, most

    def __missing__(self, chunk: str) -> bytes:
        if not chunk or chunk[0].isspace():
            raise _Odd
        out = self.codec.pieces(" " + chunk)
        if len(self) >= self.most:
            self.clear()
        if len(chunk) < 64:
            self[chunk] = out
        return out


class Codec:
    """Encodes texts as the tokenizers library does without added special tokens, and decodes."""

    def __init__(self, automaton: MergeAutomaton, most: int = 1 << 18):
        self.automaton = automaton
        self.known: dict[str, bytes] = {}
        self.most = most
        self.chunks = _Chunks(self, most)
        self.special = regex.compile("|".join(map(regex.escape, sorted(automaton.added, key=len, reverse=True)))) if automaton.added else None
        self.packed = [i.to_bytes(4, "little") for i in range(max(automaton.label) + 1)]
        self.labels = [automaton.label.get(i, b"") for i in range(max(automaton.label) + 1)]

    def pieces(self, text: str) -> bytes:
        known, out = self.known, []
        for piece in SPLIT.findall(text):
            ids = known.get(piece)
            if ids is None:
                packed = self.packed
                ids = b"".join([packed[i] for i in self.automaton.word(piece.encode())])
                if len(known) >= self.most:
                    known.clear()
                if len(piece) < 64:
                    known[piece] = ids
            out.append(ids)
        return b"".join(out)

    def _plain(self, text: str) -> bytes:
        # Before a space that isn't followed by white space a new piece always begins, so texts split there.
        first, *rest = text.split(" ")
        try:
            chunks = self.chunks
            return b"".join([self.pieces(first), *[chunks[c] for c in rest]])
        except _Odd:
            return self.pieces(text)

    def encode(self, text: str | None) -> bytes:
        """Ids as little-endian unsigned 32-bit integers; null counts as empty."""
        if not text:
            return b""
        if self.special is None or not self.special.search(text):
            return self._plain(text)
        out, at = [], 0
        for m in self.special.finditer(text):
            out += [self._plain(text[at : m.start()]), np.array([self.automaton.added[m[0]]], dtype="<u4").tobytes()]
            at = m.end()
        return b"".join([*out, self._plain(text[at:])])

    def decode(self, ids: bytes) -> str:
        """Emits each arc's label."""
        labels = self.labels
        return b"".join([labels[i] for i in np.frombuffer(ids, dtype="<u4").tolist()]).decode(errors="replace")


def _model(path: str) -> dict:
    with open(path, encoding="utf-8") as f:
        return json.load(f)


def labels(path: str) -> tuple[dict[bytes, int], dict[str, int]]:
    """The bytes of each token of a vocabulary file with its id, and the added tokens apart."""
    model = _model(path)
    letters, added = byte_letters(), {t["content"]: t["id"] for t in model.get("added_tokens", [])}
    return {bytes(letters[c] for c in t): i for t, i in model["model"]["vocab"].items() if t not in added}, added


@functools.lru_cache(maxsize=2)
def codec(path: str) -> Codec:
    """The codec of a vocabulary file of the tokenizers library (byte-level BPE), one for each worker process."""
    model = _model(path)
    merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["model"]["merges"]]
    added = {t["content"]: t["id"] for t in model.get("added_tokens", [])}
    return Codec(MergeAutomaton(model["model"]["vocab"], merges, added))


def vocabulary_path(name: str = "byte_bpe_50k.json") -> str:
    from phasetrace import _tokenizer_assets

    return _tokenizer_assets.path(name)
