"""Byte-level BPE by a deterministic automaton over tokens, run by a transition table over bytes.

The automaton begins as one state that every byte token leads back to. Each merge (u, v) -> w, in order of
rank, adds its gadget where a u-arc can be followed by a v-arc: the state that u leads to is copied without its
v-arc and u is led to the copy, and w leads where v led. All arcs with one label lead to one state, so
states need no numbers: what gadgets took away, by label and rank, tells whether a state has an arc when it is
first asked. Exactly one path spells a byte string: its BPE encoding.

Every prefix of that path spells the encoding of a prefix, so each byte has one token that ends there. A table of
transitions (state and byte to state), compiled from the labels of all arcs, names in each state the longest
label that ends at the byte and from it the shorter ones; the one whose arc leaves the token that ends before it
is taken. No step goes back: a word costs one transition a byte. Decoding emits the labels of the arcs.
"""

from __future__ import annotations

import hashlib
import json
import re

import numpy as np
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, hold, map_batches

_WHITE = r"\t-\r \x85\xa0  -     　"
#: Fixed value: how this family of vocabularies splits text before merging.
WORD = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+")
#: A run of other characters with at most one space before it splits the same way wherever it stands.
CHUNK = re.compile(rf" ?[^{_WHITE}]+|[{_WHITE}]+(?![^{_WHITE}])|[{_WHITE}]+")


def byte_letters() -> dict[str, int]:
    """The printable stand-in for each byte in byte-level vocabulary files: itself if visible, else from 256 on."""
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(visible)]
    return {chr(b): b for b in visible} | {chr(256 + i): b for i, b in enumerate(rest)}


def merge_ids(model: dict, id_of) -> list[tuple[int, int, int]]:
    pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
    return [(id_of(a), id_of(b), id_of(a + b)) for a, b in pairs]


class MergeAutomaton:
    """States and arcs from merges (u, v, w) of token ids in order of rank; ``ids`` tells the id of each label, single bytes among them."""

    def __init__(self, ids: dict, merges: list[tuple[int, int, int]]):
        self.ids, self.arcs = ids, {}
        size = max(ids.values()) + 1
        self.size_of = [0] * size
        for t, i in ids.items():
            self.size_of[i] = len(t)
        #: (left, taken) arcs that a gadget took from the state that left leads to, by left << 32 | taken, with its rank.
        self.taken: dict[int, int] = {}
        self.left, self.right, self.born = [-1] * size, [-1] * size, [-1] * size  # of tokens
        for rank, (u, v, w) in enumerate(merges):
            labels = all(self.size_of[t] == 1 or self.born[t] >= 0 for t in (u, v))  # else no text ever holds one of them
            if self.born[w] >= 0 or not labels or not self._has_arc(u, v):
                continue
            self.taken[u << 32 | v] = rank
            self.left[w], self.right[w], self.born[w] = u, v, rank
        self.compile()

    def _has_arc(self, token: int, then: int) -> bool:
        """Whether the state that a token leads to has an arc of the other label.

        It lacks what was taken from it, and what had been taken from the state of its right part when it was
        born; and with an arc what was built upon that arc later.
        """
        spine, above = [], 1 << 60
        while then >= 0:
            spine.append((then, above))  # taken away no later than this rank, it bars the token above
            above, then = self.born[then], self.left[then]
        taken, limit = self.taken.get, 1 << 60
        while token >= 0:
            for t, above in spine:
                rank = taken(token << 32 | t)
                if rank is not None and rank < limit and rank <= above:
                    return False
            limit, token = self.born[token], self.right[token]
        return True

    def follows(self, token: int, then: int) -> bool:
        key = token << 32 | then
        known = self.arcs.get(key)
        if known is None:
            if len(self.arcs) > 2_000_000:
                self.arcs.clear()
            known = self.arcs[key] = self._has_arc(token, then)
        return known

    def compile(self) -> None:
        """The transition table over bytes, and by state and by token the longest (shorter) label that ends there."""
        labels = {t: i for t, i in self.ids.items() if len(t) == 1 or self.born[i] >= 0}  # others label no arc
        children, label, node_of = [{}], [-1], {}
        for t, i in labels.items():
            n = 0
            for b in t:
                if b not in children[n]:
                    children[n][b] = len(children)
                    children.append({})
                    label.append(-1)
                n = children[n][b]
            label[n], node_of[i] = i, n
        table, fall, longest = np.zeros((len(children), 256), np.int32), [0] * len(children), [-1] * len(children)
        level = [0]
        while level:
            below = []
            for n in level:
                longest[n] = label[n] if label[n] >= 0 else longest[fall[n]]
                table[n] = table[fall[n]]
                for b, m in children[n].items():
                    fall[m] = int(table[n, b])  # of the root: the root
                    below.append(m)
                for b, m in children[n].items():
                    table[n, b] = m
            level = below
        self.table, self.longest = memoryview(table.reshape(-1)), longest
        self.shorter = [-1] * len(self.size_of)
        for i, n in node_of.items():
            self.shorter[i] = longest[fall[n]]

    def path(self, piece: bytes) -> list[int]:
        """Labels of the one path that spells the piece."""
        table, longest, shorter, size_of, arcs, follows = self.table, self.longest, self.shorter, self.size_of, self.arcs, self.follows
        state, ends = 0, []
        for at, b in enumerate(piece):
            state = table[state << 8 | b]
            token = longest[state]
            before = at - size_of[token]  # the place where the token before ends, -1 if there is none
            while before >= 0:
                known = arcs.get(ends[before] << 32 | token)
                if known or (known is None and follows(ends[before], token)):
                    break
                token = shorter[token]
                before = at - size_of[token]
            ends.append(token)
        out, at = [], len(ends) - 1
        while at >= 0:
            out.append(ends[at])
            at -= size_of[ends[at]]
        return out[::-1]


class TokenAutomaton(MergeAutomaton):
    """Compiled from a vocabulary file of the tokenizers library (BPE, byte-level)."""

    def __init__(self, path: str, keep: int = 300_000):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters, model = byte_letters(), spec["model"]
        special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.ids = {bytes(letters[c] for c in t): i for t, i in model["vocab"].items() if t not in special}
        self.labels = {i: b for b, i in self.ids.items()} | {i: t.encode() for t, i in special.items()}
        self.special = {t: np.array([i], "<u4").tobytes() for t, i in special.items()}
        self.cut_at = re.compile("(" + "|".join(map(re.escape, sorted(special, key=len, reverse=True))) + ")") if special else None
        self.keep, self.words, self.parts = keep, {}, {}
        super().__init__(self.ids, merge_ids(model, lambda t: self.ids[bytes(letters[c] for c in t)]))

    def _chunk(self, chunk: str) -> bytes:
        got = self.words.get(chunk)
        if got is None:
            out = []
            for piece in WORD.findall(chunk):
                ids = self.parts.get(piece)
                if ids is None:
                    if len(self.parts) > self.keep:
                        self.parts.clear()
                    ids = self.parts[piece] = np.array(self.path(piece.encode()), "<u4").tobytes()
                out.append(ids)
            if len(self.words) > self.keep:
                self.words.clear()
            got = self.words[chunk] = b"".join(out)
        return got

    def encode(self, text: str) -> bytes:
        """Little-endian 32-bit ids; the strings of special tokens become their ids."""
        hold(self.words, self.parts, self.arcs)
        out, get = [], self.words.get
        for part in self.cut_at.split(text) if self.cut_at else (text,):
            if part in self.special:
                out.append(self.special[part])
            elif part:
                out += [get(c) or self._chunk(c) for c in CHUNK.findall(part)]
        return b"".join(out)

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.labels.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "replace")


_automata: dict[str, TokenAutomaton] = {}


def automaton(path: str) -> TokenAutomaton:
    if path not in _automata:
        _automata[path] = TokenAutomaton(path)
    return _automata[path]


def encode(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, ids): little-endian unsigned 32-bit ids of every whole text; null text as empty, which has none."""

    def rows(batch):
        a = automaton(path)
        return [batch.column("doc_id"), [a.encode(t) for t in batch.column("text").to_pylist()]]

    return map_batches(documents(docs), rows, "doc_id long, ids binary")


def decode(tokens: DataFrame, path: str) -> DataFrame:
    """(doc_id, text) from (doc_id, ids)."""

    def rows(batch):
        a = automaton(path)
        return [batch.column("doc_id"), [a.decode(t) for t in batch.column("ids").to_pylist()]]

    return map_batches(tokens.select("doc_id", F.coalesce("ids", F.lit(b"")).alias("ids")), rows, "doc_id long, text string")


def round_trip(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) in one pass over the texts."""

    def rows(batch):
        a, out = automaton(path), [[], [], []]
        for t in batch.column("text").to_pylist():
            ids = a.encode(t)
            for column, x in zip(out, (len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(a.decode(ids).encode()).hexdigest()), strict=True):
                column.append(x)
        return [batch.column("doc_id"), *out]

    return map_batches(documents(docs), rows, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
