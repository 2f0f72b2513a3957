"""Best-fit packing of token pieces into sequences of a fixed capacity, improved by local search.

Tokenization is a map over the documents; only (doc_id, piece, length, checksum) are kept and dealt at random
into shards of about ``SHARD`` pieces, so no source or document size makes a hot one. Each shard is packed by
best fit over decreasing lengths; then swaps raise the sum of squared fills until no bin can be emptied:
a document moves into a bin with room, changes places with a shorter one, or with two (or two with one).
"""

from __future__ import annotations

import json
import os
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .common import cut, documents, hold, map_batches, trim

SHARD = 200_000
#: Marks that compose with ASCII letters: where they occur, lower-casing first could change the composition.
MARKS = re.compile("[̀-ͯ]")
_encoders: dict[str, WordEncoder] = {}


#: Words whose ids the merge table gives directly: small Latin letters, then marks; the library gives all others.
PLAIN = re.compile(rb"((?:[a-z]|\xc3[\x9f-\xb6\xb8-\xbf])*)([.,;:!?]*)")
#: A byte that no text holds.
WORD_END = b"\xff"


def merger(vocabulary: dict[str, int]):
    """A function from the bytes of one piece and WORD_END to ranks, and the ids by rank.

    Every token of this vocabulary is its own encoding, so merging whatever forms the token of the lowest rank is
    the same as following the list of merges. Ids grow with the order of merges; the marked bytes come first.
    """
    import tiktoken

    letters = bpe.byte_letters()
    spelled = {}
    for token, i in vocabulary.items():
        bare = token.removesuffix("</w>")
        if bare and all(c in letters for c in bare):
            raw = bytes(letters[c] for c in bare)
            if WORD_END not in raw:
                spelled[raw + WORD_END * (bare != token)] = i
    order = sorted(spelled, key=lambda b: (len(b) - b.endswith(WORD_END) > 1, len(b) if len(b) - b.endswith(WORD_END) == 1 else 0, spelled[b]))
    ranks = {b: r for r, b in enumerate([WORD_END, *order])}
    for b in range(256):
        ranks.setdefault(bytes([b]), len(ranks))
    ids = np.zeros(len(ranks), "<u4")
    for b, r in ranks.items():
        ids[r] = spelled.get(b, 0)
    coder = tiktoken.Encoding("words", pat_str=r"[\s\S]+", mergeable_ranks=ranks, special_tokens={})
    return coder._encode_single_piece, ids




class WordEncoder:
    """Ids as the tokenizers library gives them, kept per word: this vocabulary's splitting never crosses ASCII white space."""

    def __init__(self, path: str, keep: int = 100_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.lib, self.keep, self.known = Tokenizer.from_file(path), keep, {}
        self.lib.no_padding()
        self.lib.no_truncation()
        with open(path, encoding="utf-8") as f:
            vocabulary = json.load(f)["model"]["vocab"]
        self.merger, self.id_of_rank = merger(vocabulary)
        # special tokens are found as they are written, before lower-casing: texts with one in any case keep theirs
        special = [t.content for t in self.lib.get_added_tokens_decoder().values()]
        self.special = re.compile("|".join(map(re.escape, special)) or r"\b\B", re.IGNORECASE)
        # what they all begin with, up to the first letter: most texts are told apart by that alone
        self.sign = re.match(r"[^\w]*", os.path.commonprefix(special))[0]

    def words(self, text: str) -> list[bytes]:
        as_written = MARKS.search(text) or (self.sign in text and self.special.search(text))
        return text.encode().split() if as_written else text.encode().lower().split()

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian 32-bit ids of each text, without special tokens."""
        split = [self.words(t) for t in texts]
        hold(self.known)
        if len(self.known) > self.keep:
            self.known.clear()
        get = self.known.get
        got = [list(map(get, words)) for words in split]
        missing = {w for words, found in zip(split, got, strict=True) if None in found for w, x in zip(words, found, strict=True) if x is None}
        if missing:
            self._learn(list(missing))
            got = [list(map(get, words)) if None in found else found for words, found in zip(split, got, strict=True)]
        return [b"".join(found) for found in got]

    def _learn(self, words: list[bytes]) -> None:
        """Words the automaton does not take go to the library as one text; its ids are dealt back by their place."""
        others, taken, flat, stops, merge, plain = [], [], [], [0], self.merger, PLAIN.fullmatch
        for w in words:
            m = plain(w)
            if m is None:
                others.append(w)
                continue
            letters, marks = m.groups()
            if letters:
                flat += merge(letters + WORD_END)
            if marks:
                flat += merge(marks + WORD_END)
            taken.append(w)
            stops.append(len(flat))
        raw = self.id_of_rank[flat].tobytes() if flat else b""
        self.known.update((w, raw[4 * a : 4 * b]) for w, a, b in zip(taken, stops, stops[1:], strict=False))
        for at in range(0, len(others), 2_000):
            part = others[at : at + 2_000]
            texts = [w.decode() for w in part]
            starts = np.cumsum([0] + [len(t) + 1 for t in texts])
            e = self.lib.encode(" ".join(texts), add_special_tokens=False)
            place = np.searchsorted(starts, np.array([o[0] for o in e.offsets], np.int64), "right") - 1
            cuts = np.searchsorted(place, np.arange(len(part) + 1)).tolist()
            raw = np.array(e.ids, "<u4").tobytes()
            self.known.update((w, raw[4 * a : 4 * b]) for w, a, b in zip(part, cuts, cuts[1:], strict=False))


def encoder(path: str) -> WordEncoder:
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


def forget() -> None:
    """An executor may have twice as many workers as cores, which take turns: each would keep words of its own."""
    for e in _encoders.values():
        e.known.clear()


def token_pieces(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): the ids of each text and the end id, cut at the capacity."""
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long"
    d, step = documents(docs), 4 * capacity
    end = np.array([end_id], "<u4").tobytes()

    def rows(batch):
        out = [[], [], [], [], []]
        texts, ids = batch.column("text").to_pylist(), batch.column("doc_id").to_pylist()
        for at in range(0, len(texts), 256):
            for doc, raw in zip(ids[at : at + 256], encoder(tokenizer).encode(texts[at : at + 256]), strict=True):
                raw += end
                for p, i in enumerate(range(0, len(raw), step)):
                    part = raw[i : i + step]
                    for column, x in zip(out, (doc, p, p * capacity, len(part) // 4, zlib.crc32(part)), strict=True):
                        column.append(x)
        return out

    return map_batches(d, rows, schema, forget)


def best_fit(lengths: np.ndarray, capacity: int) -> list[list[int]]:
    """Bins of piece numbers: longest first, each into the fullest bin with room."""
    bins: list[list[int]] = []
    by_room: list[list[int]] = [[] for _ in range(capacity + 1)]
    open_rooms = 0
    for i in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[i])
        fitting = open_rooms >> n
        if fitting:
            room = n + (fitting & -fitting).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                open_rooms &= ~(1 << room)
            bins[b].append(i)
        else:
            b, room = len(bins), capacity
            bins.append([i])
        if room - n:
            by_room[room - n].append(b)
            open_rooms |= 1 << (room - n)
    return bins


class Search:
    """Exact lookups over the underfull bins of a shard: every exchange that raises the sum of squared fills is found.

    A bin may take part only if it is at least as full as the bin that gives, so every exchange raises that sum
    and the search ends.
    """

    def __init__(self, bins: list[list[int]], lengths: np.ndarray, capacity: int):
        self.capacity = capacity
        self.item = np.array([i for b in bins for i in b], np.int64)
        self.place = np.repeat(np.arange(len(bins)), [len(b) for b in bins])
        self.size = lengths[self.item] if len(self.item) else np.zeros(0, np.int64)
        self.room = capacity - np.bincount(self.place, self.size, len(bins)).astype(np.int64)

    def shift(self, j: int, to: int) -> None:
        self.room[self.place[j]] += self.size[j]
        self.room[to] -= self.size[j]
        self.place[j] = to

    def move(self, j: int, src: int) -> bool:
        """Into the fullest other bin with room."""
        n = self.size[j]
        ok = np.flatnonzero((self.room >= n) & (self.room < self.capacity) & (self.room - n < self.room[src]))
        ok = ok[ok != src]
        if len(ok):
            self.shift(j, int(ok[np.argmin(self.room[ok])]))
        return len(ok) > 0

    def partners(self, src: int) -> tuple[np.ndarray, np.ndarray]:
        slack = self.room[self.place]
        return (self.place != src) & (slack <= self.room[src]), slack

    def swap(self, j: int, src: int) -> bool:
        """A shorter document elsewhere leaves room for ours."""
        n, (other, slack) = self.size[j], self.partners(src)
        ok = np.flatnonzero(other & (self.size < n) & (self.size + slack >= n))
        if len(ok):
            o = int(ok[np.argmin(self.size[ok] + slack[ok])])
            to = int(self.place[o])
            self.shift(o, src)
            self.shift(j, to)
        return len(ok) > 0

    def two_for_one(self, j: int, src: int, block: int = 1 << 20) -> bool:
        """Two shorter documents of one bin leave room for ours: all pairs of a bin, so many pairs at once."""
        n, (other, slack) = self.size[j], self.partners(src)
        ok = np.flatnonzero(other & (self.size < n) & (slack > 0))
        ok = ok[np.argsort(self.place[ok], kind="stable")]
        _, first, count = np.unique(self.place[ok], return_index=True, return_counts=True)
        after = np.repeat(first + count, count) - np.arange(len(ok)) - 1  # documents of the bin that follow
        ends, at = np.cumsum(after), 0
        while at < len(ok):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + block)))
            a = np.repeat(np.arange(at, to), after[at:to])
            b = a + 1 + np.arange(len(a)) - np.repeat(np.cumsum(after[at:to]) - after[at:to], after[at:to])
            both = self.size[ok[a]] + self.size[ok[b]]
            fit = np.flatnonzero((both < n) & (both + slack[ok[a]] >= n))
            if len(fit):
                best = fit[np.argmin(both[fit] + slack[ok[a[fit]]])]
                into = int(self.place[ok[a[best]]])
                for o in (int(ok[a[best]]), int(ok[b[best]])):
                    self.shift(o, src)
                self.shift(j, into)
                return True
            at = to
        return False

    def one_for_two(self, j: int, src: int) -> bool:
        """Ours and a second document of our bin for one that is longer than either."""
        n, (other, slack) = self.size[j], self.partners(src)
        for m in np.flatnonzero(self.place == src).tolist():
            pair = n + self.size[m]
            ok = np.flatnonzero(other & (self.size < pair) & (self.size + slack >= pair) & (self.size > max(n, self.size[m]))) if m != j else ()
            if len(ok):
                o = int(ok[np.argmin(self.size[ok] + slack[ok])])
                to = int(self.place[o])
                self.shift(o, src)
                self.shift(j, to)
                self.shift(m, to)
                return True
        return False


def improve(bins: list[list[int]], lengths: np.ndarray, capacity: int) -> list[list[int]]:
    """Empty the least filled bins by moves and swaps that raise the sum of squared fills.

    Goes over all bins until a whole round brings nothing, or the lower bound is reached.
    """
    fill = np.array([lengths[b].sum() for b in bins], np.int64)
    full = [b for b, f in zip(bins, fill, strict=True) if f == capacity]
    s = Search([b for b, f in zip(bins, fill, strict=True) if f < capacity], lengths, capacity)
    least, gained = -(-int(s.size.sum()) // capacity), True
    while gained:
        stuck, gained = set(), False
        while int((s.room < capacity).sum()) > least:
            used = [k for k in np.argsort(-s.room, kind="stable").tolist() if s.room[k] < capacity and k not in stuck]
            if not used:
                break
            src = used[0]
            own = np.flatnonzero(s.place == src)
            if any(act(j, src) for j in own[np.argsort(-s.size[own], kind="stable")].tolist() for act in (s.move, s.swap, s.two_for_one, s.one_for_two)):
                gained = True
            else:
                stuck.add(src)
        else:
            break
    rest: dict[int, list[int]] = {}
    for i, k in zip(s.item.tolist(), s.place.tolist(), strict=True):
        rest.setdefault(k, []).append(i)
    return full + list(rest.values())


def pack(docs: DataFrame, tokenizer: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) for every piece of every row.

    Null and empty texts are one end id. Repeated rows are packed as often as they occur. An empty table gives
    no rows. Sequences are at most ``capacity`` long and gapless from offset 0.
    """
    pieces = cut(token_pieces(docs, tokenizer, capacity, end_id))
    shards = max(1, -(-pieces.count() // SHARD))
    dealt = pieces.repartition(shards, F.xxhash64("doc_id", "piece", "ids_crc32"))

    def run(batches):
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        from pyspark import TaskContext

        lengths = table.column("length").to_numpy()
        bins = improve(best_fit(lengths, capacity), lengths, capacity)
        where = np.concatenate([np.array(b) for b in bins])
        seq, offset = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
        seq[where] = np.repeat(np.arange(len(bins)), [len(b) for b in bins]) + (TaskContext.get().partitionId() << 40)
        before = np.cumsum(lengths[where]) - lengths[where]
        starts = np.cumsum([0] + [len(b) for b in bins[:-1]])
        offset[where] = before - np.repeat(before[starts], [len(b) for b in bins])
        table = table.append_column("sequence_id", pa.array(seq)).append_column("offset", pa.array(offset))
        yield from table.combine_chunks().to_batches(50_000)
        trim()

    return dealt.mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
