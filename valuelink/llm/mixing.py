"""Language-model scores by logistic context mixing.

A text is a sequence of words (A-Z lower-cased, split at ASCII white space) and one end. The most frequent words of
the training texts, the end and an escape have Huffman codes; a word outside follows the escape. Every code bit is
predicted by several hashed contexts (no word before it, one, two); their log odds are mixed by weights that
a gate selects and refined by an adaptive map from mixed odds to observed frequency. A word after the escape is
either one of the training words without a code, by its discounted count, or spelled in coded bytes whose bits are
predicted and mixed alike (one, two, three and five letters before). The log-probabilities add up; divided by
the bytes of the text they are bits per byte.

Training is three passes of the training texts, each reduced by Spark to whole-number sums, so the model is a function of
the texts alone, however they are dealt out:

1. counts of all words (by 64-bit hash) and letters;
2. counts of ones and zeros for every context slot;
3. for every bit, what its contexts predict without that very bit, as a histogram of mixer inputs. The weights
   are learned online from the histogram, which holds every training bit, and the map is read off it.

The vocabulary and the slots grow with the training texts up to ``VOCABULARY`` and ``MOST_SLOT_BITS``, which bound what is
broadcast. The counts of all other words grow with the corpus without a bound and are joined, never broadcast.
"""

from __future__ import annotations

import heapq
import math
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.core.broadcast import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_schema, cut, documents, ship, trim

#: Words with codes are the most frequent ones, at most so many, that occur LEAST_COUNT times.
VOCABULARY, LEAST_COUNT = 262_144, 3
#: Slots of a context of words: a quarter as many as training words, within these bounds; of a context of letters.
LEAST_SLOT_BITS, MOST_SLOT_BITS, SPELL_SLOT_BITS = 16, 21, 20
#: Hashed contexts: one and two words before; one, two, three and five letters before.
CONTEXTS = (2, 4)
GATES, MAP_STEPS = 64, 32
#: Words (a quarter as many spelled ones) that are turned to bits at once.
CHUNK = 8_000
#: Entries of a table that are shipped as one row.
SHARE = 1 << 17
TINY = 1 / 65_536
LEVELS, LEVEL_STEP, ODDS_STEP = 2048, 80, 4
#: In the histogram of mixer inputs: bits of a level of log odds from contexts of words and of letters, and of the log odds without context.
FINE = (5, 4)


#: Bytes of texts that a task takes at once (a longer text alone), and of these hashed at once.
SLICE_BYTES, HASH_BYTES = 2 << 20, 1 << 18
#: The kinds of counts: of a word, of a letter, of texts.
WORD, LETTER, TEXTS = 0, 1, 2


def scrambled(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


ROOT = 0x9E3779B97F4A7C15 | 5
BYTE_VALUE = scrambled(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def powers(base: int) -> np.ndarray:
    out = np.full(HASH_BYTES, base, np.uint64)
    out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


UP, DOWN = powers(ROOT), powers(pow(ROOT, -1, 1 << 64))


class Words:
    """The words of some texts in a row: where each begins and ends in ``bytes`` (A-Z lower-cased), its 64-bit
    hash, and in ``first`` the number of words before each text and after the last.

    A hash is the difference of two running sums of byte values times powers, taken back to the word's start.
    """

    def __init__(self, data: bytes, offsets: np.ndarray):
        self.bytes, self.sizes = np.frombuffer(data.lower(), np.uint8), np.diff(offsets)
        begins = np.zeros(len(self.bytes) + 1, bool)
        begins[offsets] = True
        starts, ends, hashes = [], [], [[], []]
        total, open_ = np.uint64(0), False
        up, down = 1, 1
        for at in range(0, len(self.bytes), HASH_BYTES):
            x = self.bytes[at : at + HASH_BYTES]
            letter = (x != 32) & ((x - np.uint8(9)) > 4)
            before = np.concatenate([[open_], letter[:-1]]) & ~begins[at : at + len(x)]
            start = np.flatnonzero(letter & ~before)
            # a word ends where no letter follows; that of the block before may end at 0
            cut_here = np.concatenate([[open_], letter[:-1]]) & (~letter | begins[at : at + len(x)])
            end = np.flatnonzero(cut_here)
            sums = np.cumsum(BYTE_VALUE.take(x) * UP[: len(x)] * np.uint64(up), dtype=np.uint64)
            sums = np.concatenate([[total], total + sums]).astype(np.uint64)
            starts.append(start + at)
            ends.append(end + at)
            hashes[0].append((sums.take(start), DOWN.take(start) * np.uint64(down)))
            hashes[1].append(sums.take(end))
            total, open_ = sums[-1], bool(letter[-1])
            up, down = up * ROOT_BLOCK % (1 << 64), down * BACK_BLOCK % (1 << 64)
        if open_:
            ends.append(np.array([len(self.bytes)]))
            hashes[1].append(np.array([total], np.uint64))
        if not starts:
            starts, ends, hashes = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [[(np.zeros(0, np.uint64),) * 2], [np.zeros(0, np.uint64)]]
        self.start, self.end = np.concatenate(starts), np.concatenate(ends)
        opened, back = (np.concatenate(x) for x in zip(*hashes[0], strict=True))
        self.hash = scrambled((np.concatenate(hashes[1]) - opened) * back).view(np.int64)
        self.first = np.searchsorted(self.start, offsets)

    def with_ends(self, symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The symbols, each text's followed by a 0, and the place of each text's first."""
        texts = len(self.sizes)
        out = np.zeros(len(symbols) + texts, np.int64)
        out[np.arange(len(symbols)) + np.repeat(np.arange(texts), np.diff(self.first))] = symbols
        return out, self.first[:-1] + np.arange(texts)

    def spelled(self, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of some words, each followed by a space, and their sizes with it."""
        sizes = self.end[which] - self.start[which] + 1
        last = np.cumsum(sizes)
        at = np.arange(last[-1] if len(last) else 0) + np.repeat(self.start[which] - (last - sizes), sizes)
        at[last - 1] = 0
        x = self.bytes.take(at) if len(at) else np.zeros(0, np.uint8)
        x[last - 1] = 32
        return x, sizes


ROOT_BLOCK, BACK_BLOCK = pow(ROOT, HASH_BYTES, 1 << 64), pow(ROOT, -HASH_BYTES, 1 << 64)


def slices(texts: pa.Array) -> Iterator[tuple[int, Words]]:
    """(number of the first text, words of some texts in a row) without a Python object for each text."""
    texts = texts.cast(pa.large_binary())
    if not len(texts):
        return
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data, at = texts.buffers()[2], 0
    while at < len(texts):
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + SLICE_BYTES, "right")) - 1)
        own = data[int(offsets[at]) : int(offsets[to])].to_pybytes() if data is not None else b""
        yield at, Words(own, offsets[at : to + 1] - offsets[at])
        at = to


def huffman(weights: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Canonical (code, length) by symbol; every symbol has a code of at least one bit."""
    heap = [(max(w, 1), i, i) for i, w in enumerate(weights)]
    heapq.heapify(heap)
    joined, n = {}, len(weights)
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        joined[n] = (a[2], b[2])
        heapq.heappush(heap, (a[0] + b[0], n, n))
        n += 1
    depth, lengths = {n - 1: 0}, np.zeros(len(weights), np.int64)
    for node in range(n - 1, -1, -1):
        if node in joined:
            for child in joined[node]:
                depth[child] = depth[node] + 1
        else:
            lengths[node] = max(1, depth[node])
    codes, code, last = np.zeros(len(weights), np.int64), 0, 0
    for i in np.lexsort((np.arange(len(weights)), lengths)).tolist():
        code <<= int(lengths[i]) - last
        last = int(lengths[i])
        codes[i] = code
        code += 1
    return codes, lengths


class Coder:
    """Turns words into bits with their context slots. Symbols: 0 the end, 1 the escape, then the vocabulary."""

    def __init__(self, keys: np.ndarray, counts: np.ndarray, end: int, escape: int, letters: np.ndarray, slot_bits: int = 20):
        self.slot_bits = slot_bits, SPELL_SLOT_BITS
        self.weight = np.array([end, escape, *counts.tolist()], np.float64)
        self.code, self.size = huffman([end, escape, *counts.tolist()])
        self.letter_code, self.letter_size = huffman(letters.tolist())
        self.count_of = np.concatenate([[end, 0], counts])
        # an open table of the symbols by the upper bits of their keys, at most a quarter full
        self.keys, self.shift = np.concatenate([[0, 0], keys]).astype(np.int64), 62 - max(4, len(keys)).bit_length()
        self.table = np.zeros((1 << (64 - self.shift)) + 1, np.int32)
        left, at = np.arange(2, len(self.keys)), self._place(self.keys[2:])
        while len(left):
            free = np.flatnonzero(self.table[at] == 0)
            self.table[at[free]] = left[free]
            stay = self.table[at] != left
            left, at = left[stay], (at[stay] + 1) % len(self.table)

    def _place(self, keys: np.ndarray) -> np.ndarray:
        return (keys.view(np.uint64) >> np.uint64(self.shift)).view(np.int64)

    def symbols(self, keys: np.ndarray) -> np.ndarray:
        """Of words by their hash; 1 stands for words outside the vocabulary."""
        at = self._place(keys)
        out = self.table.take(at).astype(np.int64)
        left = np.flatnonzero((out > 0) & (self.keys.take(out) != keys))
        while len(left):
            at[left] = (at[left] + 1) % len(self.table)
            out[left] = self.table[at[left]]
            left = left[(out[left] > 0) & (self.keys[out[left]] != keys[left])]
        out[out == 0] = 1
        return out

    def _table(self, kind: int):
        """(offset, node, gate and bit, log odds of a one) of the bits of all codes of words or letters; made once in each process."""
        made = self.__dict__.setdefault("_made", {})
        if kind not in made:
            code, size = (self.code, self.size) if kind == 0 else (self.letter_code, self.letter_size)
            offset = np.cumsum(size) - size
            node, meta = np.zeros(int(size.sum()), np.uint32), np.zeros(int(size.sum()), np.uint8)
            odds = np.zeros(len(meta), np.float32) if kind == 0 else None
            order = np.lexsort((np.arange(len(size)), size))  # that of the codes
            for depth in range(int(size.max())):
                own = order[size[order] > depth]
                before, bit = code[own] >> (size[own] - depth), (code[own] >> (size[own] - 1 - depth)) & 1
                at = offset[own] + depth
                node[at] = (before.astype(np.uint64) | np.uint64(1 << depth)) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)
                meta[at] = (min(depth >> 2, 3) << 5 if kind == 0 else 0) | bit
                if kind == 0:  # without a word before, the counts of words tell all: no table is needed
                    run = np.flatnonzero(np.concatenate([[True], before[1:] != before[:-1]]))
                    w = self.weight[own]
                    ones = np.add.reduceat(w * bit, run)
                    zeros = np.add.reduceat(w, run) - ones
                    odds[at] = np.repeat(np.log((ones + 0.4) / (zeros + 0.4)), np.diff(run, append=len(own)))
            # odds as a level of the histogram, from the lowest
            level = None if odds is None else np.clip(np.rint(odds * ((1 << FINE[0]) / 16)) + (1 << FINE[0] - 1), 0, (1 << FINE[0]) - 1).astype(np.uint8)
            made[kind] = offset, node, meta, {"odds": odds, "level": level, None: None}
        return made[kind]

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_made"}

    def _bits(self, kind: int, symbols: np.ndarray, prior: str | None = None):
        """(bits of each, node, gate, bit, prior) of every bit of the codes of the symbols in a row."""
        offset, node, meta, priors = self._table(kind)
        size = (self.size if kind == 0 else self.letter_size).take(symbols)
        last = np.cumsum(size)
        at = np.arange(last[-1] if len(last) else 0)
        at += np.repeat(offset.take(symbols) - (last - size), size)
        meta = meta.take(at)
        return size, node.take(at), meta >> 1, meta & 1, None if priors[prior] is None else priors[prior].take(at)

    def _slots(self, kind: int, context: np.ndarray, size: np.ndarray, node: np.ndarray) -> np.ndarray:
        """The slot of each bit by the upper halves of the hashes of its context and of its place in the code."""
        h = np.repeat((context >> np.uint64(32)).astype(np.uint32), size)
        h ^= node
        h *= np.uint32(0x9E3779B1)
        h >>= np.uint32(32 - self.slot_bits[kind])
        return h

    def word_bits(self, symbols: np.ndarray, first: np.ndarray, prior: str | None = None):
        """Bits of symbols in a row; ``first`` marks where texts begin, before which there is no word. ``prior``: what
        comes along of the log odds without context, "odds", their "level" or nothing."""
        s = symbols.astype(np.uint64) + np.uint64(1)
        one = np.concatenate([[0], s[:-1]]).astype(np.uint64)
        one[first] = 0
        two = np.concatenate([[0], one[:-1]]).astype(np.uint64)
        two[first] = 0
        size, node, gate, bit, odds = self._bits(0, symbols, prior)
        m = np.uint64(0xC2B2AE3D27D4EB4F)
        contexts = (one * m + np.uint64(11), (two * m + one) * m + np.uint64(23))
        return size, gate, [self._slots(0, c, size, node) for c in contexts], bit, odds

    def spell_bits(self, x: np.ndarray, sizes: np.ndarray):
        """Bits of spelled words; each ends with a space, which no word holds. How many bits each word has comes first."""
        start = np.repeat(np.cumsum(sizes) - sizes, sizes)
        at = np.arange(len(x))
        y = x.astype(np.uint64) + np.uint64(1)
        before = [np.where(at - k >= start, np.roll(y, k), np.uint64(0)) for k in (1, 2, 3, 4, 5)]
        size, node, gate, bit, _ = self._bits(1, x)
        m = np.uint64(0xC2B2AE3D27D4EB4F)
        contexts, h = [], np.zeros(len(y), np.uint64)
        for k, letter in enumerate(before, 1):
            h = h * np.uint64(257) + letter
            if k in (1, 2, 3, 5):
                contexts.append(h * m + np.uint64(k))
        own = np.add.reduceat(size, np.cumsum(sizes) - sizes) if len(sizes) else size
        return own, gate, [self._slots(1, c, size, node) for c in contexts], bit, None


def coded(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """One byte for the counts of a slot: log odds of a one in 64 steps, even where nothing was seen, and how much was seen in four."""
    odds = np.log((np.maximum(ones, 0) + 0.4) / (np.maximum(zeros, 0) + 0.4))
    n = np.maximum(ones, 0) + np.maximum(zeros, 0)
    trust = (n > 0).astype(np.uint8) + (n > 2) + (n > 15)
    return np.clip(np.rint(odds * ODDS_STEP) + 32, 0, 63).astype(np.uint8) << 2 | trust.astype(np.uint8)


def gated(kind: int, gate: np.ndarray, seen: list[np.ndarray]) -> np.ndarray:
    """The gate also tells how much was seen: after one word and after two; for spelling after three letters and after five."""
    a, b = (seen[0], seen[1]) if kind == 0 else (seen[2], seen[3])
    return gate + ((a & 3) << 2) + (b & 3)


class Mixer:
    """Weights by gate, and the adaptive map, learned from a histogram of (gate, inputs, bit).

    Its cells are taken in a fixed mixed order, some at a time: each step moves the weights of a gate along the gradient
    of the bits at hand, by the inverse of the curvature met so far, so steps shrink as bits add up.
    """

    def __init__(self, kind: int, cells: np.ndarray, epochs: int = 2, steps: int = 64):
        inputs, fine = (CONTEXTS[0] + 1, FINE[0]) if kind == 0 else (CONTEXTS[1], FINE[1])
        self.w = np.full((GATES, inputs), 1.0 / inputs)
        self.map = np.zeros((GATES, MAP_STEPS + 1, 2))
        at = np.flatnonzero(cells)
        if not len(at):
            return
        n, bit = cells[at].astype(float), at & 1
        x = np.stack([(((at >> 1 + fine * k) & ((1 << fine) - 1)) - (1 << fine - 1)) * (16 / (1 << fine)) for k in range(inputs)])
        gate = at >> 1 + fine * inputs
        curve = np.tile(np.eye(inputs), (GATES, 1, 1))
        order = np.random.default_rng(7)
        for _ in range(epochs):
            for part in np.array_split(order.permutation(len(at)), steps):
                g, xs, ns = gate[part], x[:, part], n[part]
                p = 1 / (1 + np.exp(-np.clip(self.mix(xs, g), -30, 30)))
                miss, bend = ns * (bit[part] - p), ns * p * (1 - p)
                slope = np.stack([np.bincount(g, miss * xs[k], GATES) for k in range(inputs)], 1)
                for j in range(inputs):
                    for k in range(inputs):
                        curve[:, j, k] += np.bincount(g, bend * xs[j] * xs[k], GATES)
                self.w += np.linalg.solve(curve, slope[..., None])[..., 0]
        np.add.at(self.map, (gate, self.steps(self.mix(x, gate)), bit), n)

    def mix(self, odds: np.ndarray, gate: np.ndarray) -> np.ndarray:
        return np.einsum("ib,bi->b", odds, self.w[gate])

    def steps(self, mixed: np.ndarray) -> np.ndarray:
        return np.clip(np.rint((np.clip(mixed, -8, 8) + 8) * (MAP_STEPS / 16)), 0, MAP_STEPS).astype(np.int64)

    def prices(self) -> np.ndarray:
        """log10 of the chance of a zero and of a one by gate and mixed odds in LEVELS steps: the mean of the
        mixed chance and of the map's frequency. A text is scored by looking its bits up here."""
        mixed = np.tile((np.arange(LEVELS) - LEVELS / 2) / LEVEL_STEP, (GATES, 1))
        p = 1 / (1 + np.exp(-mixed))
        seen = self.map[np.arange(GATES)[:, None], self.steps(mixed)]
        refined = (seen[..., 1] + 64 * p) / (seen[..., 0] + seen[..., 1] + 64)
        p = np.clip((p + refined) / 2, TINY, 1 - TINY)
        return np.log10(np.stack([1 - p, p], -1)).astype(np.float32).ravel()


def count_words(train: DataFrame) -> DataFrame:
    """(kind, h, n): the count of every word in the texts, by its hash, of every letter, and of the texts."""
    kind = arrow_schema(train.sparkSession, "kind int, h long, n long")

    def run(batches):
        letters, texts, held = np.zeros(256, np.int64), 0, []

        def out(what, h, n):
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(h), what, np.int32)), pa.array(h), pa.array(n)], schema=kind)

        def merged():
            h, at = np.unique(np.concatenate([x for x, _ in held]), return_inverse=True)
            return h, np.rint(np.bincount(at, np.concatenate([n for _, n in held]), len(h))).astype(np.int64)

        for b in batches:
            texts += b.num_rows
            for _, w in slices(b.column("text")):
                letters += np.bincount(w.bytes, minlength=256)
                held.append(np.unique(w.hash, return_counts=True))
                if sum(len(h) for h, _ in held) > 1_000_000:
                    held[:] = [merged()]
                    if len(held[0][0]) > 500_000:
                        yield out(WORD, *held.pop())
        if held:
            yield out(WORD, *merged())
        if texts:
            yield out(LETTER, np.arange(256), letters)
            yield out(TEXTS, np.zeros(1, np.int64), np.array([texts]))
        held.clear()
        trim()

    return train.select("text").mapInArrow(run, "kind int, h long, n long").groupBy("kind", "h").agg(F.sum("n").alias("n"))


class Rare:
    """The share of words without a code: the training count c of a word gives (c - discount) / total, spelling the rest."""

    def __init__(self, total: int, words: int, once: int, twice: int):
        self.total, self.discount = max(total, 1), min(0.75, once / (once + 2 * twice)) if once else 0.5
        self.rest = self.discount * words / self.total if words else 1.0

    def price(self, count, spelled):
        """log10 probability, as columns."""
        own = F.greatest((count - F.lit(self.discount)) / F.lit(float(self.total)), F.lit(0.0))
        new = F.lit(math.log10(self.rest)) + spelled
        return F.when(count > 0, F.log10(own + F.pow(F.lit(10.0), new))).otherwise(new)


class Model:
    def __init__(self, coder: Broadcast, slots: list[list[np.ndarray]], mixers: list[Mixer], total: int, distinct: int, rare: Rare):
        self._coder, self.mixers, self.slots, self.total, self.distinct, self.rare = coder, mixers, slots, total, distinct, rare
        self.prices = [m.prices() for m in mixers]
        value = ((np.arange(256) >> 2) - 32) / ODDS_STEP
        hashed = [m.w[:, m.w.shape[1] - len(own) :] for m, own in zip(mixers, slots, strict=True)]
        self.parts = [[(w[:, c, None] * value * LEVEL_STEP).astype(np.float32).ravel() for c in range(w.shape[1])] for w in hashed]
        self.first = (mixers[0].w[:, 0] * LEVEL_STEP).astype(np.float32)

    @property
    def coder(self) -> Coder:
        return self._coder.value

    def _costs(self, kind: int, bits) -> np.ndarray:
        """log10 chance of each symbol or word, by the bits that came."""
        size, gate, at, bit, odds = bits
        seen = [t.take(s) for t, s in zip(self.slots[kind], at, strict=True)]
        gate = gated(kind, gate, seen).astype(np.int64)
        mixed = self.first.take(gate) * odds if odds is not None else np.zeros(len(bit), np.float32)
        row = gate << 8
        for part, x in zip(self.parts[kind], seen, strict=True):
            mixed += part.take(row + x)
        np.clip(mixed, -LEVELS // 2, LEVELS // 2 - 1, out=mixed)
        gate *= LEVELS
        gate += mixed.astype(np.int64)  # toward zero
        gate += LEVELS // 2
        cost = self.prices[kind].take((gate << 1) + bit)
        return np.add.reduceat(cost, np.cumsum(size) - size, dtype=np.float64) if len(size) else cost

    def score(self, w: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """log10 probability of each text but for what follows its escapes, the symbol of each word, which words
        have no code, and the log10 probability of their spelling."""
        symbols = self.coder.symbols(w.hash)
        cost = [self._costs(0, bits)[lead:] for lead, bits in word_chunks(self.coder, w, symbols, "odds")]
        _, first = w.with_ends(symbols)
        out = np.add.reduceat(np.concatenate(cost), first)
        outside = np.flatnonzero(symbols == 1)
        _, example, which = np.unique(w.hash[outside], return_index=True, return_inverse=True)
        price = [self._costs(1, bits) for bits in spell_chunks(self.coder, w, outside[example])]
        return out, symbols, outside, np.concatenate(price)[which] if price else np.zeros(0)


def word_chunks(coder: Coder, w: Words, symbols: np.ndarray, prior: str | None):
    """(leading symbols that are there as contexts only, bits) of some symbols at a time; bits begin with those of the lead."""
    flat, first = w.with_ends(symbols)
    firsts = np.zeros(len(flat), bool)
    firsts[first] = True
    for at in range(0, len(flat), CHUNK):
        lead = min(at, 2)
        part = slice(at - lead, at + CHUNK)
        yield lead, coder.word_bits(flat[part], np.flatnonzero(firsts[part]), prior)


def spell_chunks(coder: Coder, w: Words, which: np.ndarray):
    for at in range(0, len(which), CHUNK // 4):
        yield coder.spell_bits(*w.spelled(which[at : at + CHUNK // 4]))


def every_bit(coder: Coder, w: Words, prior: str | None = None):
    """(kind, gate, slots, bit, prior) of the bits of all words and of all spelled words, some at a time."""
    symbols = coder.symbols(w.hash)
    for lead, (size, gate, at, bit, told) in word_chunks(coder, w, symbols, prior):
        skip = int(size[:lead].sum())
        yield 0, gate[skip:], [s[skip:] for s in at], bit[skip:], told if told is None else told[skip:]
    for _, gate, at, bit, _ in spell_chunks(coder, w, np.flatnonzero(symbols == 1)):
        yield 1, gate, at, bit, None


class Counter:
    """Counts numbers below ``size``; those at hand wait until there are as many."""

    def __init__(self, size: int, kind=np.int32):
        self.n, self.waiting, self.held = np.zeros(size, kind), [], 0

    def add(self, numbers: np.ndarray) -> None:
        self.waiting.append(numbers.view(np.int32) if numbers.itemsize == 4 else numbers.astype(np.int32))
        self.held += len(numbers)
        if self.held > len(self.n):
            self.flush()

    def flush(self) -> np.ndarray:
        if self.waiting:
            numbers, self.waiting, self.held = np.concatenate(self.waiting), [], 0
            self.n += np.bincount(numbers, minlength=len(self.n))
        return self.n


def train(train_docs: DataFrame, vocabulary: int = VOCABULARY) -> tuple[Model, DataFrame]:
    """The model, and the counts (h, n) of all training words."""
    spark = train_docs.sparkSession
    ship(spark)
    counts = cut(count_words(train_docs))
    rest = {(r.kind, r.h): r.n for r in counts.where(F.col("kind") != WORD).collect()}  # 257 rows at most
    n_docs = rest.get((TEXTS, 0), 0)
    letters = np.array([rest.get((LETTER, x), 0) for x in range(256)])
    letters[32] += letters[9:14].sum()  # white space stands for the end of a word
    counts = counts.where(F.col("kind") == WORD).select("h", "n")
    # the least count with a code is that at which the vocabulary still fits
    by_count = counts.where(F.col("n") >= LEAST_COUNT).groupBy("n").agg(F.count("*").alias("words")).orderBy(F.desc("n")).limit(vocabulary).collect()
    least, held = 2**62, 0
    for r in by_count:
        if held + r.words > vocabulary:
            break
        least, held = r.n, held + r.words
    top = counts.where(F.col("n") >= least).toPandas().sort_values(["n", "h"], ascending=[False, True])
    low = F.col("n") < least
    none = F.lit(0).cast("long")
    sums = counts.agg(F.coalesce(F.sum("n"), none).alias("n"), F.count("*").alias("v"), F.coalesce(F.sum(F.when(low, F.col("n"))), none).alias("r"), F.count_if(low).alias("rv"), F.count_if(low & (F.col("n") == 1)).alias("once"), F.count_if(low & (F.col("n") == 2)).alias("twice")).first()
    bits = min(MOST_SLOT_BITS, max(LEAST_SLOT_BITS, int(sums.n).bit_length() - 2))
    coder = Coder(top["h"].to_numpy(np.int64), top["n"].to_numpy(np.int64), n_docs, int(sums.r), letters, bits)
    sent = spark.sparkContext.broadcast(coder)
    slots, without = _count(train_docs, sent)
    mixers = [Mixer(kind, cells) for kind, cells in enumerate(_histogram(train_docs, sent, without))]
    rare = Rare(int(sums.r), int(sums.rv), int(sums.once), int(sums.twice))
    return Model(sent, slots, mixers, int(sums.n) + n_docs, int(sums.v) + (n_docs > 0), rare), counts


def _summed(train_docs: DataFrame, fill, finish) -> list:
    """(part, data): the counters that fill(texts) gives in each task, added up in shares of SHARE entries; ``finish`` makes
    the data of a share's sums. The tables have a fixed size at most, whatever the corpus."""
    kind = arrow_schema(train_docs.sparkSession, "part int, data binary")

    def run(batches):
        for number, counter in enumerate(fill(w for b in batches for _, w in slices(b.column("text")))):
            n = counter.flush()
            for i in range(0, len(n), SHARE):
                if n[i : i + SHARE].any():
                    yield pa.RecordBatch.from_arrays([pa.array([number << 16 | i // SHARE], pa.int32()), pa.array([packed(n[i : i + SHARE])], pa.binary())], schema=kind)
            counter.n = np.zeros(0, np.int32)
        trim()

    def add(batches):
        total: dict[int, np.ndarray] = {}
        for b in batches:
            for part, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                x = unpacked(data)
                total[part] = total[part] + x if part in total else x
        for part, x in total.items():
            yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([finish(x)], pa.binary())], schema=kind)
        trim()

    raw = train_docs.select("text").mapInArrow(run, "part int, data binary")
    return raw.repartition(BLOCKS, "part").mapInArrow(add, "part int, data binary").collect()


BLOCKS = 64


def _count(train_docs: DataFrame, sent: Broadcast) -> tuple[list[list[np.ndarray]], list[list[np.ndarray]]]:
    """Bytes of all slots by kind and context, and of each slot without one zero and without one one."""
    coder = sent.value

    def fill(texts):
        coder = sent.value
        counters = [[Counter(2 << coder.slot_bits[k]) for _ in range(n)] for k, n in enumerate(CONTEXTS)]
        for w in texts:
            for kind, _, at, bit, _ in every_bit(coder, w):
                for counter, s in zip(counters[kind], at, strict=True):
                    counter.add((s << 1) + bit)
        return [*counters[0], *counters[1]]

    def finish(x):
        zeros, ones = x.reshape(-1, 2).T
        return packed(np.concatenate([coded(zeros, ones), np.stack([coded(zeros - 1, ones), coded(zeros, ones - 1)], 1).ravel()]))

    even = int(coded(np.zeros(1), np.zeros(1))[0])
    slots = [[np.full(1 << coder.slot_bits[k], even, np.uint8) for _ in range(n)] for k, n in enumerate(CONTEXTS)]
    without = [[np.full(2 << coder.slot_bits[k], even, np.uint8) for _ in range(n)] for k, n in enumerate(CONTEXTS)]
    flat, flat_without = [*slots[0], *slots[1]], [*without[0], *without[1]]
    for r in _summed(train_docs, fill, finish):
        number, i, x = r.part >> 16, (r.part & 0xFFFF) * SHARE, unpacked(bytes(r.data))
        n = len(x) // 3
        flat[number][i // 2 : i // 2 + n] = x[:n]
        flat_without[number][i : i + 2 * n] = x[n:]
    return slots, without


def _histogram(train_docs: DataFrame, sent: Broadcast, without: list[list[np.ndarray]]) -> list[np.ndarray]:
    """By kind, how many training bits have the same (gate, log odds of the contexts without that bit, bit)."""
    tables = train_docs.sparkSession.sparkContext.broadcast(without)
    sizes = [GATES << FINE[0] * (CONTEXTS[0] + 1) + 1, 16 << FINE[1] * CONTEXTS[1] + 1]

    def fill(texts):
        coder, without = sent.value, tables.value
        counters = [Counter(n, np.int64) for n in sizes]
        for w in texts:
            for kind, gate, at, bit, level in every_bit(coder, w, "level"):
                fine = FINE[kind]
                seen = [t.take((s << 1) + bit) for t, s in zip(without[kind], at, strict=True)]
                cell = gated(kind, gate, seen).astype(np.int32)
                for x in reversed(seen):
                    cell <<= fine
                    cell += x >> (8 - fine)
                if level is not None:
                    cell <<= fine
                    cell += level
                counters[kind].add((cell << 1) + bit)
        return counters

    cells = [np.zeros(n, np.int64) for n in sizes]
    for r in _summed(train_docs, fill, packed):
        number, i = r.part >> 16, (r.part & 0xFFFF) * SHARE
        x = unpacked(bytes(r.data))
        cells[number][i : i + len(x)] = x
    return cells


CODEC, KINDS = pa.Codec("lz4_raw"), "uint8 uint16 uint32 int64".split()


def packed(x: np.ndarray) -> bytes:
    """Whole numbers in as few bytes each as the largest needs, compressed; the kind and their number come first."""
    kind = sum(int(x.max(initial=0)) >= 1 << n for n in (8, 16, 32))
    return struct.pack("<BI", kind, len(x)) + CODEC.compress(x.astype(KINDS[kind]).tobytes(), asbytes=True)


def unpacked(data: bytes) -> np.ndarray:
    kind, n = struct.unpack_from("<BI", data)
    one = np.dtype(KINDS[kind])
    return np.frombuffer(CODEC.decompress(data[5:], n * one.itemsize, asbytes=True), one).astype(np.int64)


def score(docs: DataFrame, model: Model, counts: DataFrame) -> DataFrame:
    """(doc_id, n_tokens, n_known, base_score, score, bytes, bits_per_byte) for every row, null text as empty.

    Words with a code are priced on the spot; the others, none of which can be hot, meet their counts in
    an equi-join. Each row carries its document's partial sums once, under a key of its own that no word has.
    """
    spark = docs.sparkSession
    sent = spark.sparkContext.broadcast(model)
    base = model.total + model.distinct + 1
    schema = "rid long, doc_id long, lead boolean, h long, n int, spelled double, n_tokens long, n_known long, base_score double, score double, bytes long"
    kind = arrow_schema(spark, schema)
    d = documents(docs).select(F.monotonically_increasing_id().alias("rid"), "doc_id", "text")

    def run(batches):
        model = sent.value
        known = model.coder.count_of
        price = np.log10((known + 1) / base)
        price[1] = 0.0
        for b in batches:
            rid, ids = b.column(0).to_numpy(), b.column(1)
            for at, w in slices(b.column(2)):
                total, symbols, outside, spelled = model.score(w)
                flat, first = w.with_ends(symbols)
                texts = len(first)
                text_of = np.searchsorted(w.first, outside, "right") - 1
                order = np.lexsort((w.hash[outside], text_of))
                h, text_of = w.hash[outside][order], text_of[order]
                lead = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (text_of[1:] != text_of[:-1])])) if len(h) else order
                n = np.diff(lead, append=len(h))
                zero, own = np.zeros(len(lead)), rid[at : at + texts]
                spread = scrambled(own.view(np.uint64)).view(np.int64)
                columns = [
                    (own, rid[at + text_of[lead]]), (ids.slice(at, texts), None), (np.ones(texts, bool), zero > 0), (spread, h[lead]), (np.zeros(texts), n), (np.zeros(texts), spelled[order][lead]),
                    (np.diff(first, append=len(flat)), zero), (np.add.reduceat((known > 0)[flat].astype(np.int64), first), zero),
                    (np.add.reduceat(price[flat], first), zero), (total, zero), (w.sizes, zero),
                ]
                for k, size in enumerate((texts, len(lead))):
                    yield pa.RecordBatch.from_arrays([pa.nulls(size, t.type) if c[k] is None else c[k] if isinstance(c[k], pa.Array) else pa.array(c[k].astype(t.type.to_pandas_dtype())) for c, t in zip(columns, kind, strict=True)], schema=kind)
        trim()

    rows = d.mapInArrow(run, schema)
    found = rows.join(counts.select(F.col("h").alias("c_h"), F.col("n").alias("c")), F.col("h") == F.col("c_h"), "left")
    c, word = F.coalesce("c", F.lit(0)), ~F.col("lead")
    summed = found.groupBy("rid").agg(
        F.max("doc_id").alias("doc_id"), F.sum("n_tokens").alias("n_tokens"), F.sum(F.col("n_known") + F.when(word & (c > 0), F.col("n")).otherwise(0)).alias("n_known"),
        F.sum(F.col("base_score") + F.when(word, F.col("n") * F.log10((c + 1) / F.lit(float(base)))).otherwise(0.0)).alias("base_score"),
        F.sum(F.col("score") + F.when(word, F.col("n") * model.rare.price(c, F.col("spelled"))).otherwise(0.0)).alias("score"), F.sum("bytes").alias("bytes"),
    )
    return summed.drop("rid").withColumn("bits_per_byte", -F.col("score") / F.lit(math.log10(2)) / F.nullif("bytes", F.lit(0)))
