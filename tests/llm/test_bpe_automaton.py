"""The automaton against merging by rank, and its steps: one a byte, never back."""

import random
import time

import pytest

pytest.importorskip("valuelink.llm")
from valuelink.llm import bpe  # noqa: E402


def by_rank(piece, ranks):
    """BPE as it is defined: the lowest-ranked neighbours merge, leftmost first, until none can."""
    parts = [bytes([b]) for b in piece]
    while len(parts) > 1:
        rank, at = min((ranks.get((a, b), 1 << 30), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False)))
        if rank == 1 << 30:
            break
        a, b, out, i = parts[at], parts[at + 1], [], 0
        while i < len(parts):
            if i + 1 < len(parts) and (parts[i], parts[i + 1]) == (a, b):
                out.append(a + b)
                i += 2
            else:
                out.append(parts[i])
                i += 1
        parts = out
    return parts


@pytest.mark.parametrize("seed", range(12))
def test_against_merging_by_rank(seed):
    rng = random.Random(seed)
    ids, merges, ranks = {bytes([b]): i for i, b in enumerate(b"abc")}, [], {}
    for _ in range(40):
        a, b = rng.choice(list(ids)), rng.choice(list(ids))
        if a + b not in ids:
            ids[a + b] = len(ids)
            ranks[a, b] = len(merges)
            merges.append((ids[a], ids[b], ids[a + b]))
    automaton, label = bpe.MergeAutomaton(ids, merges), {i: t for t, i in ids.items()}
    for _ in range(300):
        piece = bytes(rng.choice(b"abc") for _ in range(rng.randint(1, 25)))
        assert [label[i] for i in automaton.path(piece)] == by_rank(piece, ranks)


def test_no_step_goes_back():
    """One transition a byte: the table is read exactly as often as the piece has bytes."""
    ids = {b"a": 0, b"b": 1, b"ab": 2, b"ba": 3, b"aba": 4}
    automaton = bpe.MergeAutomaton(ids, [(0, 1, 2), (1, 0, 3), (2, 0, 4)])

    class Counted:
        def __init__(self, table):
            self.table, self.read = table, []

        def __getitem__(self, i):
            self.read.append(i & 255)
            return self.table[i]

    automaton.table = counted = Counted(automaton.table)
    piece = b"abaabbababaab" * 3
    automaton.path(piece)
    assert bytes(counted.read) == piece


def test_long_pieces_cost_by_their_length():
    ids, merges = {b"a": 0, b"b": 1}, []
    for n in range(2, 60):
        ids[b"a" * n] = len(ids)
        merges.append((ids[b"a" * (n - 1)], 0, ids[b"a" * n]))
    automaton = bpe.MergeAutomaton(ids, merges)
    start = time.perf_counter()
    automaton.path(b"a" * 20_000)
    assert time.perf_counter() - start < 5
