"""Cases in which an operator once gave another result than brute force."""

import itertools
import random
import zlib

import numpy as np
import pytest

pytest.importorskip("valuelink.llm")
from valuelink.llm import common, packing, vectors, warc  # noqa: E402
from valuelink.llm.queries import tokenizer_path  # noqa: E402


def test_special_tokens_in_any_case():
    from tokenizers import Tokenizer

    path = tokenizer_path("word_bpe_49k.json")
    lib, own = Tokenizer.from_file(path), packing.WordEncoder(path)
    for t in ["<|ENDOFTEXT|>", "a <|Startoftext|> b", "<|endoftext|>", "X<|endoftext|>Y The END", "The <|endoftext|> <|EndOfText|>", "<|endoftext", "<|ENDOF", "plain Text"]:
        assert own.encode([t])[0] == np.array(lib.encode(t, add_special_tokens=False).ids, "<u4").tobytes(), t


@pytest.mark.parametrize("dims", [5, 12, 20, 64])
def test_no_link_is_lost(spark, dims):
    rng = np.random.default_rng(dims)
    x = rng.standard_normal((60, dims))
    x = np.concatenate([x, *[x + 0.35 * rng.standard_normal(x.shape) for _ in range(3)], x[:4]]).astype(np.float32)
    rows = [(i, v.tolist(), "w") for i, v in enumerate(x)] + [(None, x[0].tolist(), None), (7, x[9].tolist(), "again"), (7, None, "")]
    got = vectors.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>, id string")).collect()
    assert len(got) == len(rows)
    every = np.concatenate([x, x[:1], x[9:10]]).astype(float)
    u = every / np.linalg.norm(every, axis=1, keepdims=True)
    links = (u @ u.T >= 0.9).sum(1) - 1
    ids = [*range(len(x)), None, 7]
    assert sorted((str(r.vec_id), r.n_links) for r in got) == sorted([*((str(i), int(n)) for i, n in zip(ids, links, strict=True)), ("7", 0)])


def test_local_search_finds_every_exchange():
    """Against all exchanges by brute force: none is left where the search ends above the lower bound."""
    rng = np.random.default_rng(2)
    for _ in range(30):
        lengths, cap = rng.integers(20, 80, 24), 100
        bins = packing.improve(packing.best_fit(lengths, cap), lengths, cap)
        assert sorted(i for b in bins for i in b) == list(range(24)) and all(lengths[b].sum() <= cap for b in bins)
        if len(bins) == -(-int(lengths.sum()) // cap):
            continue
        fill = [int(lengths[b].sum()) for b in bins]
        for a, b in itertools.permutations(range(len(bins)), 2):
            if fill[a] > fill[b]:
                continue
            for give, take in itertools.product([c for k in (1, 2) for c in itertools.combinations(bins[a], k)], [c for k in (0, 1, 2) for c in itertools.combinations(bins[b], k)]):
                if (len(give), len(take)) in ((1, 0), (1, 1), (1, 2)):
                    more = int(lengths[list(give)].sum()) - int(lengths[list(take)].sum())
                    assert not (more > 0 and fill[b] + more <= cap), (give, take)


def test_pieces_against_the_library(spark):
    from tokenizers import Tokenizer

    path = tokenizer_path("word_bpe_49k.json")
    lib, rng = Tokenizer.from_file(path), random.Random(6)
    rows = [(i, " ".join(rng.choice(["The", "quick", "fox,", "été", "日本", "42"]) for _ in range(n))) for i, n in enumerate([0, 1, 30, 2100, 2047, 6000])] + [(9, None)]
    got = {(r.doc_id, r.piece): r for r in packing.pack(spark.createDataFrame(rows, "doc_id long, text string"), path).collect()}
    n = 0
    for i, t in rows:
        ids = [*lib.encode(t or "", add_special_tokens=False).ids, 0]
        for p, at in enumerate(range(0, len(ids), 2048)):
            part, r = ids[at : at + 2048], got[(i, p)]
            n += 1
            assert (r.start, r.length, r.ids_crc32) == (at, len(part), zlib.crc32(np.array(part, "<u4").tobytes()))
    assert n == len(got)


def test_join_with_hot_keys(spark):
    left = spark.createDataFrame([(1 if i % 3 else i, i) for i in range(9000)], "a long, x long")
    right = left.groupBy("a").count().selectExpr("a as b", "a * 2 as y", "count as n")
    got = common.meet(left, right, [("a", "b")], "n", 9000).collect()
    assert len(got) == 9000 and all(r.y == 2 * r.a for r in got)


def test_archives_with_clashing_columns(spark):
    big = "<p>" + "x" * 1500
    rows = [(i, "u", big if i % 2 else "s", "c", 1, 2) for i in range(40)] + [(None, None, None, None, None, None)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, sha string, size int, last int")
    got = warc.read_archives(warc.write_archives(pages)).collect()
    assert len(got) == 41 and sum(r.record_type == "revisit" for r in got) == 19 and not [r for r in got if r.error]
