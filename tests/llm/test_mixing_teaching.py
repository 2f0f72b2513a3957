"""The mixing model is a function of the texts alone, learns from every training bit, and counts as brute force does."""

import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest

pytest.importorskip("valuelink.llm")


def rows_of(seed, n=140):
    rng = random.Random(seed)
    phrase = lambda: rng.choice(["alpha beta gamma", "delta epsilon", "Zeta eta", "theta"])
    rows = [(i, " ".join([phrase() for _ in range(rng.randint(1, 120))] + [f"rare{rng.randrange(10**6)}" for _ in range(rng.randint(0, 9))])) for i in range(n)]
    return [*rows, (n, None), (n + 1, ""), (n + 2, " \n"), (None, "alpha unseen"), (3, "alpha beta"), (3, "alpha beta")]


def test_every_counted_bit_teaches(spark):
    from valuelink.llm import mixing
    from valuelink.llm.common import documents

    docs = documents(spark.createDataFrame(rows_of(2), "doc_id long, text string"))
    model, _ = mixing.train(docs)
    bits = [0, 0]
    import pyarrow as pa

    for _, w in mixing.slices(pa.array([r.text for r in docs.collect()])):
        for kind, _, _, bit, _ in mixing.every_bit(model.coder, w):
            bits[kind] += len(bit)
    slots, without = mixing._count(docs, model._coder)
    cells = mixing._histogram(docs, model._coder, without)
    assert bits[0] > 0 < bits[1] and [int(c.sum()) for c in cells] == bits == [int(m.map.sum()) for m in model.mixers]
    assert [len(x) for x in slots] == list(mixing.CONTEXTS) == [2, 4]


def test_scores_do_not_depend_on_partitions(spark):
    from valuelink.llm import mixing

    docs = spark.createDataFrame(rows_of(3), "doc_id long, text string").where("doc_id is not null")
    told = []
    for n in (1, 4, 8):
        dealt = docs.repartition(n, "text")
        model, counts = mixing.train(mixing.documents(dealt.where("coalesce(doc_id, 0) % 7 <> 2")))
        got = mixing.score(dealt, model, counts).collect()
        told.append(sorted((r.doc_id, r.n_tokens, r.n_known, round(r.base_score, 6), round(r.score, 6)) for r in got))
    assert told[0] == told[1] == told[2]


def test_counts_and_base_against_brute_force(spark, tmp_path):
    from valuelink.llm.queries import op10_lm_score

    rows = rows_of(4)
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = op10_lm_score(spark, str(tmp_path)).collect()
    tokens = [[*(t or "").encode().lower().split(), None] for _, t in rows]
    held = [i is not None and zlib.crc32(str(i).encode()) % 7 == 2 for i, _ in rows]
    c = Counter(w for t, h, (i, _) in zip(tokens, held, rows, strict=True) if not h and i is not None for w in t)
    total, distinct = sum(c.values()), len(c)
    want = [(str(i), len(t), sum(c[w] > 0 for w in t), round(sum(math.log10((c[w] + 1) / (total + distinct + 1)) for w in t), 5)) for (i, _), t in zip(rows, tokens, strict=True) if i is not None]
    ours = [(str(r.doc_id), r.n_tokens, r.n_known, round(r.base_score, 5)) for r in got if r.doc_id is not None]
    assert sorted(ours) == sorted(want) and {r.train_tokens for r in got} == {total} and len(got) == len(rows)
    assert {str(r.doc_id) for r in got if r.held_out} == {str(i) for (i, _), h in zip(rows, held, strict=True) if h}
    assert all(r.score < 0 for r in got)


def test_better_than_the_base_on_training_texts(spark, data):
    from valuelink.llm.queries import op10_lm_score

    got = op10_lm_score(spark, data).where("not held_out").selectExpr("sum(score) as s", "sum(base_score) as b").first()
    assert 0 > got.s > got.b


def test_prices_are_a_distribution():
    """The chances of both bits of every context add up to one; so do those of all symbols of a code."""
    from valuelink.llm import mixing

    rng = np.random.default_rng(1)
    m = mixing.Mixer(0, rng.integers(0, 3, mixing.GATES << mixing.FINE[0] * 3 + 1))
    p = 10 ** m.prices().reshape(-1, 2).astype(float)
    assert np.allclose(p.sum(1), 1, atol=1e-5)
