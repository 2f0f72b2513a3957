"""Near duplicates against all pairs, and keys in prose by their learned shape."""

import itertools
import random


from valuelink.operators import affix, duplicates, links
from valuelink.plans.skew import join_with_hot_keys


def jaccard(a, b):
    a, b = ({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in (a.lower().split(), b.lower().split()))
    return len(a & b) / len(a | b)


def edited(rng, text, n):
    w = text.split()
    for i in rng.sample(range(len(w)), n):
        w[i] = f"edit{rng.randrange(10**6)}"
    return " ".join(w)


def test_clusters_against_all_pairs(spark):
    rng, texts = random.Random(3), []
    for size in (60, 150, 400):
        for _ in range(7):
            base = " ".join(f"w{rng.randrange(5000)}" for _ in range(size))
            texts += [base, base.upper(), edited(rng, base, 1), edited(rng, base, size // 50), edited(rng, base, size // 20)]
    passage = " ".join(f"p{i}" for i in range(120))
    texts += [f"{passage} {' '.join(f'q{rng.randrange(10**6)}' for _ in range(60))}" for _ in range(15)]  # alike, but under 0.8
    up = list(range(len(texts)))

    def root(x):
        return x if up[x] == x else root(up[x])

    for i, j in itertools.combinations(range(len(texts)), 2):
        if jaccard(texts[i], texts[j]) >= 0.8:
            p, q = sorted((root(i), root(j)))
            up[q] = p
    rows = [*enumerate(texts), (1000, None), (1001, ""), (1002, "a b"), (1003, "A  b")]
    got = {r.key: r.cluster for r in duplicates.similar_texts(spark.createDataFrame(rows, "key long, text string"), "key", "text").collect()}
    assert got == {i: root(i) for i in range(len(texts))} | {1000: 1000, 1001: 1001, 1002: 1002, 1003: 1002}
    assert duplicates.similar_texts(spark.createDataFrame([], "key long, text string"), "key", "text").count() == 0


def test_hot_keys_join(spark):
    left = spark.createDataFrame([(1 if i % 3 else i, i) for i in range(9000)], "a long, x long")
    right = left.groupBy("a").count().selectExpr("a as b", "a * 2 as y", "count as n").where("b <> 3")
    got = join_with_hot_keys(left, right, [("a", "b")], "n", 9000).collect()
    assert len(got) == 8999 and all(r.y == 2 * r.a for r in got)


def test_shapes_of_keys(spark):
    df = spark.createDataFrame([("AB-0001", "7", "x.1"), ("AB-0912", "12", "x.b"), (None, "", "x.c3")], "a string, n string, m string")
    assert links.key_pattern(df, "a") == r"(AB\-[0-9]{4,4})" and links.key_pattern(df, "n") is None
    texts = spark.createDataFrame([(1, "see AB-0001, AB-0912 and AB-7777"), (2, None), (3, "AB-00019")], "id long, t string")
    assert sorted(tuple(r) for r in links.mine_text_references(texts, "id", "t", df, "a").collect()) == [(1, "AB-0001"), (1, "AB-0912"), (3, "AB-0001")]


def test_short_passages(spark):
    texts = spark.createDataFrame([(1, "one two three four five six"), (2, "xone two three foury"), (3, None)], "id long, t string")
    passages = spark.createDataFrame([(1, "one two three four"), (2, "two"), (3, "two three"), (4, "e two t"), (5, ""), (6, "three four five six")], "p long, s string")
    got = {tuple(r) for r in links.mine_passages(texts, "id", "t", passages, "p", "s").collect()}
    assert got == {(1, 1), (2, 1), (1, 2), (2, 2), (1, 3), (2, 3), (1, 4), (2, 4), (1, 6)}


def test_affixes_refuted_early_or_late(spark):
    """Whether few values refute a candidate or all must be tried, the answer is that of all values."""
    from valuelink.sources.catalog import Catalog

    rows = [(f"K{i:05d}x", f"{i:05d}") for i in range(4000)]
    cat = Catalog({"t": spark.createDataFrame(rows + [("K9", None), ("odd", None)], "a string, k string")})
    one = lambda rate, kind: affix.discover_affix_inds(cat, ["t.a"], ["t.k"], "both", kind, max_missing_rate=rate).select("affix_len", "affix_text", "matched", "missing").collect()
    assert one(0.0, "constant") == [] == one(0.0, "variable")
    assert [tuple(r) for r in one(0.001, "constant")] == [(2, "K…x", 4000, 2)] and [r.missing for r in one(0.001, "variable")] == [2]
