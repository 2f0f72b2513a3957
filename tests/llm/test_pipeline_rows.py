"""Every stage of the pipeline with nulls, empty and long texts, repeated rows, clashing columns and no rows."""

import pytest

pytest.importorskip("valuelink.llm")

LINE = "this very line is shared by several documents"
PASSAGE = " ".join(f"passage{i}" for i in range(60))
ROWS = [
    (1, "a b c", "x", "k1", 5, None), (2, None, None, None, None, None), (3, "", "x", "", 0, 1), (None, "a text without an id of its own", "x", "w", 1, 1), (4, "long " * 5000, "y", "w", 2, 1),
    (4, "long " * 5000, "y", "w", 2, 1), (5, f"{LINE}\nown line of five\n{LINE} ", "z", "w", 1, 1), (6, f"  {LINE.upper()}\nother line of six", "z", "w", 1, 1), (7, LINE, "z", "w", 1, 1),
    (8, f"{PASSAGE} the first that has it", "q", "w", 1, 1), (9, f"begins otherwise and then {PASSAGE} and more that nobody else has here", "q", "w", 1, 1), (9, "the same id and quite another text than that", "q", "w", 1, 1),
]
SCHEMA = "doc_id long, text string, lang string, k string, rest int, component int"


@pytest.fixture(scope="module")
def labels(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("labels"))
    spark.createDataFrame([(1, 0), (7, 0), (None, 1), (3, None)], "doc_id long, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def test_stages_over_odd_rows(spark, labels):
    import corpus_pipeline

    docs, kept = spark.createDataFrame(ROWS, SCHEMA), {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, labels)
        assert out.columns == docs.columns, name
        kept[name] = sorted(((r.doc_id, r.text, r.k) for r in out.collect()), key=str)
        docs = spark.createDataFrame(out.collect(), SCHEMA)
    assert len(kept["toxicity"]) == len(ROWS) == len(kept["line_dedup"])
    texts = dict((i, t) for i, t, _ in kept["line_dedup"] if i in (5, 6, 7))
    assert texts == {5: "own line of five", 6: "other line of six", 7: LINE}
    # equal rows, and texts without words, are one class; unlike texts of one id or without an id all stay
    assert len(kept["near_dedup"]) == len(ROWS) - 2 and {i for i, _, _ in kept["near_dedup"]} == {1, 2, None, 4, 5, 6, 7, 8, 9}
    cleaned = {t for i, t, _ in kept["substring_dedup"] if i == 9}
    assert len(kept["substring_dedup"]) == len(kept["near_dedup"]) and "begins otherwise and then and more that nobody else has here" in cleaned
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, labels).collect()
    assert {r.doc_id for r in packed} == {i for i, _, _ in kept["substring_dedup"]}


def test_stages_over_no_rows(spark, labels):
    import corpus_pipeline

    none = spark.createDataFrame([], SCHEMA)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, labels).count() == 0, name


def test_toxicity_against_plain_python(spark):
    """Weights and scores as a plain loop over the same formulas gives them."""
    import math
    import random

    import numpy as np

    from valuelink.llm import toxicity

    rng = random.Random(1)
    rows = [(np.unique(toxicity.features(" ".join(rng.choice("abcdef") for _ in range(6)) + (" bad" if i % 3 == 0 else ""))), int(i % 3 == 0)) for i in range(60)]
    alpha, beta, l1, l2 = 1.0, 1.0, 0.5, 1.0
    z, n = {}, {}

    def weight(i, shrink):
        zi = z.get(i, 0.0)
        return 0.0 if abs(zi) <= shrink else -(zi - math.copysign(shrink, zi)) / ((beta + math.sqrt(n.get(i, 0.0))) / alpha + l2)

    bias, order = 1 << toxicity.BITS, np.random.default_rng(1)
    rows = [(np.append(f, bias), y) for f, y in rows]
    for _ in range(3):
        for r in order.permutation(len(rows)):
            f, y = rows[r]
            w = [weight(i, 0.0 if i == bias else l1) for i in f.tolist()]
            g = 1 / (1 + math.exp(-sum(w))) - y
            for i, wi in zip(f.tolist(), w, strict=True):
                old = n.get(i, 0.0)
                z[i] = z.get(i, 0.0) + g - (math.sqrt(old + g * g) - math.sqrt(old)) / alpha * wi
                n[i] = old + g * g
    got = toxicity.ftrl(rows, 3, alpha, beta, l1, l2)
    want = np.zeros(bias + 1)
    for i in z:
        want[i] = weight(i, 0.0 if i == bias else l1)
    assert np.allclose(got, want, atol=1e-9) and 0 < (got != 0).sum() < len(z)


def test_simhash_against_plain_python():
    import random

    import xxhash

    from valuelink.llm import simhash

    rng = random.Random(5)
    for size in (0, 1, 3, 4, 5, 40, 300):
        text = " ".join(rng.choice(["Alpha", "beta", "GAMMA", "Été", "x"]) for _ in range(size))
        words = text.encode().lower().split()
        grams = [b" ".join(words[i : i + 4]) for i in range(max(1, len(words) - 3))] if words else []
        h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        want = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0
        assert simhash.fingerprint_of(text) == want
