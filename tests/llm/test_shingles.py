"""Near-dedup of the pipeline against the similarity of all pairs."""

import itertools
import random
import uuid

import pytest

pytest.importorskip("valuelink.llm")


def jaccard(a, b):
    a, b = ({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for w in (a.split(), b.split()))
    return len(a & b) / len(a | b)


def edited(rng, text, n):
    w = text.split()
    for i in rng.sample(range(len(w)), n):
        w[i] = f"edit{rng.randrange(10**6)}"
    return " ".join(w)


def test_near_dedup_links_from_a_shingle_similarity_of_0_8(spark):
    import corpus_pipeline

    rng = random.Random(3)
    texts = []
    for size in (60, 150, 400):
        for _ in range(8):
            base = " ".join(f"w{rng.randrange(5000)}" for _ in range(size))
            texts += [base, edited(rng, base, 1), edited(rng, base, size // 50), edited(rng, base, size // 20)]
    passage = " ".join(f"p{i}" for i in range(120))
    texts += [f"{passage} {' '.join(f'q{rng.randrange(10**6)}' for _ in range(60))}" for _ in range(20)]  # alike, but under 0.8
    up = list(range(len(texts)))

    def root(x):
        return x if up[x] == x else root(up[x])

    for i, j in itertools.combinations(range(len(texts)), 2):
        if jaccard(texts[i], texts[j]) >= 0.8:
            p, q = sorted((root(i), root(j)))
            up[q] = p
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {r.doc_id for r in corpus_pipeline.dedup_near(spark, docs, "").collect()} == {root(i) for i in range(len(texts))}


def test_near_classes_of_odd_texts(spark):
    from valuelink.llm import shingles

    rows = [(1, None), (2, ""), (3, " \n"), (4, "a b"), (5, "A  b"), (6, "a b c"), (None, "a b c"), (6, "a b c")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = shingles.near_classes(docs).collect()
    of = lambda i: {r.component for r in got if r.doc_id == i}
    assert len(got) == len(rows) and of(1) == of(2) == of(3) and of(4) == of(5) != of(6) == of(None)
    assert shingles.near_classes(docs.limit(0)).count() == 0


def test_components_across_the_smallest_of_a_band(spark):
    """Nodes that share a band but are like each other and not like its smallest are linked too."""
    from unittest import mock

    from valuelink.llm import shingles

    rng = random.Random(5)
    base = [" ".join(f"w{rng.randrange(5000)}" for _ in range(100)) for _ in range(6)]
    docs = spark.createDataFrame(list(enumerate([*base, *(edited(rng, b, 1) for b in base)])), "doc_id long, text string")
    real = shingles.signed

    def one_band(docs, size):
        from pyspark.sql import functions as F

        return real(docs, size).withColumn("bands", F.array(F.lit(7).cast("long")))

    with mock.patch.object(shingles, "signed", one_band):
        by = {r.doc_id: r.component for r in shingles.near_classes(docs).collect()}
    assert len(set(by.values())) == 6 and all(by[i] == by[i + 6] for i in range(6))


def test_near_dedup_keeps_one_row_of_every_class(spark):
    import corpus_pipeline

    one, two, three = ("one two three four five six", "seven eight nine ten eleven twelve", "thirteen fourteen fifteen sixteen seventeen eighteen")
    rows = [(None, one, "a"), (None, two, "b"), (None, three, "c"), (1, one, "d"), (7, two, "e"), (7, "a text of its own that nobody else has", "f"), (None, None, "g"), (9, "", "h"), (9, "", "h")]
    kept = corpus_pipeline.dedup_near(spark, spark.createDataFrame(rows, "doc_id long, text string, lang string"), "").collect()
    assert sorted(r.lang for r in kept) == ["a", "b", "c", "f", "g"]


def test_no_labels_no_toxic_documents(spark, tmp_path):
    import corpus_pipeline

    spark.createDataFrame([(1, None)], "doc_id long, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.createDataFrame([(1, "clean"), (2, None), (2, None)], "doc_id long, text string")
    assert corpus_pipeline.drop_toxic(spark, docs, str(tmp_path)).count() == 3


def _jobs(spark, run) -> int:
    group = uuid.uuid4().hex
    spark.sparkContext.setJobGroup(group, group)
    try:
        run()
        return len(spark.sparkContext.statusTracker().getJobIdsForGroup(group))
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def test_few_edges_are_joined_without_rounds(spark):
    from valuelink.llm import components

    rng = random.Random(3)
    chain = [(i, i + 1) for i in range(400)]
    edges = chain + [(1000 + i, 1000 + rng.randrange(300)) for i in range(250)] + [(7, 7), (5000, 5000)]
    rng.shuffle(edges)
    df = spark.createDataFrame(edges, "a long, b long").repartition(16)
    found = {few: {r.node: r.component for r in components.connected_components(df, few=few).collect()} for few in (0, 10, 100_000)}
    assert found[0] == found[10] == found[100_000] and set(found[0].values()) >= {0, 1000}
    rounds, one = (_jobs(spark, lambda n=n: components.connected_components(df, few=n).collect()) for n in (0, 100_000))
    assert 2 * one < rounds
    none = spark.createDataFrame([(None, 1), (2, None), (3, 3)], "a long, b long")
    assert components.connected_components(none, few=100).collect() == []


def test_near_classes_take_few_jobs_for_few_links(spark):
    from valuelink.llm import shingles

    words = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join(words[: 60 - i % 4]) + f" end{i}") for i in range(40)] + [(100 + i, f"lone text {i} of its own words {i * i}") for i in range(20)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(8)
    got = []
    n = _jobs(spark, lambda: got.extend(shingles.near_classes(docs).collect()))
    assert len(got) == 60 and len({r.component for r in got}) == 21
    assert n < 110
