"""Worked examples, edges and the equality of strategies."""

import pytest
from pyspark.sql import functions as F

from valuelink.functions.attributes import attribute_registry
from valuelink.operators import affix, baselines, hints, ind_exact, links, partial, relations
from valuelink.plans.signatures import SignatureStore
from valuelink.sources.catalog import Catalog, load_catalog


def frame(spark, values, column="v", kind="long"):
    return spark.createDataFrame([(v,) for v in values], f"{column} {kind}")


def catalog(spark, kind="long", **tables):
    return Catalog({t: frame(spark, vs, kind=kind) for t, vs in tables.items()}, dict.fromkeys(tables, "s"))


def pairs(df):
    return {(r.dep_table, r.ref_table) for r in df.collect()}


STRATEGIES = ["signature", "pairs", "ordered", "waves"]


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_sweep_example(spark, strategy):
    cat = catalog(spark, d1=[1, 2, 3], d2=[2, 4], r1=[1, 2, 3, 4], r2=[2, 4])
    got = ind_exact.discover_inds(cat, strategy, dep=["d1.v", "d2.v"], ref=["r1.v", "r2.v"])
    assert pairs(got) == {("d1", "r1"), ("d2", "r1"), ("d2", "r2")}


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_refuted_by_the_last_value_and_nulls_and_empty(spark, strategy):
    cat = catalog(spark, d=[1, 2, 9], r=[1, 2, 3], n=[1, None], e=[None, None], one=[1])
    assert pairs(ind_exact.discover_inds(cat, strategy)) == {("n", "d"), ("n", "r"), ("n", "one"), ("one", "n"), ("one", "d"), ("one", "r")}


def test_counter_example_and_walk(spark):
    cat = catalog(spark, d=[1, 2, 9], r=[1, 2, 3])
    assert ind_exact.first_counter_example(cat, "d.v", "r.v").first() == (False, "9")
    row = ind_exact.test_candidate(cat, "d.v", "r.v").first()
    assert (row.satisfied, row.counter_example) == (False, "9") and row.comparisons <= 6
    assert ind_exact.test_candidate(cat, "r.v", "r.v").first().satisfied


@pytest.mark.parametrize("method", ["join", "except", "anti", "cursor", "inverted"])
def test_baselines_agree(spark, method):
    cat = catalog(spark, d1=[1, 2, 3], d2=[2, 4], r1=[1, 2, 3, 4], r2=[2, 4])
    got = {(r.dep, r.ref) for r in baselines.baseline_inds(cat, method).collect()}
    assert got == {("d1.v", "r1.v"), ("d2.v", "r1.v"), ("d2.v", "r2.v"), ("r2.v", "d2.v"), ("r2.v", "r1.v")}


def test_more_attributes_than_a_word_has_bits(spark, data):
    wide = baselines.replicated(load_catalog(spark, data, tables=["nation"]), 30)
    got = {s: {tuple(r) for r in ind_exact.discover_inds(wide, s).select("dep_col", "ref_col").collect()} for s in ("signature", "ordered")}
    assert got["signature"] == got["ordered"] and len(got["signature"]) == 30 * 29 * 3 + 30 * 30


def test_known_counts(spark, data):
    inds = ind_exact.discover_inds(load_catalog(spark, data))
    assert tuple(hints.ind_counts(inds).first()) == (307, 188, 170)
    row = hints.fk_accuracy(inds, hints.gold_keys(spark)).first()
    assert (row.found, row.recall) == (8, 1.0)


def test_tolerance_is_monotone_and_exact_at_the_limit(spark):
    cat = catalog(spark, d=list(range(100)), r=list(range(2, 200)))
    got = [partial.discover_partial_inds(cat, max_missing=k).where("dep_table = 'd'").count() for k in (1, 2, 3)]
    assert got == [0, 1, 1]
    got = [partial.discover_partial_inds(cat, max_missing_rate=k).where("dep_table = 'd'").count() for k in (0.01, 0.02, 0.03)]
    assert got == [0, 1, 1]
    assert partial.discover_partial_inds(cat).count() == ind_exact.discover_inds(cat).count() == 0


def test_pruning_edges(spark):
    cat = catalog(spark, d=[0], r100=list(range(100)), r101=list(range(101)), one=[0])
    kept = hints.prune_inds(ind_exact.discover_inds(cat, dep=["d.v"]))
    assert {r.ref_table for r in kept.collect()} == {"r100"}
    assert hints.flag_constant_dependents(kept).first().constant_dependent


@pytest.mark.parametrize(("bad", "soft"), [(1, True), (2, True), (3, False)])
def test_softened_accession(spark, bad, soft):
    rows = [f"{i:05d}" if i < bad else f"A{i:04d}" for i in range(10_000)]
    cat = catalog(spark, kind="string", t=rows)
    assert not relations.accession_candidates(cat).first().is_candidate
    assert relations.accession_candidates(cat, pass_fraction=0.9998).first().is_candidate is soft


@pytest.mark.parametrize(("values", "ok"), [(["a" * 8, "b" * 10], True), (["a" * 7, "b" * 10], False), (["abc", "abd"], False), (["abcd", "abce"], True), (["abcd", "abcd"], False)])
def test_accession_edges(spark, values, ok):
    assert relations.accession_candidates(catalog(spark, kind="string", t=values)).first().is_candidate is ok


def test_primary_ties(spark):
    cat = catalog(spark, kind="string", a=["key-1", "key-2"], b=["key-1", "key-2"], c=["key-1"])
    acc, inds = relations.accession_candidates(cat), ind_exact.discover_inds(cat)
    top = relations.primary_relation(acc, inds)
    assert {r.tbl for r in top.where("is_primary").collect()} == {"a", "b"}
    assert [tuple(r) for r in relations.primary_ties(top, acc, inds).collect()] == [("a.v", "b.v")]


def test_affix_examples(spark):
    cat = catalog(spark, kind="string", d=["abcd", "abce"], r=["ab", "abc", "abd"])
    best = affix.discover_affix_inds(cat, ["d.v"], ["r.v"], "suffix").first()
    assert (best.affix_len, best.missing) == (1, 0)
    assert {r.affix_len for r in affix.discover_affix_inds(cat, ["d.v"], ["r.v"], "suffix", report_all=True).collect()} == {1, 2}
    flip = catalog(spark, kind="string", d=["dcba", "ecba"], r=["ba", "cba", "dba"])
    assert affix.discover_affix_inds(flip, ["d.v"], ["r.v"], "prefix").first().affix_len == 1
    var = catalog(spark, kind="string", d=["ab1", "abc22"], r=["ab", "abc"])
    assert affix.discover_affix_inds(var, ["d.v"], ["r.v"], "suffix").count() == 0
    assert affix.discover_affix_inds(var, ["d.v"], ["r.v"], "suffix", "variable").first().matched == 2
    walk = affix.prefix_chain_walk(cat.tables["d"], cat.tables["r"]).collect()
    assert {tuple(r) for r in walk} == {("abcd", "ab", 2), ("abcd", "abc", 1), ("abce", "ab", 2), ("abce", "abc", 1)}


def test_conditional(spark):
    p = spark.createDataFrame([("c", "1"), ("c", "2"), ("s", "9"), (None, "1"), ("c", None)], "code string, key string")
    r = spark.createDataFrame([("cust", "1"), ("cust", "2"), ("supp", "9")], "ref string, key string")
    assert {(x.code, x.ref) for x in partial.discover_conditional_inds(p, r).collect()} == {("c", "cust"), ("s", "supp")}


def test_clusters_and_conflicts(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(30)] + [(50, 51)], "left_key long, right_key long")
    got = {r.key: r.cluster for r in links.duplicate_clusters(e).collect()}
    assert {got[i] for i in range(31)} == {0} and got[51] == 50
    a = spark.createDataFrame([(1, 2.0, "x")], "k long, b double, n string")
    c = links.conflicts(spark.createDataFrame([(1, 1)], "left_key long, right_key long"), a, a.withColumn("b", F.lit(3.0)), "k", ["b", "n"]).collect()
    assert [r.col for r in c] == ["b"]


def test_numeric_and_text_modes(spark):
    cat = Catalog({"a": frame(spark, [1.0, 2.0], kind="double"), "b": frame(spark, [1, 2, 3]), "c": frame(spark, ["1", "2"], kind="string")})
    assert pairs(ind_exact.discover_inds(cat)) == set()
    assert pairs(ind_exact.discover_inds(cat, mode="numeric")) == {("a", "b")}
    assert pairs(ind_exact.discover_inds(cat, store=SignatureStore(cat, "text"))) == {("c", "b")}
    assert ("c", "b") in pairs(ind_exact.discover_inds(cat, store=SignatureStore(cat, "numeric", numeric_strings=["c.v"])))


@pytest.mark.parametrize("method", ["join", "except", "anti", "cursor"])
def test_baselines_move_each_value_once(spark, data, method):
    """Values are dealt to tasks by value; the rows that move do not grow with the candidates."""
    cat = load_catalog(spark, data, tables=["nation", "customer", "supplier"])
    wide = baselines.replicated(cat, 3)
    sets = baselines.value_sets(wide, attribute_registry(wide))
    got = baselines.baseline_inds(wide, method, sets=sets)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" not in plan and plan.count("hashpartitioning(number") == 1
    want = {(f"{r.dep_table}.{r.dep_col}", f"{r.ref_table}.{r.ref_col}") for r in ind_exact.discover_inds(wide).collect()}
    assert {tuple(r) for r in got.collect()} == want
