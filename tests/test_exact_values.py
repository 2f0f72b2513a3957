"""Strategies and numbers against plain Python, where rounding or lost digits would show."""

import heapq
import math

import pytest
from pyspark.sql import functions as F

from valuelink.functions.attributes import attribute_registry
from valuelink.operators import ind_exact
from valuelink.sources.catalog import Catalog, load_catalog
from valuelink.sources.store import read_value_sets, write_value_sets


def catalog(spark, **tables):
    return Catalog({t: spark.createDataFrame(rows, schema) for t, (rows, schema) in tables.items()}, dict.fromkeys(tables, "s"))


def found(inds):
    return {(f"{r.dep_table}.{r.dep_col}", f"{r.ref_table}.{r.ref_col}") for r in inds.collect()}


@pytest.mark.parametrize("strategy", ["signature", "pairs", "ordered", "waves"])
def test_longs_above_2_53(spark, strategy):
    big = 1 << 60
    cat = catalog(spark, a=([(big + 2 * i, "x") for i in range(50)], "k long, s string"), b=([(big + 2 * i + 1, "x") for i in range(50)], "k long, s string"), c=([(big + i, None) for i in range(100)] + [(None, "x")], "k long, s string"))
    assert found(ind_exact.discover_inds(cat, strategy)) == {("a.k", "c.k"), ("b.k", "c.k")} | {(f"{x}.s", f"{y}.s") for x in "abc" for y in "abc" if x != y}


@pytest.mark.parametrize("strategy", ["signature", "ordered", "waves"])
def test_numbers_are_not_rounded(spark, strategy):
    cat = catalog(
        spark, ints=([(i,) for i in range(3)], "k int"), tiny=([(1e-12,), (2e-12,), (0.0,)], "k double"), huge=([(1e300,), (float("nan"),), (float("inf"),), (-0.0,)], "k double"),
        whole=([(1.0,), (2.0,), (-0.0,)], "k double"), longs=([((1 << 53) + 1,)], "k long"), near=([(float(1 << 53),)], "k double"), also=([(float(1 << 53),), (1e300,), (0.5,)], "k double"),
    )
    got = found(ind_exact.discover_inds(cat, strategy, mode="numeric"))
    assert got == {("whole.k", "ints.k"), ("ints.k", "whole.k"), ("near.k", "also.k")}


def test_decimals_and_texts_meet_equal_doubles(spark):
    cat = catalog(spark, d=([(0.1,), (100.0,), (2.5,)], "k double"), t=([("0.1",), ("1e2",), (" 2.50",), ("no number",)], "k string"), x=([("0.10000000000000000001",), ("100",)], "k string"))
    cat.tables["c"] = spark.sql("select cast(v as decimal(20,4)) as k from values ('0.1'), ('100'), ('2.5') t(v)")
    got = found(ind_exact.discover_inds(cat, mode="numeric", numeric_strings=["t.k", "x.k"]))
    assert {("d.k", "t.k"), ("t.k", "d.k"), ("d.k", "c.k"), ("c.k", "d.k")} <= got and not [p for p in got if "x.k" in p]


def heap_sweep(sets):
    """The synchronized sweep over sorted lists with a heap, in plain Python: (pairs, values read by attribute)."""
    lists = {a: sorted(v) for a, v in sets.items() if v}
    live = {a: set(lists) - {a} for a in lists}
    heap = [(v[0], a, 0) for a, v in lists.items()]
    heapq.heapify(heap)
    read = dict.fromkeys(lists, 0)
    while heap:
        low, group = heap[0][0], []
        while heap and heap[0][0] == low:
            group.append(heapq.heappop(heap))
        held = {a for _, a, _ in group}
        for _, a, i in group:
            read[a] += 1
            live[a] &= held
            wanted = live[a] or any(a in live[b] for b in lists)
            if i + 1 < len(lists[a]) and wanted:
                heapq.heappush(heap, (lists[a][i + 1], a, i + 1))
    return {(a, b) for a in lists for b in live[a]}, read


def test_against_a_heap(spark, data):
    """Pairs as a heap gives them, and never more values tested than it reads in one range."""
    cat = load_catalog(spark, data, source="trade")
    ints = [a for a in attribute_registry(cat) if a.family == "int"]
    cat_int = attribute_registry(cat, columns=[a.name for a in ints])
    sets = {a.name: {r[0] for r in cat.tables[a.table].select(a.column).distinct().collect() if r[0] is not None} for a in ints}
    pairs, read = heap_sweep(sets)
    name = {a.id: a.name for a in cat_int}
    folded = ind_exact.ordered_fold(cat, cat_int).collect()
    assert {(name[r.dep], name[i]) for r in folded for i in name if r.w0 >> i & 1 and i != r.dep} == pairs
    assert {name[r.dep]: r.values_read for r in folded} == {a: len(v) for a, v in sets.items()}
    for r in folded:
        assert 0 < r.values_tested <= r.values_read and r.comparisons <= r.values_tested * (2 * math.log2(len(sets)) + 1) + 1e-6
    assert sum(r.values_read for r in folded) >= sum(read.values())


def test_attributes_without_candidates_leave(spark):
    cat = catalog(spark, a=([(2 * i,) for i in range(20_000)], "k long"), b=([(2 * i + 1,) for i in range(20_000)], "k long"))
    folded = ind_exact.ordered_fold(cat, attribute_registry(cat)).collect()
    assert [r.values_read for r in folded] == [20_000] * 2 and all(r.values_tested < 2_000 for r in folded)


def test_waves_from_the_store_and_their_trace(spark, data, tmp_path):
    cat = load_catalog(spark, data, source="trade")
    reg = attribute_registry(cat)
    write_value_sets(cat, reg, str(tmp_path / "v"), 16)
    stored = read_value_sets(spark, str(tmp_path / "v"))
    pairs, trace, seen = ind_exact.waves(cat, reg, (2, 6, 16), stored)
    name = {a.id: a.name for a in reg}
    assert {(name[r.dep], name[r.ref]) for r in pairs.collect()} == found(ind_exact.discover_inds(cat))
    # the candidates that live after a wave, by brute force over the values of its slices
    rows = stored.collect()
    for (stop, candidates, attributes), before in zip(trace, [[], trace[:1], trace[:2]], strict=True):
        read = [r for r in rows if r.slice < stop]
        held = {i: {(r.family, r.number, r.string) for r in read if r.w0 >> i & 1} for i in name}
        families = {a.id: a.family for a in reg}
        live = {(a, b) for a in name for b in name if a != b and families[a] == families[b] and held[a] <= held[b]}
        assert candidates == len(live) and attributes == len({x for p in live for x in p})


def test_cursor_over_ranges(spark):
    rows = [(float(i),) for i in range(3000)]
    cat = catalog(spark, a=(rows, "k double"), b=(rows[:1700] + rows[1701:] + [(5000.0,)], "k double"), e=([], "k double"), n=([(float("nan"),), (-0.0,), (None,)], "k double"), m=([(float("nan"),), (0.0,)], "k double"))
    one = lambda d, r: ind_exact.test_candidate(cat, d, r).first()
    assert (one("a.k", "b.k").satisfied, one("a.k", "b.k").counter_example) == (False, "1700.0")
    assert one("a.k", "a.k").comparisons == 3000 and one("e.k", "a.k").satisfied and not one("a.k", "e.k").satisfied and one("n.k", "m.k").satisfied


def test_equivalence_classes(spark):
    v = ([(1,), (2,)], "k int")
    cat = catalog(spark, a=v, b=v, c=v, d=([(1,)], "k int"))
    got = {r["attribute"]: (r["class"], r["size"]) for r in ind_exact.equivalence_classes(ind_exact.discover_inds(cat)).collect()}
    assert got == {x: ("a.k", 3) for x in ("a.k", "b.k", "c.k")}


def test_profile_and_empty_attributes(spark):
    from valuelink.plans.signatures import SignatureStore, drop_empty

    cat = catalog(spark, a=([("x", None, 3), ("yyy", None, 1), (None, None, 3)], "s string, e string, n int"))
    p = {r["col"]: r for r in SignatureStore(cat).profile().collect()}
    assert (p["s"].min_value, p["s"].max_value, p["s"].min_len, p["s"].max_len, p["s"].n_nonnull) == ("x", "yyy", 1, 3, 2)
    assert p["e"].n_distinct == 0 and [r["col"] for r in drop_empty(SignatureStore(cat).profile()).orderBy("col").collect()] == ["n", "s"]
    assert SignatureStore(cat).profile(exact=False).where("col = 'n'").first().n_approx == 2
