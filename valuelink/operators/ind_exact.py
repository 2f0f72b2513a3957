"""Strict inclusion dependencies by several strategies with one answer."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from valuelink.functions.attributes import Attribute
from valuelink.plans.signatures import BITS, SignatureStore, bits_of, distinct_values, signature_histogram, value_signatures, words
from valuelink.sources.catalog import Catalog

RESULT = ["dep_table", "dep_col", "ref_table", "ref_col", "dep_distinct", "ref_distinct", "matched", "missing", "coverage", "ref_unique"]


def fold(histogram: DataFrame, names: list[str]) -> DataFrame:
    """(dep, w0.., n_distinct): the attributes that hold every value of dep, as words, and how many values that are."""
    return histogram.select(F.explode(bits_of(names)).alias("dep"), *names, "n_values").groupBy("dep").agg(*[F.bit_and(w).alias(w) for w in names], F.sum("n_values").alias("n_distinct"))


def decode(folded: DataFrame, names: list[str]) -> DataFrame:
    return folded.select("dep", F.explode(bits_of(names)).alias("ref")).where("dep <> ref")


def named(pairs: DataFrame, store: SignatureStore) -> DataFrame:
    """The common result columns for (dep, ref, matched)."""
    p = store.sizes()
    dep = p.select(F.col("id").alias("dep"), F.col("tbl").alias("dep_table"), F.col("col").alias("dep_col"), F.col("n_distinct").alias("dep_distinct"))
    ref = p.select(F.col("id").alias("ref"), F.col("tbl").alias("ref_table"), F.col("col").alias("ref_col"), F.col("n_distinct").alias("ref_distinct"), F.col("is_unique").alias("ref_unique"))
    if "matched" not in pairs.columns:
        pairs = pairs.join(F.broadcast(dep.select("dep", F.col("dep_distinct").alias("matched"))), "dep")
    joined = pairs.join(F.broadcast(dep), "dep").join(F.broadcast(ref), "ref")
    return joined.withColumn("missing", F.col("dep_distinct") - F.col("matched")).withColumn("coverage", F.col("matched") / F.col("ref_distinct")).select(*RESULT)


def allowed(pairs: DataFrame, store: SignatureStore, dep: list[str] | None, ref: list[str] | None) -> DataFrame:
    """Only candidates whose roles are allowed (table.column names; None allows all)."""
    ids = {a.name: a.id for a in store.registry}
    for side, names in (("dep", dep), ("ref", ref)):
        if names is not None:
            pairs = pairs.where(F.col(side).isin([ids[n] for n in names if n in ids]))
    return pairs


def discover_inds(cat: Catalog, strategy: str = "signature", mode: str = "typed", dep: list[str] | None = None, ref: list[str] | None = None, unique_ref_only: bool = False, exclude_self_relation: bool = False, store: SignatureStore | None = None, sets: DataFrame | None = None, **options) -> DataFrame:
    """All satisfied inclusions. Nulls are no values; attributes without a value take no part.

    strategy: "signature" folds the histogram; "pairs" counts pairs in it; "ordered" merges range-partitioned
    sorted values; "waves" refutes on slices of the value space first and reads only what is still alive.
    ``sets`` are the catalog's distinct_values(), which "ordered" begins with, if made before.
    """
    store = store or SignatureStore(cat, mode, histogram=strategy in ("signature", "pairs"), **options)
    if strategy == "signature":
        pairs = decode(fold(store.histogram, store.words), store.words)
    elif strategy == "pairs":
        pairs = store.overlaps().join(store.distincts(), F.col("dep") == F.col("id")).where("matched = n_distinct").select("dep", "ref")
    elif strategy == "ordered":
        rows = ordered_fold(store.cat, store.registry, sets).select("dep", F.col("values_read").alias("n"), bits_of(store.words).alias("refs")).collect()  # a row an attribute
        store.known = {r.dep: r.n for r in rows}
        pairs = store.spark.createDataFrame([(r.dep, x) for r in rows for x in r.refs if x != r.dep], "dep int, ref int")
    elif strategy == "waves":
        pairs, _, store.known = waves(store.cat, store.registry)
    else:
        raise ValueError(f"unknown strategy {strategy}")
    out = named(allowed(pairs, store, dep, ref), store)
    if unique_ref_only:
        out = out.where("ref_unique")
    return out.where("dep_table <> ref_table") if exclude_self_relation else out


def ordered_fold(cat: Catalog, registry: list[Attribute], sets: DataFrame | None = None) -> DataFrame:
    """(dep, w0.., values_read, values_tested, comparisons) by walking sorted values, in parallel over ranges of values.

    Distinct (value, attribute) rows are range-partitioned and sorted, so each task sees the values of its range
    in order and those that are equal in a row: the equal-minimum set. An inclusion holds if it holds on every
    range. An attribute leaves a range's walk once it has no live candidate and is none of another; its later
    values are not tested. Comparisons are counted as they are made by a heap of the attributes then live: a push and a
    pop of each tested value by the depth of the heap, and one to tell whether it equals the minimum.
    """
    names = words(registry)
    order = ["family", "number", "string"]
    rows = distinct_values(cat, registry) if sets is None else sets
    rows = rows.repartitionByRange(*order).sortWithinPartitions(*order, "attr").select(*order, "attr")
    schema = "dep int, " + ", ".join(f"{w} long" for w in names) + ", values_read long, values_tested long, comparisons double"
    size = max(a.id for a in registry) + 1
    family = {f: sum(1 << a.id for a in registry if a.family == f) for f in {a.family for a in registry}}
    start = [family[next(a.family for a in registry if a.id == i)] if any(a.id == i for a in registry) else 0 for i in range(size)]

    def walk(batches):
        bit = np.zeros((size, len(names)), np.int64)
        bit[np.arange(size), np.arange(size) // BITS] = 1 << (np.arange(size) % BITS)
        part = (1 << BITS) - 1
        live = np.array([[m >> BITS * k & part for k in range(len(names))] for m in start], np.int64)
        read, tested, made = np.zeros(size, np.int64), np.zeros(size, np.int64), np.zeros(size)
        alive, met = np.ones(size, bool), np.zeros(size, bool)
        held, last = np.zeros(0, np.int64), None

        def settle(attr: np.ndarray, first: np.ndarray) -> None:
            """Runs of equal values, told by their first rows, narrow the candidates of all attributes in them."""
            if not len(attr):
                return
            masks = np.repeat(np.bitwise_or.reduceat(bit[attr], first), np.diff(first, append=len(attr)), axis=0)
            by = np.argsort(attr, kind="stable")
            own, at = np.unique(attr[by], return_index=True)
            live[own] &= np.bitwise_and.reduceat(masks[by], at)
            met[own] = True
            n = np.bincount(attr, minlength=size)
            tested[:] += n
            made[:] += n * (2 * math.log2(max(2, int(alive.sum()))) + 1)
            others = live & ~bit
            wanted = np.bitwise_or.reduce(np.where(met[:, None] | alive[:, None], others, 0))
            alive[:] &= (others != 0).any(1) | (bit & wanted != 0).any(1)

        def steps():
            """Few rows at first, so that what is refuted early leaves early."""
            size = 64
            for b in batches:
                at = 0
                while at < b.num_rows:
                    yield b.slice(at, size)
                    at, size = at + size, min(2 * size, 8192)

        for b in steps():
            attr = b.column(3).to_numpy().astype(np.int64)
            read += np.bincount(attr, minlength=size)
            keys = [b.column(0), b.column(1).is_null(), pc.fill_null(b.column(1), 0), pc.fill_null(b.column(2), "")]
            new = np.ones(len(attr), bool)
            for k in keys:
                differs = pc.not_equal(k[1:], k[:-1]).to_numpy(zero_copy_only=False)
                new[1:] = differs if k is keys[0] else new[1:] | differs
            head = tuple(k[0].as_py() for k in keys)
            new[0] = head != last
            last = tuple(k[-1].as_py() for k in keys)
            # the run that is open at the end of a batch waits for the next; values of attributes that left are not tested
            group = np.cumsum(new)
            if not new[0]:
                group, attr = np.concatenate([np.zeros(len(held), np.int64), group]), np.concatenate([held, attr])
            else:
                settle(held, np.zeros(1, np.int64))
            stay = alive[attr]
            open_ = group == group[-1]
            held = attr[open_ & stay]
            done = stay & ~open_
            own = group[done]
            settle(attr[done], np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]])) if len(own) else own)
        settle(held, np.zeros(1, np.int64))
        at = np.flatnonzero(read)
        if len(at):
            columns = [at.astype(np.int32), *live[at].T, read[at], tested[at], made[at]]
            yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in columns], names=["dep", *names, "values_read", "values_tested", "comparisons"])

    parts = rows.mapInArrow(walk, schema)
    return parts.groupBy("dep").agg(*[F.bit_and(w).alias(w) for w in names], *[F.sum(c).alias(c) for c in ("values_read", "values_tested", "comparisons")])


def waves(cat: Catalog, registry: list[Attribute], slices: tuple[int, ...] = (4, 256), stored: DataFrame | None = None) -> tuple[DataFrame, list[tuple[int, int, int]], dict[int, int]]:
    """Pairs (dep, ref); (slices read, live candidates, live attributes) after each wave; distinct values read by attribute.

    The value space is cut into as many slices by hash as the last number says; a wave reads the slices up to its
    number. An attribute that is in no live candidate, in either role, is not read again; without any the
    walk ends. ``stored`` is read_value_sets() of that many slices: then only a wave's slices are read. The
    driver gets one mask an attribute and wave.
    """
    spark, total = next(iter(cat.tables.values())).sparkSession, slices[-1]
    of = {f: sum(1 << a.id for a in registry if a.family == f) for f in {a.family for a in registry}}
    refs = {a.id: of[a.family] & ~(1 << a.id) for a in registry}
    seen, trace, start, left = {}, [], 0, list(registry)
    for stop in slices:
        own = words(left)
        if stored is None:
            sig = value_signatures(cat, left, f"pmod(xxhash64(family, number, string), {total}) between {start} and {stop - 1}")
        else:
            sig = stored.where(F.col("slice").between(start, stop - 1))
        for r in fold(signature_histogram(sig, left), own).collect():
            if r.dep in refs:
                refs[r.dep] &= sum(r[w] << BITS * i for i, w in enumerate(own))
                seen[r.dep] = seen.get(r.dep, 0) + r.n_distinct
        if stop == total:
            refs = {d: m if d in seen else 0 for d, m in refs.items()}
        wanted = 0
        for m in refs.values():
            wanted |= m
        left = [a for a in left if refs[a.id] or wanted >> a.id & 1]
        trace.append((stop, sum(m.bit_count() for m in refs.values()), len(left)))
        start = stop
        if not left:
            break
    pairs = [(d, i) for d, m in refs.items() if d in seen for i in range(m.bit_length()) if m >> i & 1]
    return spark.createDataFrame(pairs, "dep int, ref int"), trace, seen


def first_counter_example(cat: Catalog, dep: str, ref: str) -> DataFrame:
    """(satisfied, counter_example) for one candidate: the smallest dependent value that is not referenced."""
    missing = column_values(cat, dep).join(column_values(cat, ref), "v", "left_anti")
    return missing.agg(F.min("v").cast("string").alias("counter_example")).select(F.col("counter_example").isNull().alias("satisfied"), "counter_example")


def column_values(cat: Catalog, name: str) -> DataFrame:
    table, column = name.split(".")
    return cat.tables[table].select(F.col(column).alias("v")).where("v is not null").distinct()


def test_candidate(cat: Catalog, dep: str, ref: str) -> DataFrame:
    """(satisfied, counter_example, comparisons) by the walk of two sorted cursors, in parallel over ranges of values.

    Every range is walked until its first counter-example; the smallest of them is the candidate's. No range is held
    whole: rows stream by in order, a dependent value before the referenced one that equals it.
    """
    sides = [column_values(cat, n).select("v", F.col("v").cast("string").alias("k"), F.lit(side).alias("side")) for side, n in enumerate((dep, ref))]
    kind = sides[0].schema["v"].dataType.simpleString()
    rows = sides[0].union(sides[1]).repartitionByRange("v").sortWithinPartitions("v", "side")

    def walk(batches):
        open_, bad, n, done = None, None, 0, False  # a dependent value that still waits for its referenced one
        for b in batches:
            if done or not b.num_rows:
                continue
            k, side = b.column(1), b.column(2).to_numpy()
            same = np.concatenate([pc.equal(k[1:], k[:-1]).to_numpy(zero_copy_only=False), [False]])
            if open_ is not None and open_[1] != k[0].as_py():
                bad, done = open_[0], True
                continue
            open_ = None
            miss = np.flatnonzero((side == 0) & ~same)
            if len(miss) and miss[-1] == len(side) - 1:
                open_ = b.column(0)[-1:], k[-1].as_py()
                miss = miss[:-1]
            stop = int(miss[0]) + 1 if len(miss) else len(side)
            n += stop - int(same[:stop].sum())
            if len(miss):
                bad, done, open_ = b.column(0)[stop - 1 : stop], True, None
        if open_ is not None and not done:
            bad = open_[0]
        values = pa.nulls(1, pa.null()) if bad is None else bad
        yield pa.RecordBatch.from_arrays([values, pa.array([n])], names=["bad", "n"])

    walked = rows.mapInArrow(_typed(walk, kind, cat), f"bad {kind}, n long")
    return walked.agg(F.min("bad").cast("string").alias("counter_example"), F.sum("n").alias("comparisons")).select(F.col("counter_example").isNull().alias("satisfied"), "counter_example", "comparisons")


def _typed(walk, kind: str, cat: Catalog):
    """Gives the walk's first column the type that the frame declares, where it holds only a null."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    schema = to_arrow_schema(StructType.fromDDL(f"bad {kind}, n long"))

    def run(batches):
        for b in walk(batches):
            yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(b.columns, schema, strict=True)], schema=schema)

    return run


def equivalence_classes(inds: DataFrame) -> DataFrame:
    """(attribute, class, size): attributes with equal value sets, named by the smallest of them. Equality is
    transitive and every pair of it is an inclusion, so the smallest equal name is the class."""
    eq = equivalent_attributes(inds)
    both = eq.union(eq.select("b", "a")).toDF("attribute", "other")
    each = both.groupBy("attribute").agg(F.min("other").alias("low"), (F.count("*") + 1).alias("size"))
    return each.select("attribute", F.least("attribute", "low").alias("class"), "size")


def equivalent_attributes(inds: DataFrame) -> DataFrame:
    """(a, b): pairs of attributes with equal value sets, a before b by name."""
    x = inds.select(F.concat_ws(".", "dep_table", "dep_col").alias("a"), F.concat_ws(".", "ref_table", "ref_col").alias("b"))
    y = x.select(F.col("b").alias("a"), F.col("a").alias("b"))
    return x.intersect(y).where("a < b")


def reduce_inds(inds: DataFrame) -> DataFrame:
    """Without inclusions that follow from two others through an attribute that is equal to neither end."""
    x = inds.select(F.concat_ws(".", "dep_table", "dep_col").alias("a"), F.concat_ws(".", "ref_table", "ref_col").alias("b"))
    back = x.select(F.col("b").alias("p"), F.col("a").alias("q"))
    proper = x.join(back, (x["a"] == back["p"]) & (x["b"] == back["q"]), "left_anti")
    left = proper.select(F.col("a").alias("l_a"), F.col("b").alias("mid"))
    implied = left.join(proper.select(F.col("a").alias("mid"), F.col("b").alias("r_b")), "mid").select("l_a", "r_b").distinct()
    return x.join(implied, (x["a"] == implied["l_a"]) & (x["b"] == implied["r_b"]), "left_anti").select("a", "b")


def update_signatures(old: DataFrame, batch: DataFrame) -> DataFrame:
    """Signatures after further rows: merged by value."""
    names = [c for c in old.columns if c.startswith("w")]
    return old.unionByName(batch).groupBy("family", "number", "string").agg(*[F.bit_or(w).alias(w) for w in names])
