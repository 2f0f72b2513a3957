"""Previous ways to find inclusions, one candidate at a time, to compare with; and cost measures.

All give the (dep, ref) pairs that the shared pass gives. The rows of one value are dealt to one task, so a candidate's two
sets lie in parts side by side, and every candidate reads both of its sets anew, part by part: the values that are read
grow with the square of the attributes. That is what these methods are here to show; values move once, and what each
candidate leaves is one count a task.
"""

from __future__ import annotations

import math
import time
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from valuelink.functions.attributes import WHOLE, Attribute, attribute_registry
from valuelink.operators import ind_exact, partial
from valuelink.plans.signatures import SignatureStore, distinct_values, materialize, value_long
from valuelink.sources.catalog import Catalog, load_catalog

METHODS = ("join", "except", "anti", "cursor", "inverted")
#: Values that a task holds, about.
TASK_VALUES = 500_000


def candidates(registry: list[Attribute]) -> list[tuple[int, int]]:
    return [(a.id, b.id) for a in registry for b in registry if a.id != b.id and a.family == b.family]


def value_sets(cat: Catalog, registry: list[Attribute]) -> DataFrame:
    """distinct_values() on disk."""
    return materialize(distinct_values(cat, registry))


def baseline_inds(cat: Catalog, method: str, columns: list[str] | None = None, sets: DataFrame | None = None, parts: DataFrame | None = None) -> DataFrame:
    """(dep, ref) by one of METHODS: the candidate's sets joined and counted, subtracted, anti-joined, or walked by two
    cursors; or lists of attributes by value, whose pairs are counted. ``sets`` are the catalog's value_sets() and ``parts``
    these dealt(), if made before."""
    if method not in METHODS:
        raise ValueError(f"unknown baseline {method}")
    reg = attribute_registry(cat, columns=columns)
    spark = next(iter(cat.tables.values())).sparkSession
    if parts is None:
        parts = dealt(value_sets(cat, reg) if sets is None else sets, reg)
    pairs = _missing(parts, reg, method).groupBy("d", "r").agg(F.sum("missing").alias("missing")).where("missing = 0")
    names = F.broadcast(spark.createDataFrame([(a.id, a.name) for a in reg], "id int, name string"))
    return pairs.join(names.toDF("d", "dep"), "d").join(names.toDF("r", "ref"), "r").select("dep", "ref")


def dealt(sets: DataFrame, registry: list[Attribute]) -> DataFrame:
    """(attr, held): values dealt to tasks by value; a row for each attribute in a task, with its longs there in order.

    Values that are no longs are numbered within their task, the same text alike for all attributes.
    """
    whole, mixed = {a.id for a in registry if a.family in WHOLE}, any(a.family == "number" for a in registry)
    parts = max(sets.sparkSession.sparkContext.defaultParallelism, sets.count() // TASK_VALUES)

    def pack(batches):
        batches = list(batches)
        if not batches:
            return
        rows = pa.Table.from_batches(batches)
        attr = rows.column(0).to_numpy()
        order = np.argsort(attr, kind="stable")
        held, first = np.unique(attr[order], return_index=True)
        number = pc.fill_null(rows.column(1), 0).to_numpy()
        texts = pc.coalesce(rows.column(2), rows.column(1).cast(pa.string())) if mixed else rows.column(2)
        text = pc.fill_null(texts.combine_chunks().dictionary_encode().indices, -1).to_numpy().astype(np.int64)
        packed = [np.sort((number if x in whole else text)[at]).tobytes() for x, at in zip(held.tolist(), np.split(order, first[1:]), strict=True)]
        yield pa.RecordBatch.from_arrays([pa.array(held, pa.int32()), pa.array(packed, pa.binary())], names=["attr", "held"])

    return sets.select("attr", "number", "string").repartition(parts, "number", "string").mapInArrow(pack, "attr int, held binary")


def _counting(method: str) -> Callable[[np.ndarray, np.ndarray], int]:
    """Dependent values that the referenced ones lack; both are distinct and in order. Workers get these by value."""

    def join(a, b):
        return pc.index_in(pa.array(a), value_set=pa.array(b)).null_count

    def subtract(a, b):
        return len(np.setdiff1d(a, b, assume_unique=True))

    def anti_join(a, b):
        return pc.sum(pc.invert(pc.is_in(pa.array(a), value_set=pa.array(b)))).as_py()

    def walk(a, b):  # two runs are merged, dependent values before equal ones: one that no equal one follows is missing
        both = np.concatenate([a, b])
        order = np.argsort(both, kind="stable")
        both = both[order]
        alone = np.ones(len(both), bool)
        alone[:-1] = both[1:] != both[:-1]
        return int(np.count_nonzero(alone & (order < len(a))))

    return {"join": join, "except": subtract, "anti": anti_join, "cursor": walk}[method]


def _missing(parts: DataFrame, registry: list[Attribute], method: str) -> DataFrame:
    """(d, r, missing): for each part of the values and each candidate with dependent values there, how many of these are missing."""
    count, cands = None if method == "inverted" else _counting(method), candidates(registry)
    families = [[a.id for a in registry if a.family == f] for f in dict.fromkeys(a.family for a in registry)]

    def listed(value):
        """Each value's list of attributes; the pairs of all lists, counted."""
        for own in families:
            ids = np.array([x for x in own if x in value], np.int64)
            if not len(ids):
                continue
            values = np.concatenate([value[x] for x in ids.tolist()])
            order = np.argsort(values, kind="stable")
            run = np.cumsum(np.concatenate([[0], values[order][1:] != values[order][:-1]]))
            of = np.repeat(np.arange(len(ids)), [len(value[x]) for x in ids.tolist()])[order]
            met, at, far = np.diag(np.bincount(of, minlength=len(ids))), np.arange(len(run) - 1), 1
            while len(at):  # entries of a list that are so far apart
                at = at[run[at] == run[at + far]]
                met += np.bincount(of[at] * len(ids) + of[at + far], minlength=len(ids) ** 2).reshape(met.shape)
                far += 1
                at = at[at + far < len(run)]
            met = np.maximum(met, met.T)  # a list is in the order of its attributes
            place = {x: i for i, x in enumerate(ids.tolist())}
            yield from ((d, r, int(met[i, i] - (met[i, place[r]] if r in place else 0))) for d, i in place.items() for r in own if r != d)

    def run(batches):
        value = {x: np.frombuffer(held, np.int64) for b in batches for x, held in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)}
        none = np.empty(0, np.int64)
        out = list(listed(value)) if count is None else [(d, r, count(value[d], value.get(r, none))) for d, r in cands if d in value]
        columns = zip(*out, strict=True) if out else ([], [], [])
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.int32(), pa.int64()), strict=True)], names=["d", "r", "missing"])

    return parts.mapInArrow(run, "d int, r int, missing long")


def name_matches(columns: DataFrame, least: float = 0.75) -> DataFrame:
    """(dep_table, dep_col, ref_table, ref_col, similarity): columns alike by name alone, the contrasted school."""
    bare = F.regexp_replace("col", "^[a-z]+_", "")
    a = columns.select(F.col("tbl").alias("dep_table"), F.col("col").alias("dep_col"), bare.alias("x"))
    b = columns.select(F.col("tbl").alias("ref_table"), F.col("col").alias("ref_col"), bare.alias("y"))
    j = a.join(F.broadcast(b), (F.col("dep_table") < F.col("ref_table")))
    sim = 1 - F.levenshtein("x", "y") / F.greatest(F.length("x"), F.length("y"))
    return j.withColumn("similarity", F.round(sim, 6)).where(F.col("similarity") >= least).drop("x", "y")


def sketch_containment(cat: Catalog, dep: str, ref: str) -> DataFrame:
    """(dep_estimate, ref_estimate, union_estimate, containment): by HyperLogLog sketches, approximate."""
    both = []
    for n in (dep, ref):
        t, c = n.split(".")
        both.append(cat.tables[t].agg(F.hll_sketch_agg(F.col(c).cast("string"), F.lit(14)).alias("s")))
    j = both[0].toDF("a").crossJoin(both[1].toDF("b"))
    est = j.select(F.hll_sketch_estimate("a").alias("dep_estimate"), F.hll_sketch_estimate("b").alias("ref_estimate"), F.hll_sketch_estimate(F.hll_union("a", "b")).alias("union_estimate"))
    return est.withColumn("containment", F.greatest(F.lit(0.0), F.least(F.lit(1.0), (F.col("dep_estimate") + F.col("ref_estimate") - F.col("union_estimate")) / F.col("dep_estimate"))))


def comparison_model(n: int, t: int) -> dict[str, float]:
    """Comparisons by phase for n attributes of at most t values."""
    log_t, log_n = math.log2(max(2, t)), math.log2(max(2, n))
    return {"sort": n * t * log_t, "push": n * t * log_n, "pop": n * t * log_n, "equal_min": float(n * t), "test": 2 * n * t * log_n + n * t, "total": n * t * log_t + 2 * n * t * log_n + n * t, "per_candidate": 2.0 * n * (n - 1) * t}


def comparison_frame(spark: SparkSession, ns: list[int], t: int) -> DataFrame:
    return spark.createDataFrame([(n, t, k, round(v, 3)) for n in ns for k, v in comparison_model(n, t).items()], "n long, t long, phase string, comparisons double")


def replicated(cat: Catalog, copies: int) -> Catalog:
    """Every column so many times: the same values under more attributes, to see how cost moves with their number."""
    wide = {t: df.select(*[F.col(c).alias(f"{c}_{k}") for k in range(copies) for c in df.columns]) for t, df in cat.tables.items()}
    return Catalog(wide, cat.source_of, cat.columnar)


def sketch_inds(cat: Catalog, least: float = 0.95, mode: str = "typed") -> DataFrame:
    """(dep, ref, containment): pairs of one family that HyperLogLog sketches call included, approximate.

    One aggregation of all values; sketches are a few kilobytes an attribute and meet pairwise.
    """
    reg = attribute_registry(cat, mode)
    spark = next(iter(cat.tables.values())).sparkSession
    key = F.coalesce(F.col("number").cast("string"), F.col("string"))
    s = materialize(value_long(cat, reg, masks=False).groupBy("family", "attr").agg(F.hll_sketch_agg(key, F.lit(14)).alias("s")))
    a, b = s.toDF("family", "d", "ds"), s.toDF("family", "r", "rs")
    j = a.join(F.broadcast(b), "family").where("d <> r")
    n = F.hll_sketch_estimate("ds")
    held = (n + F.hll_sketch_estimate("rs") - F.hll_sketch_estimate(F.hll_union("ds", "rs"))) / n
    names = F.broadcast(spark.createDataFrame([(x.id, x.name) for x in reg], "id int, name string"))
    j = j.select("d", "r", F.greatest(F.lit(0.0), F.least(F.lit(1.0), held)).alias("containment")).where(F.col("containment") >= least)
    return j.join(names.toDF("d", "dep"), "d").join(names.toDF("r", "ref"), "r").select("dep", "ref", "containment")


def sample_inds(cat: Catalog, share: int = 16, mode: str = "typed") -> DataFrame:
    """(dep, ref): pairs that one in ``share`` values by hash do not refute. No inclusion is missed; false ones may stay, all
    candidates of an attribute without such a value among them."""
    reg = attribute_registry(cat, mode)
    store = SignatureStore(cat, registry=reg, histogram=False)
    store.histogram = materialize(ind_exact.signature_histogram(ind_exact.value_signatures(cat, reg, f"pmod(xxhash64(family, number, string), {share}) = 0"), reg))
    folded = ind_exact.fold(store.histogram, store.words)
    seen = {r.dep for r in folded.select("dep").collect()}
    open_ = [(d, r) for d, r in candidates(reg) if d not in seen]  # metadata: candidates
    pairs = ind_exact.decode(folded, store.words).select("dep", "ref").union(store.spark.createDataFrame(open_, "dep int, ref int"))
    names = F.broadcast(store.spark.createDataFrame([(x.id, x.name) for x in reg], "id int, name string"))
    return pairs.join(names.toDF("dep", "dep_name"), "dep").join(names.toDF("ref", "ref_name"), "ref").select(F.col("dep_name").alias("dep"), F.col("ref_name").alias("ref"))


def timed(make: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds and rows of a frame made and counted."""
    start = time.perf_counter()
    n = make().count()
    return time.perf_counter() - start, n


def speedup(report: dict[str, float], ours: str = "signature") -> dict[str, float]:
    """Times that each other entry takes longer."""
    return {k: v / report[ours] for k, v in report.items() if k != ours}


def measured(cat: Catalog, methods: list[str], copies: tuple[int, ...] = (1,)) -> DataFrame:
    """(method, copies, n_attributes, n_inds, seconds, times_ours): every method on the same tables, each column so many times.

    "ordered" and all of METHODS begin with the same value_sets(), and METHODS with these dealt(): both are made once, and
    the seconds of each that begins with them include theirs.
    """
    out, spark = [], next(iter(cat.tables.values())).sparkSession
    for k in copies:
        wide = replicated(cat, k) if k > 1 else cat
        took, sets, parts, made, laid = {}, None, None, 0.0, 0.0
        for m in methods:
            if m not in METHODS and m != "ordered":
                took[m] = timed(lambda m=m: ind_exact.discover_inds(wide, m))
                continue
            if sets is None:
                start = time.perf_counter()
                sets = value_sets(wide, attribute_registry(wide))
                made = time.perf_counter() - start
            if m == "ordered":
                seconds, n = timed(lambda sets=sets: ind_exact.discover_inds(wide, "ordered", sets=sets))
                took[m] = (made + seconds, n)
                continue
            if parts is None:
                start = time.perf_counter()
                parts = materialize(dealt(sets, attribute_registry(wide)))
                laid = time.perf_counter() - start
            seconds, n = timed(lambda m=m, parts=parts: baseline_inds(wide, m, parts=parts))
            took[m] = (made + laid + seconds, n)
        ours = took.get("signature", (None, 0))[0]
        n = len(attribute_registry(wide))
        out += [(m, k, n, rows, seconds, seconds / ours if ours else None) for m, (seconds, rows) in took.items()]
    return spark.createDataFrame(out, "method string, copies int, n_attributes int, n_inds long, seconds double, times_ours double")


def tolerant_overhead(cat: Catalog, max_missing_rate: float = 0.02) -> DataFrame:
    """(strict_seconds, tolerant_seconds, ratio): the strict and the tolerant search over the same tables, each from the start."""
    spark = next(iter(cat.tables.values())).sparkSession
    strict = timed(lambda: ind_exact.discover_inds(cat))[0]
    tolerant = timed(lambda: partial.discover_partial_inds(cat, max_missing_rate=max_missing_rate))[0]
    return spark.createDataFrame([(strict, tolerant, tolerant / strict)], "strict_seconds double, tolerant_seconds double, ratio double")


def scaling_counts(spark: SparkSession, d: str, tables: list[str], copies: tuple[int, ...] = (1, 2, 4)) -> DataFrame:
    """(copies, n_attributes, n_inds) found by the shared pass when every column is there so many times."""
    out = []
    for k in copies:
        cat = load_catalog(spark, d, tables=tables)
        wide = replicated(cat, k) if k > 1 else cat
        out.append((k, len(attribute_registry(wide)), ind_exact.discover_inds(wide).count()))
    return spark.createDataFrame(out, "copies int, n_attributes long, n_inds long")
