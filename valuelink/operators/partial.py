"""Tolerant inclusions, conditional inclusions, and references without a partner."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from valuelink.operators.ind_exact import allowed, named
from valuelink.plans.signatures import SignatureStore, value_long
from valuelink.sources.catalog import Catalog


def missing_spectrum(cat: Catalog, store: SignatureStore | None = None, dep=None, ref=None, **options) -> DataFrame:
    """Every pair with a common value, with the missing values and their rate."""
    store = store or SignatureStore(cat, **options)
    return named(allowed(store.overlaps(), store, dep, ref), store).withColumn("missing_rate", F.col("missing") / F.col("dep_distinct"))


def discover_partial_inds(cat: Catalog, max_missing: int | None = None, max_missing_rate: float | None = None, unit: str = "distinct", **options) -> DataFrame:
    """Pairs whose missing values stay within both limits (a limit that is None does not bind; both None: strict).

    unit "distinct" counts values, "rows" counts the rows that hold them. A pair is dropped only when its count
    exceeds the limit.
    """
    if max_missing is None and max_missing_rate is None:
        max_missing = 0
    store = options.pop("store", None) or SignatureStore(cat, **options)
    out = missing_spectrum(cat, store)
    count, total = F.col("missing"), F.col("dep_distinct")
    if unit == "rows":
        out = with_rows(out, store)
        count, total = F.col("missing_rows"), F.col("dep_rows")
    keep = F.lit(True)
    if max_missing is not None:
        keep = keep & (count <= max_missing)
    if max_missing_rate is not None:
        keep = keep & (count / total <= max_missing_rate)
    return out.where(keep)


def with_rows(pairs: DataFrame, store: SignatureStore) -> DataFrame:
    """Adds dep_rows, missing_rows: how many rows hold the values. Frequent values are counted before the shuffle."""
    from valuelink.plans.signatures import bits_of, value_signatures

    names = store.words
    counts = value_long(store.cat, store.registry, masks=False).groupBy("family", "number", "string", "attr").agg(F.count("*").alias("n"))
    sig = value_signatures(store.cat, store.registry).select("family", "number", "string", *names)
    on = [counts[c].eqNullSafe(sig[c]) for c in ("family", "number", "string")]
    rows = counts.join(sig, on).groupBy("attr", *names).agg(F.sum("n").alias("n"))
    held = rows.select("attr", F.explode(bits_of(names)).alias("other"), "n").groupBy("attr", "other").agg(F.sum("n").alias("held"))
    name = {a.id: (a.table, a.column) for a in store.registry}
    spark = store.spark
    ids = spark.createDataFrame([(i, *n) for i, n in name.items()], "i int, t string, c string")
    dep = ids.select(F.col("i").alias("attr"), F.col("t").alias("dep_table"), F.col("c").alias("dep_col"))
    ref = ids.select(F.col("i").alias("other"), F.col("t").alias("ref_table"), F.col("c").alias("ref_col"))
    total = held.where("attr = other").select(F.col("attr").alias("t_attr"), F.col("held").alias("dep_rows"))
    told = held.join(total, F.col("attr") == F.col("t_attr")).join(F.broadcast(dep), "attr").join(F.broadcast(ref), "other").select("dep_table", "dep_col", "ref_table", "ref_col", "dep_rows", (F.col("dep_rows") - F.col("held")).alias("missing_rows"))
    return pairs.join(told, ["dep_table", "dep_col", "ref_table", "ref_col"])


def dangling(cat: Catalog, dep: str, ref: str) -> DataFrame:
    """Distinct dependent values without a partner."""
    from valuelink.operators.ind_exact import column_values

    return column_values(cat, dep).join(column_values(cat, ref), "v", "left_anti")


def discover_conditional_inds(pairs: DataFrame, refs: DataFrame, max_missing_rate: float = 0.0) -> DataFrame:
    """(code, ref, dep_distinct, matched, missing) for (code, key) pairs and (ref, key) values of the same type.

    Every code is a dependent attribute of its own: the code is part of the grouping, so any number of codes is
    one plan. Codes with a missing rate up to the limit are kept.
    """
    held = pairs.where("code is not null and key is not null").distinct()
    size = held.groupBy("code").agg(F.count("*").alias("dep_distinct"))
    hits = held.join(refs.where("key is not null").distinct(), "key").groupBy("code", "ref").agg(F.count("*").alias("matched"))
    return hits.join(size, "code").withColumn("missing", F.col("dep_distinct") - F.col("matched")).where(F.col("missing") <= max_missing_rate * F.col("dep_distinct"))


def code_key_pairs(profile: DataFrame, max_codes: int = 1000) -> DataFrame:
    """(tbl, code_col, key_col): a string column of few values beside a key-like column of more values."""
    code = profile.where(f"family = 'string' and n_distinct between 2 and {max_codes} and not is_unique").select(F.col("tbl"), F.col("col").alias("code_col"), F.col("n_distinct").alias("codes"))
    key = profile.where("family in ('int', 'string')").select(F.col("tbl"), F.col("col").alias("key_col"), F.col("n_distinct").alias("keys"))
    return code.join(key, "tbl").where("code_col <> key_col and keys > 2 * codes").select("tbl", "code_col", "key_col")


def split_code_key(df: DataFrame, column: str, pattern: str) -> DataFrame:
    """Adds code and key, groups 1 and 2 of the pattern; null where it does not match."""
    return df.withColumn("code", F.nullif(F.regexp_extract(column, pattern, 1), F.lit(""))).withColumn("key", F.nullif(F.regexp_extract(column, pattern, 2), F.lit("")))


def guess_delimiter(df: DataFrame, column: str) -> DataFrame:
    """(delimiter, rows): the characters that are neither letters nor digits, by the rows that hold them."""
    marks = df.select(F.explode(F.array_distinct(F.regexp_extract_all(column, F.lit("([^A-Za-z0-9])"), F.lit(1)))).alias("delimiter"))
    return marks.groupBy("delimiter").agg(F.count("*").alias("rows"))
