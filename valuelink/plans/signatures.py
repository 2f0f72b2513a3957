"""Signatures of values and their histogram: one pass answers every inclusion question.

The signature of a value is the set of attributes that hold it, as 63-bit words. For an attribute a, the
attributes that include it are the AND of the signatures of a's values; the values of a missing from b number
the values whose signature has a and not b. So counting equal signatures is enough, and there are few of them.
The scan reads every relation once; ``bit_or`` deduplicates before the shuffle, which keeps frequent values
from being hot; no step is quadratic in attributes before the histogram.
"""

from __future__ import annotations

import tempfile
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from valuelink.functions.attributes import WHOLE, Attribute, attribute_registry
from valuelink.sources.catalog import Catalog

BITS = 63


def materialize(df: DataFrame) -> DataFrame:
    """Written to the shared checkpoint folder that the session names (a temporary one where it names none)."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="valuelink-cp-"))
    return df.checkpoint(eager=True)


def words(registry: list[Attribute]) -> list[str]:
    return [f"w{i}" for i in range(max((a.id for a in registry), default=0) // BITS + 1)]


def mask_sql(attr: int, names: list[str]) -> list[str]:
    return [f"{1 << attr % BITS if i == attr // BITS else 0}L as {w}" for i, w in enumerate(names)]


def value_long(cat: Catalog, registry: list[Attribute], masks: bool = True, part: str = "true", reals: bool = False) -> DataFrame:
    """A row for each non-null attribute value: (family, number, string) and a one-bit mask, or the attribute's id.

    Columnar relations are read column by column, so each value once, in plans that stay compiled; others are
    scanned once, their columns as structs. ``part`` is a condition on the value that is asked before anything moves.
    With ``reals``, for attributes of doubles only, the string stays the double that it is the text of.
    """
    names, parts = words(registry), []

    def keys(a: Attribute) -> tuple[str, str]:
        return (a.keys()[0], a.real()) if reals else a.keys()

    for table, df in cat.tables.items():
        own = [a for a in registry if a.table == table]
        together = [a for a in own if not a.nested and table not in cat.columnar]
        for a in own:
            if a in together:
                continue
            frame, value = (df.selectExpr(f"explode({a.value}) as element"), "element") if a.nested else (df, a.value)
            number, string = keys(replace(a, value=value))
            last = mask_sql(a.id, names) if masks else [f"{a.id} as attr"]
            parts.append(frame.where(f"{value} is not null").selectExpr(f"'{a.family}' as family", f"{number} as number", f"{string} as string", *last).where(part))
        if together:
            structs = []
            for a in together:
                number, string = keys(a)
                last = mask_sql(a.id, names) if masks else [f"{a.id} as attr"]
                structs.append(f"if({a.value} is null, null, struct('{a.family}' as family, {number} as number, {string} as string, {', '.join(last)}))")
            parts.append(df.selectExpr(f"inline(filter(array({', '.join(structs)}), x -> x is not null))").where(part))
    return reduce(DataFrame.unionByName, parts)


def _key(family: str) -> list[str]:
    """What tells the values of a family apart: in most the number or the string alone."""
    return ["number", "string"] if family == "number" else ["number"] if family in WHOLE else ["string"]


def _reals(own: list[Attribute]) -> bool:
    """Doubles are grouped before they are written as texts, but where two zeros are told apart, which a grouping does not."""
    return own[0].family == "double" and not any(a.signed_zero for a in own)


def _whole_key(found: DataFrame, family: str, *rest: str) -> DataFrame:
    """(family, number, string) and the rest, of a frame that is grouped by the family's key."""
    kinds, key = {"number": "bigint", "string": "string"}, _key(family)
    return found.selectExpr(f"'{family}' as family", *[f"cast({c if c in key else 'null'} as {k}) as {c}" for c, k in kinds.items()], *rest)


def distinct_values(cat: Catalog, registry: list[Attribute]) -> DataFrame:
    """(family, number, string, attr): a row for each value of each attribute, grouped family by family as signatures are."""
    found = []
    for family in dict.fromkeys(a.family for a in registry):
        own = [a for a in registry if a.family == family]
        rows = value_long(cat, own, masks=False, reals=_reals(own)).select(*_key(family), "attr").distinct()
        found.append(_whole_key(rows, family, "attr"))
    return reduce(DataFrame.unionByName, found)


def value_signatures(cat: Catalog, registry: list[Attribute], part: str = "true") -> DataFrame:
    """(family, number, string, w0..): a row for each distinct value of the database, family by family.

    In most families either the number or the string alone tells values apart, and is all that is grouped by.
    """
    names, found = words(registry), []
    for family in dict.fromkeys(a.family for a in registry):
        own = [a for a in registry if a.family == family]
        sig = value_long(cat, own, part=part, reals=_reals(own))
        sig = sig.withColumns({w: F.lit(0).cast("long") for w in names if w not in sig.columns}).groupBy(*_key(family)).agg(*[F.bit_or(w).alias(w) for w in names])
        found.append(_whole_key(sig, family, *names))
    return reduce(DataFrame.unionByName, found)


def signature_histogram(signatures: DataFrame, registry: list[Attribute]) -> DataFrame:
    return signatures.groupBy(*words(registry)).agg(F.count("*").alias("n_values"))


def bits_of(names: list[str], salt: int = 0):
    """Ids of the set bits of the words."""
    each = [f"transform(filter(sequence(0, {BITS - 1}), i -> getbit({w}, i) = 1), i -> i + {BITS * k})" for k, w in enumerate(names)]
    return F.expr(f"concat({', '.join(each)})")


def attributes_frame(spark: SparkSession, registry: list[Attribute]) -> DataFrame:
    rows = [(a.id, a.source, a.table, a.column, a.family) for a in registry]
    return spark.createDataFrame(rows, "id int, source string, tbl string, col string, family string")


def held_attributes(cat: Catalog, registry: list[Attribute]) -> list[Attribute]:
    """Attributes that hold a value, from one aggregation of each relation."""
    out = []
    for table, df in cat.tables.items():
        own = [a for a in registry if a.table == table]
        if own:
            counts = df.agg(*[F.count(F.expr(a.value)).alias(f"c{a.id}") for a in own]).first()
            out += [a for a, n in zip(own, counts, strict=True) if n]
    return out


class SignatureStore:
    """The histogram of a catalog with what decodes it. Its size is the number of distinct signatures."""

    def __init__(self, cat: Catalog, mode: str = "typed", explode_nested: bool = False, columns: list[str] | None = None, numeric_strings: list[str] = (), registry: list[Attribute] | None = None, histogram: bool = True):
        self.cat = cat
        self.registry = registry if registry is not None else attribute_registry(cat, mode, explode_nested, columns, numeric_strings)
        self.spark = next(iter(cat.tables.values())).sparkSession
        self.words = words(self.registry)
        self._sizes = self.known = None
        self.histogram = materialize(signature_histogram(value_signatures(cat, self.registry), self.registry)) if histogram else None

    def distincts(self) -> DataFrame:
        """(id, n_distinct) of attributes with a value; without a histogram from one aggregation an attribute."""
        if self.histogram is None:
            return value_long(self.cat, self.registry, masks=False).distinct().groupBy(F.col("attr").alias("id")).agg(F.count("*").alias("n_distinct"))
        return self.histogram.select(F.explode(bits_of(self.words)).alias("id"), "n_values").groupBy("id").agg(F.sum("n_values").alias("n_distinct"))

    def row_counts(self) -> DataFrame:
        """(tbl, n_rows) of every relation; of files that keep their number of rows nothing else is read."""
        return reduce(DataFrame.unionByName, [df.agg(F.count("*").alias("n_rows")).select(F.lit(t).alias("tbl"), "n_rows") for t, df in self.cat.tables.items()])

    def sizes(self) -> DataFrame:
        """(id, source, tbl, col, family, n_rows, n_distinct, is_unique) of every attribute, as a local frame: metadata, a row an attribute."""
        if self._sizes is None:
            rows = {r[0]: r[1] for r in self.row_counts().collect()}
            distinct = self.known or {r[0]: r[1] for r in self.distincts().collect()}
            told = [(a.id, a.source, a.table, a.column, a.family, rows[a.table], distinct.get(a.id, 0), 0 < rows[a.table] == distinct.get(a.id, 0)) for a in self.registry]
            self._sizes = self.spark.createDataFrame(told, "id int, source string, tbl string, col string, family string, n_rows long, n_distinct long, is_unique boolean")
        return self._sizes

    def profile(self, exact: bool = True) -> DataFrame:
        """sizes() with n_nonnull, min_value, max_value (as text, null for nested attributes), min_len, max_len, and n_approx where not ``exact``.

        One more scan of each relation. Inexact, n_distinct is a HyperLogLog estimate that is computed in it.
        """
        parts = []
        for table, df in self.cat.tables.items():
            own = [a for a in self.registry if a.table == table and not a.nested]
            if not own:
                continue
            aggs = []
            for a in own:
                v = F.expr(a.value)
                n = F.length(v.cast("string"))
                aggs += [F.struct(F.lit(a.id).alias("p_id"), F.count(v).alias("n_nonnull"), F.min(v).cast("string").alias("min_value"), F.max(v).cast("string").alias("max_value"), F.min(n).alias("min_len"), F.max(n).alias("max_len"), *([] if exact else [F.approx_count_distinct(v).alias("n_approx")])).alias(f"c{a.id}")]
            parts.append(df.agg(*aggs).select(F.inline(F.array(*[F.col(f"c{a.id}") for a in own]))))
        told = reduce(DataFrame.unionByName, parts)
        return self.sizes().join(told, F.col("id") == F.col("p_id"), "left").drop("p_id")

    def overlaps(self) -> DataFrame:
        """(dep, ref, matched) of all ordered pairs with a common value."""
        both = self.histogram.select(bits_of(self.words).alias("a"), "n_values").select(F.explode("a").alias("dep"), "a", "n_values").select("dep", F.explode("a").alias("ref"), "n_values")
        return both.where("dep <> ref").groupBy("dep", "ref").agg(F.sum("n_values").alias("matched"))


def drop_empty(profile: DataFrame) -> DataFrame:
    """Only attributes with a value."""
    return profile.where("n_distinct > 0")
