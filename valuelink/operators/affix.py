"""Inclusions after a prefix, a suffix or both are stripped from the dependent values.

Candidates for the key inside a value are generated only at lengths that the referenced attributes have, and
meet the referenced values in an equi-join: no value is compared with all others. At least one character is
always stripped, so plain inclusions are not found again.

All candidates are tried first on a few values of each dependent attribute, chosen by hash. What more of these values lack
than an attribute may miss in all is refuted for good; only the affixes (or pairs) that are left are tried on all values.
A constant affix is refuted before that by the lengths of both sides alone, where too few values could have a key.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from valuelink.plans.signatures import materialize


def text_values(cat, names: list[str], label: str) -> DataFrame:
    """(label, v) distinct non-null values of table.column names as text."""
    from functools import reduce

    parts = [cat.tables[n.split(".")[0]].select(F.lit(n).alias(label), F.col(n.split(".")[1]).cast("string").alias("v")) for n in names]
    return reduce(DataFrame.union, parts).where("v is not null").distinct()


def length_histogram(refs: DataFrame) -> DataFrame:
    return refs.groupBy("ref", F.length("v").alias("len")).agg(F.count("*").alias("n_values"))


#: How a value's spans are cut: (pre, suf, key) at the lengths ``lens``.
SPANS = {
    "suffix": "transform(filter(lens, l -> l < size), l -> struct(0 as pre, size - l as suf, substring(v, 1, l) as key))",
    "prefix": "transform(filter(lens, l -> l < size), l -> struct(size - l as pre, 0 as suf, substring(v, size - l + 1, l) as key))",
    "both": "flatten(transform(filter(lens, l -> l < size - 1), l -> transform(sequence(1, size - l - 1), p -> struct(p as pre, size - l - p as suf, substring(v, p + 1, l) as key))))",
}


def constant_keys(refs: DataFrame) -> DataFrame:
    """Only referenced attributes whose values have one length."""
    only = length_histogram(refs).groupBy("ref").agg(F.count("*").alias("k")).where("k = 1").select("ref")
    return refs.join(only, "ref", "left_semi")


def possible_affixes(deps: DataFrame, refs: DataFrame, size: DataFrame, max_missing_rate: float, min_retention: float, min_key_len: int = 1) -> DataFrame:
    """(dep, ref, cut): how many characters a constant affix can have, by counts of lengths alone.

    Stripped of ``cut`` characters, a value has a key only if the reference has values of that length, and there are no
    more keys of a length than the reference has values of it. What this leaves too few is refuted for all values.
    """
    d = deps.groupBy("dep", F.length("v").alias("size")).agg(F.count("*").alias("n"))
    r = length_histogram(refs).where(F.col("len") >= min_key_len)
    # a row a pair of lengths, added up where it is made
    pairs = d.join(F.broadcast(r), (F.col("len") < F.col("size")) & (F.col("dep") != F.col("ref"))).groupBy("dep", "ref", (F.col("size") - F.col("len")).alias("cut"))
    most = pairs.agg(F.sum("n").alias("most"), F.sum(F.least("n", "n_values")).alias("keys")).join(F.broadcast(size), "dep")
    enough = (F.col("dep_distinct") - F.col("most") <= max_missing_rate * F.col("dep_distinct")) & (F.col("keys") / F.col("dep_distinct") >= min_retention)
    return most.where(enough).select("dep", "ref", "cut")


def affix_matches(deps: DataFrame, refs: DataFrame, side: str, min_key_len: int = 1, possible: DataFrame | None = None) -> DataFrame:
    """(dep, ref, v, pre, suf, key): every referenced value found in v with pre and suf characters around it.

    ``possible``, of possible_affixes(), has the only numbers of characters that are stripped.
    """
    if possible is None:
        # one row: no more lengths than characters in the longest value
        lengths = length_histogram(refs).where(F.col("len") >= min_key_len).agg(F.array_sort(F.collect_set("len")).alias("lens"))
        v = deps.select("dep", "v").crossJoin(F.broadcast(lengths)).withColumn("size", F.length("v"))
    else:
        cuts = possible.groupBy("dep").agg(F.collect_set("cut").alias("cuts"))
        v = deps.join(F.broadcast(cuts), "dep").withColumn("size", F.length("v"))
        v = v.withColumn("lens", F.expr(f"filter(transform(cuts, c -> size - c), l -> l >= {int(min_key_len)})"))
    keys = v.select("dep", "v", F.inline(F.expr(SPANS[side])))
    if possible is not None:
        asked = possible.groupBy("dep", "cut").agg(F.collect_set("ref").alias("refs"))
        keys = keys.withColumn("cut", F.col("pre") + F.col("suf")).join(F.broadcast(asked), ["dep", "cut"])
        wanted = refs.join(F.broadcast(possible.select("ref").distinct()), "ref", "left_semi").select("ref", F.col("v").alias("key"))
        return keys.join(wanted, "key").where(F.array_contains("refs", F.col("ref"))).select("dep", "ref", "v", "pre", "suf", "key")
    return keys.join(refs.select("ref", F.col("v").alias("key")), "key").where("dep <> ref").select("dep", "ref", "v", "pre", "suf", "key")


def tried_matches(deps: DataFrame, refs: DataFrame, size: DataFrame, side: str, affix: str, max_missing_rate: float, min_retention: float, min_key_len: int, few: int = 32) -> DataFrame:
    """affix_matches() of the candidates that about ``few`` values of each dependent attribute do not refute."""
    possible = None
    if affix == "constant":
        possible = materialize(possible_affixes(deps, refs, size, max_missing_rate, min_retention, min_key_len))
        deps = deps.join(F.broadcast(possible.select("dep").distinct()), "dep", "left_semi")
        size = size.join(F.broadcast(possible.select("dep").distinct()), "dep", "left_semi")
    group = ["dep", "ref", "pre", "suf"] if affix == "constant" else ["dep", "ref"]
    dealt = deps.join(F.broadcast(size), "dep")
    some = materialize(dealt.where(F.pmod(F.xxhash64("v"), F.greatest(F.lit(1), F.floor(F.col("dep_distinct") / few))) == 0).select("dep", "v"))
    asked = some.groupBy("dep").agg(F.count("*").alias("asked"))
    allowed = F.floor(max_missing_rate * F.col("dep_distinct") + 1e-9)
    hits = affix_matches(some, refs, side, min_key_len, possible).groupBy(*group).agg(F.count_distinct("v").alias("hits"))
    left = hits.join(asked, "dep").join(size, "dep").where(F.col("asked") - F.col("hits") <= allowed).select(*group)
    left = materialize(left)  # a row a candidate and affix that lives
    # attributes of which too few values were asked to refute anything are tried in full
    sure = size.join(asked, "dep", "left").where(F.coalesce("asked", F.lit(0)) > allowed).select("dep")
    pairs = left.select("dep", "ref").distinct()
    open_ = deps.join(F.broadcast(sure), "dep", "left_anti")
    if affix == "constant":
        own = deps.join(left, "dep").where("length(v) > pre + suf").withColumn("key", F.expr("substring(v, pre + 1, length(v) - pre - suf)"))
        own = own.where(F.length("key") >= min_key_len).join(refs.select("ref", F.col("v").alias("key")), ["ref", "key"])
        own = own.join(F.broadcast(sure), "dep", "left_semi").select("dep", "ref", "v", "pre", "suf", "key")
    else:
        alive = deps.join(F.broadcast(pairs.select("dep").distinct()), "dep", "left_semi").join(F.broadcast(sure), "dep", "left_semi")
        wanted = refs.join(F.broadcast(pairs.select("ref").distinct()), "ref", "left_semi")
        own = affix_matches(alive, wanted, side, min_key_len).join(F.broadcast(pairs), ["dep", "ref"], "left_semi").select("dep", "ref", "v", "pre", "suf", "key")
    return own.union(affix_matches(open_, refs, side, min_key_len, possible))


def discover_affix_inds(cat, deps: list[str], refs: list[str], side: str, affix: str = "constant", key: str = "variable", max_missing_rate: float = 0.0, min_retention: float = 0.0, min_key_len: int = 1, report_all: bool = False, literal_affix: bool = False, values: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(dep, ref, side, affix_len, affix_text, dep_distinct, matched, missing, retention).

    affix "constant": one number of stripped characters for all values, the smallest that works (all with
    ``report_all``); ``literal_affix`` also wants one text. "variable": each value may strip its own, the
    longest key counts and affix_len is null. key "constant": only referenced attributes whose values have one length.
    retention: distinct keys over distinct values, a guard against keys too short to tell anything. affix_text is the
    stripped text if it is always the same. ``values``: text_values() of both sides, where several searches share them.
    """
    d, r = values or (materialize(text_values(cat, deps, "dep")), materialize(text_values(cat, refs, "ref")))
    if key == "constant":
        r = constant_keys(r)
    size = materialize(d.groupBy("dep").agg(F.count("*").alias("dep_distinct")))
    m = tried_matches(d, r, size, side, affix, max_missing_rate, min_retention, min_key_len)
    stripped = F.concat(F.expr("substring(v, 1, pre)"), F.expr("if(suf > 0 and pre > 0, '…', '')"), F.expr("right(v, suf)"))
    group = ["dep", "ref", "pre", "suf"] if affix == "constant" else ["dep", "ref"]
    if affix == "variable":
        best = F.max_by(F.struct("pre", "suf", "key"), F.struct(F.length("key").alias("l"), (-F.col("pre")).alias("p")))
        m = m.groupBy("dep", "ref", "v").agg(best.alias("b")).select("dep", "ref", "v", "b.*")
    g = m.withColumn("text", stripped).groupBy(*group).agg(F.count("*").alias("matched"), F.count_distinct("key").alias("keys"), F.min("text").alias("low"), F.max("text").alias("high"))
    g = g.join(F.broadcast(size), "dep").withColumn("missing", F.col("dep_distinct") - F.col("matched")).withColumn("retention", F.col("keys") / F.col("dep_distinct"))
    g = g.where((F.col("missing") <= max_missing_rate * F.col("dep_distinct")) & (F.col("retention") >= min_retention))
    if literal_affix:
        g = g.where("low = high")
    if affix == "constant":
        g = g.withColumn("affix_len", F.col("pre") + F.col("suf"))
        if not report_all:
            g = g.withColumn("rank", F.row_number().over(Window.partitionBy("dep", "ref").orderBy("affix_len", "pre"))).where("rank = 1")
    else:
        g = g.withColumn("affix_len", F.lit(None).cast("int"))
    return g.select("dep", "ref", F.lit(side).alias("side"), "affix_len", F.when(F.col("low") == F.col("high"), F.col("low")).alias("affix_text"), "dep_distinct", "matched", "missing", "retention")


def prefix_chain_walk(deps: DataFrame, refs: DataFrame) -> DataFrame:
    """(v, key, affix_len) of every referenced value that starts v, by the ordered walk with memory, for one pair of (v) frames.

    Referenced values that start the current position form a chain and sort before it, so a stack is all that must
    be remembered from one dependent value to the next. Values meet by as many first characters as the shortest
    reference has, which every prefix among the references shares. The empty reference is never a key.
    """

    def walk(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        stack, out, j = [], [], 0
        ref = sorted(set(right["v"]))
        for v in sorted(set(left["v"])):
            while j < len(ref) and ref[j] <= v:
                while stack and not ref[j].startswith(stack[-1]):
                    stack.pop()
                stack.append(ref[j])
                j += 1
            while stack and not v.startswith(stack[-1]):
                stack.pop()
            out += [(v, k, len(v) - len(k)) for k in stack if len(k) < len(v)]
        return pd.DataFrame(out, columns=["v", "key", "affix_len"])

    least = refs.where("v <> ''").agg(F.min(F.length("v"))).first()[0] or 1
    keyed = [f.where(F.length("v") >= least).select("v", F.substring("v", 1, least).alias("b")) for f in (deps, refs)]
    return keyed[0].groupBy("b").cogroup(keyed[1].groupBy("b")).applyInPandas(walk, "v string, key string, affix_len int")
