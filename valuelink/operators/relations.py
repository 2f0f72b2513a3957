"""Accession-like attributes, the primary relation, and the way to it from other relations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from valuelink.functions.attributes import family_of
from valuelink.sources.catalog import Catalog


def accession_candidates(cat: Catalog, min_len: int = 4, length_spread: float = 0.2, pass_fraction: float = 1.0, string_only: bool = True, length_base: str = "max", allow_numeric: bool = False) -> DataFrame:
    """A verdict by criterion for each attribute, from one aggregation a relation.

    Values are unique, hold a non-digit, are at least ``min_len`` long, and their lengths differ by at most the
    spread of the longest ("max"), shortest ("min") or mean ("avg") one. ``pass_fraction`` softens only length
    and non-digit. ``allow_numeric`` waives the non-digit rule. Nulls are no values but make an attribute not unique.
    """
    parts = []
    for table, df in cat.tables.items():
        names = [f.name for f in df.schema.fields if (fam := family_of(f.dataType)) and (fam == "string" or not string_only)]
        if not names:
            continue
        aggs = [F.count("*").alias("rows")]
        for i, n in enumerate(names):
            v = F.col(f"`{n}`").cast("string")
            aggs += [F.count(v).alias(f"n{i}"), F.count_distinct(v).alias(f"d{i}"), F.count_if(v.rlike("[^0-9]")).alias(f"x{i}"), F.count_if(F.length(v) >= min_len).alias(f"l{i}"), F.min(F.length(v)).alias(f"a{i}"), F.max(F.length(v)).alias(f"b{i}"), F.avg(F.length(v)).alias(f"m{i}")]
        one = df.agg(*aggs)
        rows = [F.struct(F.lit(table).alias("tbl"), F.lit(n).alias("col"), F.col("rows"), *[F.col(f"{s}{i}").alias(k) for s, k in zip("ndxlabm", ("n", "d", "x", "l", "lo", "hi", "mean"), strict=True)]) for i, n in enumerate(names)]
        parts.append(one.select(F.inline(F.array(*rows))))
    base = {"max": F.col("hi"), "min": F.col("lo"), "avg": F.col("mean")}[length_base]
    out = reduce(DataFrame.unionByName, parts)
    some = F.col("n") > 0
    out = out.select("tbl", "col", (some & (F.col("d") == F.col("rows"))).alias("is_unique"), (some & (F.lit(allow_numeric) | (F.col("x") >= pass_fraction * F.col("n")))).alias("has_nondigit"), (some & (F.col("l") >= pass_fraction * F.col("n"))).alias("long_enough"), (some & (F.col("hi") - F.col("lo") <= length_spread * base)).alias("even_length"), F.col("lo").cast("int").alias("min_len"), F.col("hi").cast("int").alias("max_len"))
    return out.withColumn("is_candidate", F.expr("is_unique and has_nondigit and long_enough and even_length"))


def relations_with_accession(accessions: DataFrame) -> DataFrame:
    return accessions.where("is_candidate").select("tbl").distinct()


def primary_relation(accessions: DataFrame, inds: DataFrame, unique_ref_only: bool = False, exclude_self_relation: bool = False, choose: str = "all") -> DataFrame:
    """(tbl, n_inds, rank, is_primary): owners of an accession attribute by the inclusions that point into them; ties stay.

    choose "smallest_name" keeps one of several at rank 1.
    """
    if unique_ref_only:
        inds = inds.where("ref_unique")
    if exclude_self_relation:
        inds = inds.where("dep_table <> ref_table")
    n = inds.groupBy(F.col("ref_table").alias("tbl")).agg(F.count("*").alias("n_inds"))
    own = relations_with_accession(accessions).join(n, "tbl", "left").withColumn("n_inds", F.coalesce("n_inds", F.lit(0)))
    ranked = own.withColumn("rank", F.dense_rank().over(Window.orderBy(F.desc("n_inds"))))  # as many rows as relations
    first = F.row_number().over(Window.orderBy(F.desc("n_inds"), "tbl")) == 1
    return ranked.withColumn("is_primary", first if choose == "smallest_name" else F.col("rank") == 1)


def primary_ties(primary: DataFrame, accessions: DataFrame, inds: DataFrame) -> DataFrame:
    """(a, b): tied relations whose accession attributes hold the same values."""
    from valuelink.operators.ind_exact import equivalent_attributes

    top = accessions.where("is_candidate").join(primary.where("is_primary").select("tbl"), "tbl").select(F.concat_ws(".", "tbl", "col").alias("attr"))
    eq = equivalent_attributes(inds)
    return eq.join(top.withColumnRenamed("attr", "a"), "a", "left_semi").join(top.withColumnRenamed("attr", "b"), "b", "left_semi").select("a", "b")


def secondary_paths(hints: DataFrame, primary: str, max_hops: int = 5) -> DataFrame:
    """(tbl, hops, path): the shortest way from each relation to the primary one along hints in either direction.

    One small join for each hop; frames have a row for each relation at most.
    """
    spark = hints.sparkSession
    e = hints.select(F.col("dep_table").alias("x"), F.col("ref_table").alias("y")).where("x <> y")
    e = e.union(e.select("y", "x")).toDF("x", "y").distinct()
    seen = spark.createDataFrame([(primary, 0, primary)], "tbl string, hops int, path string")
    edge = seen
    for hop in range(1, max_hops + 1):
        nxt = e.join(edge, e["y"] == edge["tbl"]).select(F.col("x").alias("tbl"), F.concat("x", F.lit(" > "), "path").alias("path")).groupBy("tbl").agg(F.min("path").alias("path"))
        nxt = nxt.join(seen.select("tbl"), "tbl", "left_anti").select("tbl", F.lit(hop).alias("hops"), "path")
        rows = nxt.collect()
        if not rows:
            break
        edge = spark.createDataFrame(rows, "tbl string, hops int, path string")
        seen = seen.union(edge)
    return seen


def accession_shape(df: DataFrame, column: str) -> DataFrame:
    """(shape, n): letters as A and a, digits as 9, other characters as they are."""
    shape = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.col(column), "[A-Z]", "A"), "[a-z]", "a"), "[0-9]", "9")
    return df.where(F.col(column).isNotNull()).groupBy(shape.alias("shape")).agg(F.count("*").alias("n"))


def accession_report(strict: DataFrame, soft: DataFrame) -> DataFrame:
    """(n_attributes, n_strict, n_soft): candidates of the strict and of the softened test."""
    a = strict.agg(F.count("*").alias("n_attributes"), F.count_if("is_candidate").alias("n_strict"))
    return a.crossJoin(soft.agg(F.count_if("is_candidate").alias("n_soft")))


def primary_report(primary: DataFrame, expected: str) -> DataFrame:
    """(n_rank1, unambiguous, found): how many relations are first, whether it is one, and whether the expected one is among them."""
    top = primary.where("rank = 1")
    return top.agg(F.count("*").alias("n_rank1"), (F.count("*") == 1).alias("unambiguous"), (F.count_if(F.col("tbl") == expected) > 0).alias("found"))
