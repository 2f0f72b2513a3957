"""From inclusions to foreign-key hints: pruning, scoring, explaining, and accuracy against declared keys."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Declared keys of the given tables, the gold standard.
GOLD_KEYS = [
    ("nation", "n_regionkey", "region", "r_regionkey"), ("customer", "c_nationkey", "nation", "n_nationkey"),
    ("supplier", "s_nationkey", "nation", "n_nationkey"), ("orders", "o_custkey", "customer", "c_custkey"),
    ("lineitem", "l_orderkey", "orders", "o_orderkey"), ("lineitem", "l_partkey", "part", "p_partkey"),
    ("lineitem", "l_suppkey", "supplier", "s_suppkey"), ("labels", "doc_id", "documents", "doc_id"),
]
PAIR = ["dep_table", "dep_col", "ref_table", "ref_col"]


def gold_keys(spark: SparkSession, keys=GOLD_KEYS) -> DataFrame:
    return spark.createDataFrame(keys, ", ".join(f"{c} string" for c in PAIR))


def prune_inds(inds: DataFrame, min_ref_values: int | None = 2, min_coverage: float | None = 0.01) -> DataFrame:
    """The referenced attribute has at least so many values, of which at least this share occurs in the dependent one."""
    if min_ref_values is not None:
        inds = inds.where(F.col("ref_distinct") >= min_ref_values)
    return inds if min_coverage is None else inds.where(F.col("coverage") >= min_coverage)


def prune_report(inds: DataFrame, min_ref_values: int = 2, min_coverage: float = 0.01) -> DataFrame:
    few, thin = F.col("ref_distinct") < min_ref_values, F.col("coverage") < min_coverage
    return inds.agg(F.count("*").alias("n_all"), F.count_if(~few).alias("n_values_rule"), F.count_if(~thin).alias("n_coverage_rule"), F.count_if(~few & ~thin).alias("n_both"))


def flag_constant_dependents(inds: DataFrame) -> DataFrame:
    return inds.withColumn("constant_dependent", F.col("dep_distinct") == 1)


def bare_name(column: str):
    """A column's name without a short prefix."""
    return F.regexp_replace(column, "^[a-z]+_", "")


def score_fk_hints(inds: DataFrame, profile: DataFrame | None = None) -> DataFrame:
    """Adds name_similarity, score and rank: the likeliest referenced attribute of each dependent one first.

    Alike names and coverage speak for a key; a dependent attribute of at most two values or of the referenced one's own
    relation speaks against it. With a ``profile`` (SignatureStore.profile) so do a referenced attribute whose
    values are the whole numbers of a range without a gap, as any small numbers are among them, and a dependent one that
    is unique itself, unless the names are alike.
    """
    a, b = bare_name("dep_col"), bare_name("ref_col")
    alike = 1 - F.levenshtein(a, b) / F.greatest(F.length(a), F.length(b))
    owner = F.when(F.contains(a, F.substring("ref_table", 1, 4)) | F.contains(a, F.col("ref_table")), 0.3).otherwise(0.0)
    if profile is not None:
        p = profile.select("tbl", "col", "is_unique", ((F.col("family") == "int") & (F.expr("try_cast(max_value as long) - try_cast(min_value as long)") + 1 == F.col("n_distinct"))).alias("dense"))
        ref = F.broadcast(p.select(F.col("tbl").alias("ref_table"), F.col("col").alias("ref_col"), F.coalesce("dense", F.lit(False)).alias("ref_dense")))
        dep = F.broadcast(p.select(F.col("tbl").alias("dep_table"), F.col("col").alias("dep_col"), F.col("is_unique").alias("dep_unique")))
        inds = inds.join(ref, ["ref_table", "ref_col"]).join(dep, ["dep_table", "dep_col"])
        unlike = alike + owner < 0.5
        owner = owner - F.when(unlike & F.col("ref_dense"), 0.1).otherwise(0.0) - F.when(unlike & F.col("dep_unique"), 0.1).otherwise(0.0)
    score = 0.5 * alike + 0.3 * F.col("coverage") + owner - F.when(F.col("dep_distinct") <= 2, 0.3).otherwise(0.0) - F.when(F.col("dep_table") == F.col("ref_table"), 0.2).otherwise(0.0)
    w = Window.partitionBy("dep_table", "dep_col").orderBy(F.desc("score"), "ref_table", "ref_col")
    return inds.withColumn("name_similarity", F.round(alike, 6)).withColumn("score", F.round(score, 6)).withColumn("rank", F.row_number().over(w))


def fk_hints(inds: DataFrame, profile: DataFrame | None = None) -> DataFrame:
    return score_fk_hints(prune_inds(inds.where("ref_unique")), profile).where("rank = 1")


def fk_report(inds: DataFrame, gold: DataFrame, rows: DataFrame) -> DataFrame:
    """One row: found and n_gold, both again over declared keys whose two relations have rows ((tbl, n_rows) in ``rows``),
    recall over these, and of the rest false_constant (dependents of one value) and false_other."""
    some = rows.where("n_rows > 0").select("tbl")
    full = gold.join(some.withColumnRenamed("tbl", "dep_table"), "dep_table").join(some.withColumnRenamed("tbl", "ref_table"), "ref_table").select(*PAIR)
    hit = inds.select(*PAIR, "dep_distinct").distinct()
    one = hit.join(gold, PAIR, "left_semi").agg(F.count("*").alias("found"))
    two = hit.join(full, PAIR, "left_semi").agg(F.count("*").alias("found_nonempty"))
    rest = hit.join(gold, PAIR, "left_anti").agg(F.count_if(F.col("dep_distinct") == 1).alias("false_constant"), F.count_if(F.col("dep_distinct") > 1).alias("false_other"))
    every = one.crossJoin(gold.agg(F.count("*").alias("n_gold"))).crossJoin(two).crossJoin(full.agg(F.count("*").alias("n_gold_nonempty"))).crossJoin(rest)
    return every.withColumn("recall_nonempty", F.col("found_nonempty") / F.col("n_gold_nonempty"))


def fk_accuracy(inds: DataFrame, gold: DataFrame) -> DataFrame:
    """found, n_gold, recall, precision, extra."""
    hit = inds.select(*PAIR).distinct().join(gold, PAIR, "left_semi").agg(F.count("*").alias("found"))
    return hit.crossJoin(gold.agg(F.count("*").alias("n_gold"))).crossJoin(inds.select(*PAIR).distinct().agg(F.count("*").alias("n_inds"))).select("found", "n_gold", "n_inds", (F.col("found") / F.col("n_gold")).alias("recall"), (F.col("found") / F.col("n_inds")).alias("precision"), (F.col("n_inds") - F.col("found")).alias("extra"))


def explain_inds(inds: DataFrame, declared: DataFrame) -> DataFrame:
    """Adds cause: declared, inverse (of a declared one), sibling (both ends reference one declared key), few_values, other."""
    x = inds.select(*PAIR, "dep_distinct")
    d = declared.select(*[F.col(c).alias(f"d_{c}") for c in PAIR])
    same = [x[c] == d[f"d_{c}"] for c in PAIR]
    x = x.join(d, same, "left").withColumn("declared", F.col("d_dep_table").isNotNull()).drop(*d.columns)
    inv = declared.select(F.col("ref_table").alias("i1"), F.col("ref_col").alias("i2"), F.col("dep_table").alias("i3"), F.col("dep_col").alias("i4"))
    x = x.join(inv, (x["dep_table"] == inv["i1"]) & (x["dep_col"] == inv["i2"]) & (x["ref_table"] == inv["i3"]) & (x["ref_col"] == inv["i4"]), "left").withColumn("inverse", F.col("i1").isNotNull()).drop("i1", "i2", "i3", "i4")
    p = declared.select(F.col("dep_table").alias("a1"), F.col("dep_col").alias("a2"), F.col("ref_table").alias("k1"), F.col("ref_col").alias("k2"))
    q = declared.select(F.col("dep_table").alias("b1"), F.col("dep_col").alias("b2"), F.col("ref_table").alias("k1"), F.col("ref_col").alias("k2"))
    sib = p.join(q, ["k1", "k2"]).where("a1 <> b1 or a2 <> b2").select("a1", "a2", "b1", "b2").distinct()
    x = x.join(sib, (x["dep_table"] == sib["a1"]) & (x["dep_col"] == sib["a2"]) & (x["ref_table"] == sib["b1"]) & (x["ref_col"] == sib["b2"]), "left").withColumn("sibling", F.col("a1").isNotNull())
    return x.select(*PAIR, F.when(F.col("declared"), "declared").when(F.col("inverse"), "inverse").when(F.col("sibling"), "sibling").when(F.col("dep_distinct") <= 2, "few_values").otherwise("other").alias("cause"))


def ind_counts(inds: DataFrame) -> DataFrame:
    return inds.agg(F.count("*").alias("n_all"), F.count_if("ref_unique").alias("n_unique_ref"), F.count_if(F.col("ref_unique") & (F.col("ref_distinct") > 1) & (F.col("coverage") >= 0.01)).alias("n_pruned"))
