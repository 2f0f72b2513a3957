"""Cross-references at object level, references in prose, and duplicates."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from valuelink.operators.affix import text_values
from valuelink.plans.signatures import materialize

#: How a reference is represented, from the plainest to the loosest.
KINDS = ["plain", "constant_affix", "code_and_key", "variable_affix", "prose"]


def name_hints(columns: DataFrame) -> DataFrame:
    """(dep_table, dep_col, ref_table) where a column's name holds another relation's name or its first four letters: evidence only."""
    t = columns.select(F.col("tbl").alias("ref_table")).distinct()
    bare = F.regexp_replace("dep_col", "^[a-z]+_", "")
    c = columns.select(F.col("tbl").alias("dep_table"), F.col("col").alias("dep_col"))
    return c.join(F.broadcast(t), (F.col("dep_table") != F.col("ref_table")) & F.contains(bare, F.substring("ref_table", 1, 4))).select("dep_table", "dep_col", "ref_table")


def object_links(src: DataFrame, src_key: str, dep_key, tgt: DataFrame, tgt_key: str, kind: str, src_table: str, tgt_table: str, evidence: str) -> DataFrame:
    """A row for each source object whose (stripped) key names a target object."""
    s = src.select(F.col(src_key).cast("string").alias("src_key"), dep_key.cast("string").alias("tgt_key")).where("tgt_key is not null")
    t = tgt.select(F.col(tgt_key).cast("string").alias("tgt_key")).distinct()
    return s.join(t, "tgt_key").select(F.lit(src_table).alias("src_table"), "src_key", F.lit(tgt_table).alias("tgt_table"), "tgt_key", F.lit(kind).alias("kind"), F.lit(evidence).alias("evidence")).distinct()


def neighbours(links: DataFrame, table: str, key: str, hops: int = 1) -> DataFrame:
    """(tbl, key, hop): objects within so many links of one object, in either direction."""
    spark = links.sparkSession
    e = links.select(F.col("src_table").alias("a"), F.col("src_key").alias("ak"), F.col("tgt_table").alias("b"), F.col("tgt_key").alias("bk"))
    e = e.union(e.select("b", "bk", "a", "ak")).toDF("a", "ak", "b", "bk")
    seen = spark.createDataFrame([(table, key, 0)], "tbl string, key string, hop int")
    edge = seen
    for hop in range(1, hops + 1):
        edge = e.join(F.broadcast(edge) if hop == 1 else edge, (F.col("a") == F.col("tbl")) & (F.col("ak") == F.col("key"))).select(F.col("b").alias("tbl"), F.col("bk").alias("key")).distinct().join(seen.select("tbl", "key"), ["tbl", "key"], "left_anti").withColumn("hop", F.lit(hop))
        seen = seen.union(edge)
    return seen


def link_targets(accessions: DataFrame, primary: DataFrame, profile: DataFrame, targets: str = "primary") -> list[str]:
    """table.column names that cross-references may point at: accession attributes of primary relations, or with
    targets "all" every unique attribute. Metadata."""
    if targets == "all":
        rows = profile.where("is_unique").select("tbl", "col")
    else:
        rows = accessions.where("is_candidate").join(primary.where("is_primary").select("tbl"), "tbl").select("tbl", "col")
    return sorted(f"{r.tbl}.{r.col}" for r in rows.collect())


def schema_links(cat, deps: list[str], refs: list[str], max_missing_rate: float = 0.02, min_retention: float = 0.9, codes: dict[str, tuple[str, str]] | None = None, patterns: dict[str, str] | None = None, prose: list[str] = (), min_mentioned: float = 0.01) -> DataFrame:
    """(dep, ref, kind, affix_len, missing_rate): each pair of attributes at its plainest kind.

    ``codes``: dependent name -> (code column, key column) in two columns of its relation; ``patterns``: dependent attribute -> a
    pattern of code and key in one. Their pairs count if for every code its keys are among the referenced values.
    ``prose``: texts; a referenced attribute counts if at least ``min_mentioned`` of its keys, by their learned shape, are
    in them (missing_rate: the share of keys that are not). The values of both sides are read once.
    """
    from valuelink.operators.affix import discover_affix_inds
    from valuelink.operators.partial import split_code_key

    d, r = materialize(text_values(cat, deps, "dep")), materialize(text_values(cat, refs, "ref"))
    size = d.groupBy("dep").agg(F.count("*").alias("n"))
    found = d.join(r, "v").where("dep <> ref").groupBy("dep", "ref").agg(F.count("*").alias("matched")).join(F.broadcast(size), "dep").select("dep", "ref", F.lit("plain").alias("kind"), F.lit(0).alias("affix_len"), (1 - F.col("matched") / F.col("n")).alias("missing_rate")).where(F.col("missing_rate") <= max_missing_rate)
    for kind, affix in (("constant_affix", "constant"), ("variable_affix", "variable")):
        for side in ("suffix", "prefix", "both"):
            x = discover_affix_inds(cat, deps, refs, side, affix, max_missing_rate=max_missing_rate, min_retention=min_retention, values=(d, r))
            found = found.union(x.select("dep", "ref", F.lit(kind).alias("kind"), "affix_len", (F.col("missing") / F.col("dep_distinct")).alias("missing_rate")))
    pairs = []
    for name, (code, key) in (codes or {}).items():
        pairs.append(cat.tables[name.split(".")[0]].select(F.lit(name).alias("dep"), F.col(code).cast("string").alias("code"), F.col(key).cast("string").alias("v")))
    for name, pattern in (patterns or {}).items():
        t, c = name.split(".")
        pairs.append(split_code_key(cat.tables[t], c, pattern).select(F.lit(name).alias("dep"), "code", F.col("key").alias("v")))
    for p in pairs:
        held = materialize(p.where("code is not null and v is not null").distinct())
        size = held.groupBy("dep", "code").agg(F.count("*").alias("n"))
        hit = held.join(r, "v").groupBy("dep", "code", "ref").agg(F.count("*").alias("m"))
        total = size.groupBy("dep").agg(F.sum("n").alias("every"), F.count("*").alias("n_codes"))
        every = hit.join(size, ["dep", "code"]).where(F.col("n") - F.col("m") <= max_missing_rate * F.col("n")).groupBy("dep", "ref").agg(F.count("*").alias("held"), F.sum("m").alias("matched")).join(total, "dep").where("held = n_codes")
        found = found.union(every.select("dep", "ref", F.lit("code_and_key").alias("kind"), F.lit(None).cast("int").alias("affix_len"), (1 - F.col("matched") / F.col("every")).alias("missing_rate")))
    for name in prose:
        t, c = name.split(".")
        for ref in refs:
            rt, rc = ref.split(".")
            pattern = key_pattern(cat.tables[rt], rc)
            if pattern:
                keys = cat.tables[rt].select(F.col(rc).cast("string").alias("v")).where("v is not null").distinct()
                told = mine_text_references(cat.tables[t].withColumn("row_key", F.monotonically_increasing_id()), "row_key", c, keys, "v", pattern).select("key").distinct()
                rate = told.agg(F.count("*").alias("m")).crossJoin(keys.agg(F.count("*").alias("n"))).where(f"m > 0 and m >= {min_mentioned} * n")
                found = found.union(rate.select(F.lit(name).alias("dep"), F.lit(ref).alias("ref"), F.lit("prose").alias("kind"), F.lit(None).cast("int").alias("affix_len"), (1 - F.col("m") / F.col("n")).alias("missing_rate")))
    order = F.array_position(F.array(*[F.lit(k) for k in KINDS]), F.col("kind"))
    w = Window.partitionBy("dep", "ref").orderBy(order, F.coalesce("affix_len", F.lit(1 << 20)), "missing_rate")
    return found.withColumn("rank", F.row_number().over(w)).where("rank = 1").drop("rank")


def key_pattern(df: DataFrame, column: str, min_fixed: int = 3) -> str | None:
    """A pattern with one group that finds an attribute's keys in prose, learned from all its values by one aggregation.

    It is the start that all values share, up to its first digit, followed by as many letters, digits and further marks as
    values have after it. None without a shared start of ``min_fixed`` characters: such keys cannot be told from other words.
    """
    v = F.col(column).cast("string")
    stat = df.where(v.isNotNull() & (v != "")).agg(F.min(v).alias("lo"), F.max(v).alias("hi"), F.min(F.length(v)).alias("least"), F.max(F.length(v)).alias("most")).first()
    if stat.lo is None:
        return None
    fixed = ""
    for a, b in zip(stat.lo, stat.hi, strict=False):
        if a != b or a.isdigit():
            break
        fixed += a
    if len(fixed) < min_fixed:
        return None
    n = len(fixed)
    rest = df.where(v.isNotNull() & (v != "")).agg(F.count_if(~F.expr(f"substring(cast(`{column}` as string), {n + 1})").rlike("^[0-9]*$")).alias("odd")).first().odd
    kind = "[0-9]" if not rest else "[A-Za-z0-9_.-]"
    bounds = f"{{{stat.least - n},{stat.most - n}}}"
    return f"({re.sub(r'([^A-Za-z0-9 ])', lambda m: chr(92) + m[1], fixed)}{kind}{bounds})"


def mine_text_references(texts: DataFrame, id_col: str, text_col: str, keys: DataFrame, key_col: str, pattern: str | None = None) -> DataFrame:
    """(id, key): keys found in texts that exist among the keys; without a ``pattern`` (one group) its shape is learned."""
    pattern = pattern or key_pattern(keys, key_col)
    if pattern is None:
        raise ValueError(f"the values of {key_col} share no shape that could be found in prose")
    hits = texts.select(F.col(id_col).alias("id"), F.explode(F.array_distinct(F.regexp_extract_all(text_col, F.lit(pattern), F.lit(1)))).alias("key"))
    return hits.join(keys.select(F.col(key_col).cast("string").alias("key")).distinct(), "key", "left_semi").select("id", "key")


def mine_passages(texts: DataFrame, id_col: str, text_col: str, passages: DataFrame, passage_id: str, passage_col: str, width: int = 4) -> DataFrame:
    """(id, passage): passages that occur verbatim in texts.

    A passage may start or end inside a word of the text, so it is looked up by the words between its first and its last, as many
    as ``width`` or as it has: text shingles of each width that occurs meet the passages by hash, then the whole
    passage is verified. Only passages of one or two words hold no whole word for sure; they are compared with every text.
    """
    p = passages.select(F.col(passage_id).alias("passage"), F.col(passage_col).alias("p_text")).where("p_text is not null and p_text <> ''").withColumn("p_words", F.split("p_text", r"\s+"))
    p = p.withColumn("w", F.least(F.lit(width), F.size("p_words") - 2))
    long = p.where("w > 0").withColumn("h", F.xxhash64("w", F.array_join(F.expr("slice(p_words, 2, w)"), " ")))
    widths = [r.w for r in long.select("w").distinct().collect()]  # as many as ``width`` at most
    t = texts.select(F.col(id_col).alias("id"), F.col(text_col).alias("t_text")).where("t_text is not null")
    found = t.join(p.where("w <= 0").select("passage", "p_text"), F.contains("t_text", F.col("p_text"))).select("id", "passage")
    if widths:
        each = ", ".join(f"transform(sequence(1, greatest(1, size(w) - {n} + 1)), i -> xxhash64({n}, array_join(slice(w, i, {n}), ' ')))" for n in sorted(widths))
        grams = t.withColumn("w", F.split("t_text", r"\s+")).select("id", F.explode(F.expr(f"array_distinct(concat({each}))")).alias("h"))
        near = grams.join(long.select("h", "passage", "p_text"), "h").select("id", "passage", "p_text").distinct()
        found = found.union(near.join(t, "id").where(F.contains("t_text", F.col("p_text"))).select("id", "passage"))
    return found.distinct()


def profile_along_hints(cat, primary: str, key: str, fk_hints: DataFrame, columns: dict[str, list[str]], max_hops: int = 3, min_score: float = 0.6) -> DataFrame:
    """(key, bag) of every object of the primary relation: what the named columns of relations around it hold.

    Relations are reached along foreign-key hints of at least that score, in either direction, by the shortest way, of
    equally short ones by the best hint. Hints are metadata.
    """
    edges = [(r.dep_table, r.dep_col, r.ref_table, r.ref_col) for r in fk_hints.where(F.col("score") >= min_score).orderBy(F.desc("score"), "dep_table", "dep_col", "ref_table", "ref_col").collect()]
    base = cat.tables[primary]
    at = {primary: base.select(F.col(key).alias("object_key"), *[F.col(c) for c in base.columns])}
    for _ in range(max_hops):
        for dt, dc, rt, rc in edges:
            for here, mine, there, theirs in ((dt, dc, rt, rc), (rt, rc, dt, dc)):
                if there in at or there + "\n" in at or here not in at or here == there:
                    continue
                t = cat.tables[there]
                keys = at[here].select("object_key", F.col(mine).alias("link_key")).where("link_key is not null").distinct()
                at[there + "\n"] = keys.join(t, F.col("link_key") == t[theirs]).select("object_key", *[t[c] for c in t.columns])
        for name in [n for n in at if n.endswith("\n")]:
            at[name[:-1]] = at.pop(name)
    own = columns.get(primary, [])
    parts = {t: at[t].select(F.col("object_key").alias("key"), *cs) for t, cs in columns.items() if t != primary and t in at}
    return object_profile(base.select(F.col(key).alias("key"), *own), "key", parts)


def object_profile(base: DataFrame, key: str, parts: dict[str, DataFrame]) -> DataFrame:
    """(key, bag): distinct values gathered for each object from related frames that carry the same key column; each frame is reduced first."""
    out = base.select(F.col(key).alias("key"), F.array(*[F.concat(F.lit(f"{c}="), F.col(c).cast("string")) for c in base.columns if c != key]).alias("bag"))
    for name, df in parts.items():
        vals = F.array(*[F.concat(F.lit(f"{name}.{c}="), F.col(c).cast("string")) for c in df.columns if c != key])
        each = df.select(F.col(key).alias("key"), F.explode(vals).alias("x")).where("x is not null").groupBy("key").agg(F.collect_set("x").alias(f"bag_{name}"))
        out = out.join(each, "key", "left").withColumn("bag", F.concat("bag", F.coalesce(f"bag_{name}", F.array().cast("array<string>")))).drop(f"bag_{name}")
    return out.select("key", F.array_sort(F.array_distinct(F.filter("bag", lambda x: x.isNotNull()))).alias("bag"))


def token_sets(df: DataFrame, key: str, text) -> DataFrame:
    return df.select(F.col(key).cast("string").alias("key"), F.array_distinct(F.filter(F.split(F.lower(text), "[^a-z0-9]+"), lambda x: x != "")).alias("tokens"))


def classify_links(links: DataFrame, left: DataFrame, right: DataFrame, threshold: float = 0.5) -> DataFrame:
    """(src_key, tgt_key, score, verdict): linked objects with this containment of the smaller token set are duplicates, others references.

    left and right are (key, tokens).
    """
    a, b = left.toDF("src_key", "a"), right.toDF("tgt_key", "b")
    j = links.select("src_key", "tgt_key").distinct().join(a, "src_key").join(b, "tgt_key")
    score = F.size(F.array_intersect("a", "b")) / F.greatest(F.least(F.size("a"), F.size("b")), F.lit(1))
    return j.select("src_key", "tgt_key", F.round(score, 6).alias("score")).withColumn("verdict", F.when(F.col("score") >= threshold, "duplicate").otherwise("reference"))


def exact_groups(df: DataFrame, key: str, text: str) -> DataFrame:
    """(digest, n, first_key): texts that occur more than once."""
    return df.where(F.col(text).isNotNull()).groupBy(F.md5(F.col(text).cast("binary")).alias("digest")).agg(F.count("*").alias("n"), F.min(key).alias("first_key")).where("n > 1")


def conflicts(pairs: DataFrame, left: DataFrame, right: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """(left_key, right_key, col, left_value, right_value) where duplicates disagree."""
    a = left.select(F.col(key).alias("left_key"), F.struct(*[F.col(c).cast("string").alias(c) for c in columns]).alias("a"))
    b = right.select(F.col(key).alias("right_key"), F.struct(*[F.col(c).cast("string").alias(c) for c in columns]).alias("b"))
    j = pairs.join(a, "left_key").join(b, "right_key")
    each = F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(f"a.{c}").alias("left_value"), F.col(f"b.{c}").alias("right_value")) for c in columns]))
    return j.select("left_key", "right_key", each.alias("e")).select("left_key", "right_key", "e.*").where("not (left_value <=> right_value)")


def duplicate_clusters(pairs: DataFrame, max_rounds: int = 50) -> DataFrame:
    """(key, cluster) of (left_key, right_key) pairs: the smallest key reachable, by labels that also jump to their label's label."""
    e = pairs.select(F.col("left_key").alias("a"), F.col("right_key").alias("b"))
    e = materialize(e.union(e.select("b", "a")).toDF("a", "b").distinct())
    if e.isEmpty():
        return e.toDF("key", "cluster")
    labels = materialize(e.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("key"), F.least("a", "m").alias("cluster")))
    for _ in range(max_rounds):
        low = e.join(labels.select(F.col("key").alias("b"), "cluster"), "b").groupBy("a").agg(F.min("cluster").alias("low"))
        nxt = labels.join(low, labels["key"] == low["a"]).select("key", F.least("cluster", "low").alias("cluster"))
        jump = nxt.select(F.col("key").alias("j"), F.col("cluster").alias("jump"))
        nxt = materialize(nxt.join(jump, nxt["cluster"] == jump["j"]).select("key", F.least("cluster", "jump").alias("cluster")))
        if nxt.join(labels.withColumnRenamed("cluster", "old"), "key").where("cluster <> old").isEmpty():
            return nxt
        labels = nxt
    raise RuntimeError("clusters did not settle")


def link_accuracy(links: DataFrame, truth: DataFrame) -> DataFrame:
    """found, n_links, n_truth, precision, recall of (src_key, tgt_key) pairs."""
    a, b = links.select("src_key", "tgt_key").distinct(), truth.select("src_key", "tgt_key").distinct()
    one = a.join(b, ["src_key", "tgt_key"]).agg(F.count("*").alias("found")).crossJoin(a.agg(F.count("*").alias("n_links"))).crossJoin(b.agg(F.count("*").alias("n_truth")))
    return one.withColumn("precision", F.col("found") / F.col("n_links")).withColumn("recall", F.col("found") / F.col("n_truth"))
