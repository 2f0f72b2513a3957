"""Registered queries of the surrounding operators and of the streaming extension."""

from __future__ import annotations

import functools

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from valuelink import oracles as O
from valuelink.operators import hints, ind_exact
from valuelink.queries import QUERIES, ORACLE_SQL, query, table, work_dir  # noqa: F401
from valuelink.sources.catalog import load_catalog, load_flat
from valuelink.sources.store import round_trip
from valuelink.streaming import monitor


def trade_inds(spark, d):
    return ind_exact.discover_inds(load_catalog(spark, d, source="trade"))


# ---- projections and filters

@query("select c_custkey, substr(c_name, 1, 8) as kind, substr(c_name, 10)::bigint as number from customer")
def op_scan_project(spark, d):
    return table(spark, d, "customer").select("c_custkey", F.substring("c_name", 1, 8).alias("kind"), F.expr("cast(substring(c_name, 10) as bigint)").alias("number"))


@query("select l_orderkey, l_linenumber from lineitem where l_partkey between 10 and 20 and l_quantity > 30")
def op_filter_range(spark, d):
    return table(spark, d, "lineitem").where(F.col("l_partkey").between(10, 20) & (F.col("l_quantity") > 30)).select("l_orderkey", "l_linenumber")


@query("select n_name as name from nation where n_name like 'NATION%' union all select s_name from supplier where regexp_matches(s_name, '^Supplier#[0-9]{9}$')")
def op_filter_pattern(spark, d):
    return table(spark, d, "nation").where(F.col("n_name").like("NATION%")).select(F.col("n_name").alias("name")).union(table(spark, d, "supplier").where(F.col("s_name").rlike("^Supplier#[0-9]{9}$")).select("s_name"))


@query("select o_orderkey from orders left join (select distinct user_id from events) on user_id = o_custkey where user_id is null")
def op_filter_null(spark, d):
    e = table(spark, d, "events").select("user_id").distinct()
    return table(spark, d, "orders").join(e, F.col("o_custkey") == F.col("user_id"), "left").where("user_id is null").select("o_orderkey")


@query("select 'n_nationkey' as attribute, n_nationkey::varchar as value from nation union all select 'n_name', n_name from nation union all select 'n_regionkey', n_regionkey::varchar from nation")
def op_unpivot(spark, d):
    n = table(spark, d, "nation")
    return n.select([F.col(c).cast("string").alias(c) for c in n.columns]).unpivot([], n.columns, "attribute", "value")


# ---- joins

for _how, _sql in (("inner", "join"), ("left", "left join"), ("right", "right join"), ("full", "full join")):

    @query(f"select c_custkey, s_suppkey, s_name from customer {_sql} supplier on c_custkey = s_suppkey + 3", f"op_join_{_how}")
    def _join(spark, d, how=_how):
        """Keys that are shifted against each other: both sides have rows without a partner."""
        c, o = table(spark, d, "customer"), table(spark, d, "supplier").withColumn("k", F.col("s_suppkey") + 3)
        return c.join(o, F.col("c_custkey") == F.col("k"), how).select("c_custkey", "s_suppkey", "s_name")


for _how, _sql in (("semi", "exists"), ("anti", "not exists")):

    @query(f"select o_orderkey from orders where {_sql} (select 1 from lineitem where l_orderkey = o_orderkey)", f"op_join_{_how}")
    def _semi(spark, d, how=_how):
        return table(spark, d, "orders").join(table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), f"left_{how}").select("o_orderkey")


for _hint in ("broadcast", "merge", "shuffle_hash"):

    @query("select p_brand, count(*)::bigint as n from lineitem join part on l_partkey = p_partkey group by 1", f"op_join_{_hint}")
    def _hinted(spark, d, hint=_hint):
        return table(spark, d, "lineitem").join(table(spark, d, "part").hint(hint), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"))


@query("select n_name, p_partkey from nation join part on starts_with(p_partkey::varchar, n_nationkey::varchar) where n_nationkey > 20")
def op_join_theta(spark, d):
    n = table(spark, d, "nation").where("n_nationkey > 20")
    return table(spark, d, "part").join(F.broadcast(n), F.startswith(F.col("p_partkey").cast("string"), F.col("n_nationkey").cast("string"))).select("n_name", "p_partkey")


@query("select band, count(*)::bigint as n from part join (select i as band, i * 100.0 as lo, (i + 1) * 100.0 as hi from range(0, 40) t(i)) on p_retailprice >= lo and p_retailprice < hi group by 1")
def op_join_range(spark, d):
    """Bands of equal width are looked up by their number: the range join is an equi-join."""
    bands = spark.range(40).select(F.col("id").alias("band"), (F.col("id") * 100.0).alias("lo"), ((F.col("id") + 1) * 100.0).alias("hi"))
    p = table(spark, d, "part").withColumn("bucket", F.floor(F.col("p_retailprice") / 100))
    return p.join(F.broadcast(bands), (F.col("bucket") == F.col("band")) & (F.col("p_retailprice") >= F.col("lo")) & (F.col("p_retailprice") < F.col("hi"))).groupBy("band").agg(F.count("*").alias("n"))


@query("select event_id, (select max(o_orderdate) from orders where o_custkey = user_id and o_orderdate <= ts) as last_order from events")
def op_join_asof(spark, d):
    """Both sides by customer and time in one window: the last order so far."""
    e = table(spark, d, "events").select(F.col("user_id").alias("k"), "ts", "event_id", F.lit(None).cast("timestamp_ntz").alias("o"), F.lit(1).alias("later"))
    o = table(spark, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.col("o_orderdate").alias("o"), F.lit(0).alias("later"))
    w = Window.partitionBy("k").orderBy("ts", "later")
    return e.union(o).withColumn("last_order", F.last("o", ignorenulls=True).over(w)).where("later = 1").select("event_id", "last_order")


@query("select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_id < b.event_id and b.ts between a.ts - interval 1 hour and a.ts + interval 1 hour")
def op_join_interval(spark, d):
    """Hour buckets make it an equi-join: a row meets its own bucket and the two beside it."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 3_600_000_000).alias("hour"))
    a = e.select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("t"), F.explode(F.expr("array(hour - 1, hour, hour + 1)")).alias("h"))
    near = F.abs(F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.col("t").cast("timestamp"))) <= 3_600_000_000
    return a.join(e, (F.col("u") == F.col("user_id")) & (F.col("h") == F.col("hour")) & (F.col("a") < F.col("event_id")) & near).select("a", F.col("event_id").alias("b"))


@query("select r_name, n_name from region, nation")
def op_join_cross(spark, d):
    return table(spark, d, "region").crossJoin(F.broadcast(table(spark, d, "nation"))).select("r_name", "n_name")


# ---- aggregation

@query("select count(distinct l_orderkey)::bigint as orders, count(distinct l_partkey)::bigint as parts, count(distinct l_suppkey)::bigint as suppliers from lineitem")
def op_agg_distinct(spark, d):
    return table(spark, d, "lineitem").agg(F.count_distinct("l_orderkey").alias("orders"), F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query()
def op_agg_approx(spark, d):
    e = table(spark, d, "events")
    return e.agg(F.approx_count_distinct("user_id", 0.02).alias("hll"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("sketch"))


@query("select n_regionkey, bit_or(n_nationkey) as any_bit, bit_and(n_nationkey) as all_bits, bit_count(bit_or(n_nationkey))::int as n_bits from nation group by 1")
def op_agg_bits(spark, d):
    return table(spark, d, "nation").groupBy("n_regionkey").agg(F.bit_or("n_nationkey").alias("any_bit"), F.bit_and("n_nationkey").alias("all_bits")).withColumn("n_bits", F.bit_count("any_bit"))


@query("select count(*) filter (where quality = 1 and toxic = 0)::bigint as good, count(*) filter (where quality = 0)::bigint as poor, count(*) filter (where toxic = 1)::bigint as toxic from labels")
def op_agg_conditional(spark, d):
    return table(spark, d, "labels").agg(F.count_if((F.col("quality") == 1) & (F.col("toxic") == 0)).alias("good"), F.count_if(F.col("quality") == 0).alias("poor"), F.count_if(F.col("toxic") == 1).alias("toxic"))


_CUBE = "dep_table, ref_table, ref_unique"
for _name, _group in (("grouping_sets", "grouping sets ((dep_table), (ref_table, ref_unique), ())"), ("rollup", f"rollup ({_CUBE})"), ("cube", f"cube ({_CUBE})")):

    @query(O.over_inds(f" select {_CUBE}, count(*)::bigint as n from ind group by {_group}", O.TRADE), f"op_{_name}")
    def _sets(spark, d, group=_group):
        return spark.sql(f"select {_CUBE}, count(*) as n from {{inds}} group by {group}", inds=trade_inds(spark, d))


@query(O.over_inds(" select dep_table, " + ", ".join(f"nullif(count(*) filter (where ref_table = '{t}'), 0)::bigint as {t}" for t in O.TRADE) + " from ind group by dep_table", O.TRADE))
def op_pivot(spark, d):
    return trade_inds(spark, d).groupBy("dep_table").pivot("ref_table", O.TRADE).agg(F.count(F.lit(1)))


@query(O.over_inds(" select dep_table, dep_col, arg_max(ref_table || '.' || ref_col, (coverage, ref_table || '.' || ref_col)) as best from ind group by 1, 2", O.TRADE))
def op_agg_maxby(spark, d):
    name = F.concat_ws(".", "ref_table", "ref_col")
    return trade_inds(spark, d).groupBy("dep_table", "dep_col").agg(F.max_by(name, F.struct("coverage", name.alias("r"))).alias("best"))


@query(O.over_inds(f" select {O.PAIR}, row_number() over w as rn, rank() over r as rk, dense_rank() over r as dr, ntile(3) over w as nt from ind window w as (partition by dep_table, dep_col order by coverage desc, ref_table, ref_col), r as (partition by dep_table, dep_col order by ref_table)", O.TRADE))
def op_win_rank(spark, d):
    p = Window.partitionBy("dep_table", "dep_col")
    w, r = p.orderBy(F.desc("coverage"), "ref_table", "ref_col"), p.orderBy("ref_table")
    return trade_inds(spark, d).select(*hints.PAIR, *[c.cast("long").alias(n) for n, c in (("rn", F.row_number().over(w)), ("rk", F.rank().over(r)), ("dr", F.dense_rank().over(r)), ("nt", F.ntile(3).over(w)))])


@query("select event_id, epoch_us(ts) - epoch_us(lag(ts) over w) as gap, lead(event_id) over w as following from events window w as (partition by user_id order by ts, event_id)")
def op_win_lag(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    return table(spark, d, "events").select("event_id", (us - F.lag(us).over(w)).alias("gap"), F.lead("event_id").over(w).alias("following"))


@query("select event_id, count(*) over (partition by user_id order by ts, event_id rows between 2 preceding and current row)::bigint as n, first_value(event_id) over (partition by user_id order by ts, event_id) as first_id from events")
def op_win_rows(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", F.count("*").over(w.rowsBetween(-2, 0)).alias("n"), F.first("event_id").over(w).alias("first_id"))


@query("select len, n, sum(n) over (order by len range between 5 preceding and current row)::bigint as near from (select length(p_name)::int as len, count(*)::bigint as n from part group by 1)")
def op_win_range(spark, d):
    lens = table(spark, d, "part").groupBy(F.length("p_name").alias("len")).agg(F.count("*").alias("n"))
    return lens.select("len", "n", F.sum("n").over(Window.orderBy("len").rangeBetween(-5, 0)).alias("near"))


@query(O.over_inds(f" select {O.PAIR}, coverage from ind order by coverage desc, {O.PAIR} limit 10", O.TRADE))
def op_sort_topk(spark, d):
    return trade_inds(spark, d).select(*hints.PAIR, "coverage").orderBy(F.desc("coverage"), *hints.PAIR).limit(10)


@query("select p_partkey, p_name from part order by p_retailprice desc, p_partkey limit 10 offset 5")
def op_limit_offset(spark, d):
    return table(spark, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").offset(5).limit(10).select("p_partkey", "p_name")


for _name, _sql in (("union", "union all"), ("intersect", "intersect"), ("intersect_all", "intersect all"), ("except", "except"), ("except_all", "except all")):

    @query(f"select p_size as v from part {_sql} select s_nationkey from supplier", f"op_{_name}")
    def _set(spark, d, name=_name):
        """Sizes of parts against keys of nations: sets of which neither holds the other."""
        a, b = table(spark, d, "part").select(F.col("p_size").alias("v")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("v"))
        return {"union": a.union, "intersect": a.intersect, "intersect_all": a.intersectAll, "except": a.subtract, "except_all": a.exceptAll}[name](b)


# ---- scalars

@query("select c_custkey, reverse(c_name) as rev, lpad(c_custkey::varchar, 9, '0') as padded, right(c_name, 3) as tail, length(c_name)::int as len, levenshtein(c_name, 'Customer#000000001')::int as lev, translate(c_name, '0C', 'oK') as tr, md5(c_name) as md from customer")
def op_str_basic(spark, d):
    n = F.col("c_name")
    return table(spark, d, "customer").select("c_custkey", F.reverse(n).alias("rev"), F.lpad(F.col("c_custkey").cast("string"), 9, "0").alias("padded"), F.right(n, F.lit(3)).alias("tail"), F.length(n).alias("len"), F.levenshtein(n, F.lit("Customer#000000001")).alias("lev"), F.translate(n, "0C", "oK").alias("tr"), F.md5(n).alias("md"))


@query("select page_id, regexp_extract(url, '//([^/]+)/', 1) as host, array_to_string(regexp_extract_all(url, '([0-9]+)', 1), ',') as numbers, split_part(url, '/', 4) as lang, contains(url, '?') as has_query, starts_with(url, 'https') as secure from pages")
def op_str_patterns(spark, d):
    u = F.col("url")
    return table(spark, d, "pages").select("page_id", F.regexp_extract(u, "//([^/]+)/", 1).alias("host"), F.array_join(F.regexp_extract_all(u, F.lit("([0-9]+)"), F.lit(1)), ",").alias("numbers"), F.split_part(u, F.lit("/"), F.lit(4)).alias("lang"), F.contains(u, F.lit("?")).alias("has_query"), F.startswith(u, F.lit("https")).alias("secure"))


@query("select o_orderkey, date_trunc('month', o_orderdate)::timestamp as month, year(o_orderdate)::int as y, date_diff('day', date '1992-01-01', o_orderdate::date)::int as days from orders")
def op_date_parts(spark, d):
    t = F.col("o_orderdate")
    return table(spark, d, "orders").select("o_orderkey", F.date_trunc("month", t).cast("timestamp_ntz").alias("month"), F.year(t).alias("y"), F.datediff(t.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"))


@query("select n_nationkey, (1::bigint << n_nationkey)::bigint as mask, n_nationkey % 7 as modulo, round(log2(n_nationkey + 1), 6) as lg, ceil(n_nationkey / 4.0)::bigint as up from nation")
def op_math_masks(spark, d):
    return table(spark, d, "nation").select("n_nationkey", F.expr("shiftleft(1L, n_nationkey)").alias("mask"), F.pmod("n_nationkey", F.lit(7)).alias("modulo"), F.round(F.log2(F.col("n_nationkey") + 1), 6).alias("lg"), F.ceil(F.col("n_nationkey") / 4.0).alias("up"))


@query("select doc_id, len(w)::int as n_words, len(list_distinct(w))::int as n_distinct, len(list_intersect(w, ['the', 'of', 'and']))::int as common, list_sum(list_transform(w, lambda x: length(x)))::bigint as letters from (select doc_id, list_filter(regexp_split_to_array(lower(text), '[^a-z0-9]+'), lambda x: x <> '') as w from documents) where len(w) > 0")
def op_array_tokens(spark, d):
    w = table(spark, d, "documents").select("doc_id", F.filter(F.split(F.lower("text"), "[^a-z0-9]+"), lambda x: x != "").alias("w")).where(F.size("w") > 0)
    return w.select("doc_id", F.size("w").alias("n_words"), F.size(F.array_distinct("w")).alias("n_distinct"), F.size(F.array_intersect("w", F.array(F.lit("the"), F.lit("of"), F.lit("and")))).alias("common"), F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("letters"))


@query("select vec_id, len(embedding)::int as dims, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 4) as norm2 from embeddings")
def op_array_vectors(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.size("embedding").alias("dims"), F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 4).alias("norm2"))


@query("select event_id, (props->>'$.k')::int as k, 'k' as key from events")
def op_map_json(spark, d):
    m = F.from_json("props", "map<string,int>")
    return table(spark, d, "events").select("event_id", F.element_at(m, "k").alias("k"), F.array_join(F.map_keys(m), ",").alias("key"))


@query(O.over_inds(O.hints_cte() + """, e as (select distinct dep_table as x, ref_table as y from hints where rank = 1 and dep_table <> ref_table),
r as (select * from (with recursive w(tbl, hops) as (select 'region', 0 union select e.x, w.hops + 1 from w join e on e.y = w.tbl where w.hops < 4) select tbl, min(hops)::int as hops from w group by tbl)) select tbl, hops from r""", O.TRADE))
def op_recursive(spark, d):
    """Hops against the direction of keys, by a recursive common table expression."""
    e = hints.fk_hints(trade_inds(spark, d)).where("dep_table <> ref_table").selectExpr("dep_table as x", "ref_table as y").distinct()
    e = spark.createDataFrame(e.collect(), e.schema)  # a row for each pair of relations at most
    e.createOrReplaceTempView("valuelink_edges")
    return spark.sql("with recursive w(tbl, hops) as (select 'region', 0 union all select e.x, w.hops + 1 from w join valuelink_edges e on e.y = w.tbl where w.hops < 4) select tbl, min(hops) as hops from w group by tbl")


@query("select n_nationkey, 'NATION_' as common from nation")
def op_udf(spark, d):
    """A vectorised function: the letters and marks before the number."""

    @F.pandas_udf("string")
    def lead(s: pd.Series) -> pd.Series:
        return s.str.extract(r"^([^0-9]*)", expand=False)

    return table(spark, d, "nation").select("n_nationkey", lead("n_name").alias("common"))


@query("select c_mktsegment, round(sum(-p * log2(p)), 6) as entropy from (select c_mktsegment, count(*) / sum(count(*)) over (partition by c_mktsegment)::double as p from customer group by c_mktsegment, c_nationkey) group by 1")
def op_udaf(spark, d):
    """A grouped aggregate function: entropy of the nations of a segment. Counts are reduced first, so a group is small."""

    @F.pandas_udf("double")
    def entropy(n: pd.Series) -> float:
        import numpy as np

        p = n / n.sum()
        return float(-(p * np.log2(p)).sum())

    counts = table(spark, d, "customer").groupBy("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"))
    return counts.groupBy("c_mktsegment").agg(entropy("n").alias("e")).select("c_mktsegment", F.round("e", 6).alias("entropy"))


@query("select n_name as value, substr(n_name, 1, l) as key, (length(n_name) - l)::int as stripped from nation, (values (7), (8)) t(l) where l < length(n_name)")
def op_udtf(spark, d):
    """A table function that generates affix keys."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="key string, stripped int")
    class AffixKeys:
        def eval(self, value: str, low: int, high: int):
            for n in range(low, high + 1):
                if n < len(value):
                    yield value[:n], len(value) - n

    spark.udtf.register("affix_keys", AffixKeys)
    return spark.sql("select n_name as value, k.key, k.stripped from {nation}, lateral affix_keys(n_name, 7, 8) k", nation=table(spark, d, "nation"))


# ---- sinks and sources

_SINK = "select s_suppkey, s_name, s_nationkey from supplier"
for _fmt in ("parquet", "csv", "json", "orc"):

    @query(_SINK, f"op_sink_{_fmt}")
    def _sink(spark, d, fmt=_fmt):
        return round_trip(table(spark, d, "supplier").select("s_suppkey", "s_name", "s_nationkey"), work_dir(spark), fmt)


@query(_SINK)
def op_sink_partitioned(spark, d):
    path = work_dir(spark)
    table(spark, d, "supplier").select("s_suppkey", "s_name", "s_nationkey").write.partitionBy("s_nationkey").parquet(path)
    return spark.read.parquet(path).select("s_suppkey", "s_name", F.col("s_nationkey").cast("int").alias("s_nationkey"))


@query("select n_nationkey::varchar as key, n_name as name from nation")
def op_source_flat(spark, d):
    """A flat file whose columns are all read as strings."""
    path = work_dir(spark)
    table(spark, d, "nation").select(F.col("n_nationkey").alias("key"), F.col("n_name").alias("name")).write.option("header", True).csv(path)
    return load_flat(spark, path, "csv", "flat", header=True).tables["flat"]


# ---- streams, drained over what is there

def _events(spark, d):
    """Events as a stream of files in a folder of its own."""
    path = work_dir(spark)
    e = table(spark, d, "events")
    e.repartitionByRange(4, "ts").write.parquet(path)
    return monitor.read_stream(spark, path, e.schema, files=2)


def _keys(spark, d):
    """The referenced keys: suppliers, so that most users of events dangle and some do not."""
    return table(spark, d, "supplier").select(F.col("s_suppkey").alias("c_custkey"))


def drained(f):
    @functools.wraps(f)
    def run(spark, d):
        out = f(spark, d)
        path = work_dir(spark)
        q = out.writeStream.foreachBatch(lambda b, i: b.write.mode("overwrite").parquet(f"{path}/b{i}")).option("checkpointLocation", f"{path}-c").outputMode("complete" if f.__name__ in ("st_tumbling", "st_sliding", "st_profile") else "append").trigger(availableNow=True).start()
        q.awaitTermination()
        if f.__name__ in ("st_tumbling", "st_sliding", "st_profile"):  # every batch holds the complete result so far
            return spark.read.parquet(f"{path}/b{max(p['batchId'] for p in q.recentProgress)}")
        return spark.read.parquet(f"{path}/b*")

    return run


_WIN = "select start, start + interval {len} as \"end\", count(*)::bigint as n_rows, count(*) filter (where user_id is not null and c_custkey is null)::bigint as n_dangling from (select *, unnest([time_bucket(interval {step}, ts) - interval {step} * i for i in range({n})]) as start from events left join (select s_suppkey as c_custkey from supplier) on c_custkey = user_id) where ts >= start and ts < start + interval {len} group by 1"


@query(_WIN.format(len="'1 hour'", step="'1 hour'", n=1))
@drained
def st_tumbling(spark, d):
    out = monitor.monitor_references(_events(spark, d), "ts", "user_id", _keys(spark, d), "c_custkey")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "n_rows", "n_dangling")


@query(_WIN.format(len="'1 hour'", step="'30 minutes'", n=2))
@drained
def st_sliding(spark, d):
    out = monitor.monitor_references(_events(spark, d), "ts", "user_id", _keys(spark, d), "c_custkey", slide="30 minutes")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "n_rows", "n_dangling")


@query("""with e as (select *, coalesce(ts > lag(ts) over w + interval '30 minutes', true) as opens from events window w as (partition by user_id order by ts)),
s as (select *, sum(opens::int) over (partition by user_id order by ts rows unbounded preceding) as nth from e)
select min(ts) as start, max(ts) + interval '30 minutes' as "end", user_id as dep, count(*)::bigint as n_rows, count(*) filter (where user_id is not null and s_suppkey is null)::bigint as n_dangling
from s left join supplier on s_suppkey = user_id group by user_id, nth having max(ts) + interval '30 minutes' <= (select max(ts) - interval '2 hours' from events)""")
@drained
def st_session(spark, d):
    """Sessions that the watermark has closed: only these are final in an append stream."""
    out = monitor.monitor_references(_events(spark, d), "ts", "user_id", _keys(spark, d), "c_custkey", session_gap="30 minutes")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "dep", "n_rows", "n_dangling")


@query("select distinct event_type from events")
@drained
def st_dedup(spark, d):
    return monitor.new_values(_events(spark, d), "ts", ["event_type"], "1000 days").select("event_type")


@query("select event_id, user_id from events where user_id not in (select s_suppkey from supplier)")
@drained
def st_dangling(spark, d):
    k = _keys(spark, d).select("c_custkey")
    return _events(spark, d).join(k, F.col("user_id") == F.col("c_custkey"), "left_anti").select("event_id", "user_id")


@query("select time_bucket(interval '1 day', ts) as start, count(event_type)::bigint as rows, min(length(event_type))::int as min_len, max(length(event_type))::int as max_len, count(*) filter (where regexp_matches(event_type, '[^0-9]'))::bigint as nondigit from events group by 1")
@drained
def st_profile(spark, d):
    return monitor.stream_profile(_events(spark, d), "event_type", "ts").select(F.col("start").cast("timestamp_ntz").alias("start"), "rows", "min_len", "max_len", "nondigit")


@query("select (select count(distinct event_type) from events)::bigint + (select count(distinct user_id) from events)::bigint as n_values")
def st_signatures(spark, d):
    """Signatures kept up to date by micro-batches, as many as in one batch."""
    from valuelink.functions.attributes import attribute_registry
    from valuelink.plans.signatures import value_signatures
    from valuelink.sources.catalog import Catalog

    path = work_dir(spark)

    def to_signatures(batch):
        cat = Catalog({"events": batch}, {"events": "web"})
        return value_signatures(cat, attribute_registry(cat, columns=["events.event_type", "events.user_id"]))

    q = monitor.maintain_signatures(_events(spark, d), to_signatures, path, f"{path}-c")
    q.awaitTermination()
    batches = [p["batchId"] for p in q.recentProgress]
    if len(batches) < 2:
        raise AssertionError("the stream came in one batch: nothing was merged")
    return spark.read.parquet(f"{path}/v{max(batches)}").agg(F.count("*").alias("n_values"))
