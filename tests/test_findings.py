"""What a review found on odd rows and larger tables."""

import duckdb
import pytest
from test_oracles import plain

from valuelink import queries_ops as Q


def same_as_sql(spark, path, name, tables):
    """The query's rows and those of its SQL over the Parquet files below ``path``."""
    con = duckdb.connect()
    for t in tables:
        con.execute(f"create view {t} as select * from '{path}/{t}.parquet/*.parquet'")
    df = Q.QUERIES[name](spark, str(path))
    rel = con.execute(Q.ORACLE_SQL[name])
    at = [[c[0] for c in rel.description].index(c) for c in df.columns]
    assert sorted(repr(tuple(map(plain, r))) for r in df.collect()) == sorted(repr(tuple(plain(r[i]) for i in at)) for r in rel.fetchall())


@pytest.mark.parametrize("name", ["signature_histogram_trade", "value_store"])
def test_negative_zero_is_a_text_of_its_own(spark, data, tmp_path, name):
    """Balances just under zero are rounded to -0.0, which discounts and taxes of 0.0 do not hold as a text."""
    from valuelink.sources.catalog import SOURCES

    for t in SOURCES["trade"]:
        df = spark.read.parquet(f"{data}/{t}.parquet")
        if t == "customer":
            df = df.selectExpr("c_custkey", "c_name", "c_nationkey", "if(c_custkey = 3, -0.0D, c_acctbal) as c_acctbal", "c_mktsegment")
        df.write.parquet(f"{tmp_path}/{t}.parquet")
    same_as_sql(spark, tmp_path, name, SOURCES["trade"])


def test_near_dedup_takes_links_from_simhash(spark):
    """Without a common band near copies still meet by their fingerprints, and only similar ones are linked."""
    from unittest import mock

    pytest.importorskip("valuelink.llm")
    from pyspark.sql import functions as F

    from valuelink.llm import shingles

    words = [f"w{i}" for i in range(600)]
    edited = [*words[:300], "edit", *words[301:]]
    docs = spark.createDataFrame([(1, " ".join(words)), (2, " ".join(edited)), (3, "quite another text than the two before it")], "doc_id long, text string")
    real = shingles.signed
    assert bin(shingles.fingerprint_of(" ".join(words), 5) ^ shingles.fingerprint_of(" ".join(edited), 5)).count("1") <= 4
    with mock.patch.object(shingles, "signed", lambda d, size: real(d, size).withColumn("bands", F.array(F.col("doc_id")))):
        by = {r.doc_id: r.component for r in shingles.near_classes(docs).collect()}
    assert by[1] == by[2] != by[3]


def test_bands_that_links_have_joined_are_not_read_again(spark):
    pytest.importorskip("valuelink.llm")
    from valuelink.llm import shingles

    rows = [(1, 10, 5, 10), (1, 11, 5, 10), (2, 10, 5, 10), (2, 12, 5, 12), (3, 10, 5, 10), (3, 12, 5, 12), (4, 12, 5, 12), (4, 13, 5, 13), (4, 10, 5, 10)]
    parts = spark.createDataFrame(rows, "band long, node long, n long, comp long")
    assert {r.band for r in shingles._open(parts).collect()} == {2, 4}


@pytest.mark.parametrize("name", ["affix_toy", "comparison_model", "grid_suffix_constant_variable", "grid_suffix_variable_variable"])
def test_rows_come_from_the_tables(spark, data, tmp_path, name):
    """Tables of another size give other rows, as their SQL does."""
    from valuelink.sources.catalog import SOURCES

    for t in SOURCES["trade"]:
        spark.read.parquet(f"{data}/{t}.parquet").limit(40).coalesce(1).write.parquet(f"{tmp_path}/{t}.parquet")
    same_as_sql(spark, tmp_path, name, SOURCES["trade"])
    if name.startswith("grid"):
        assert Q.QUERIES[name](spark, str(tmp_path)).first().dep_distinct == 40


@pytest.mark.parametrize("name", ["base_names", "name_hints"])
def test_names_of_empty_attributes_are_left_out(spark, data, tmp_path, name):
    from valuelink.sources.catalog import SOURCES

    tables = [t for names in SOURCES.values() for t in names]
    for t in tables:
        df = spark.read.parquet(f"{data}/{t}.parquet").limit(20)
        df = df.selectExpr("cast(null as bigint) as c_custkey", "c_name", "cast(null as int) as c_nationkey", "c_acctbal", "c_mktsegment") if t == "customer" else df
        df.coalesce(1).write.parquet(f"{tmp_path}/{t}.parquet")
    same_as_sql(spark, tmp_path, name, tables)
    assert not [r for r in Q.QUERIES[name](spark, str(tmp_path)).collect() if ("customer", "c_nationkey") in ((r.dep_table, r.dep_col),)]


def test_waiting_workers_hold_no_words(spark):
    """Idle workers take turns, so each would keep the words of its tasks; ids are the same when words are met anew."""
    pytest.importorskip("valuelink.llm")
    import pyarrow as pa

    from valuelink.llm import packing
    from valuelink.llm.queries import tokenizer_path

    path = tokenizer_path("word_bpe_49k.json")
    docs = spark.createDataFrame([(1, "some words of a text, some twice"), (2, "other words"), (3, None)], "doc_id long, text string")
    before = [tuple(r) for r in packing.token_pieces(docs.coalesce(1), path).collect()]

    def held(batches):
        for _ in batches:
            pass
        n = sum(len(e.known) for e in packing._encoders.values())
        yield pa.RecordBatch.from_arrays([pa.array([n])], names=["n"])

    pieces = packing.token_pieces(docs.coalesce(1), path)
    assert [tuple(r) for r in pieces.collect()] == before
    assert [r.n for _ in range(4) for r in spark.range(8).repartition(8).mapInArrow(held, "n long").collect() if r.n] == []
    assert packing.encoder(path).keep <= 100_000


@pytest.mark.parametrize(("side", "cuts"), [("prefix", (2, 0)), ("suffix", (0, 2)), ("both", (1, 1))])
def test_lengths_refute_constant_affixes(spark, side, cuts):
    """Values of many lengths have no key in a reference of few, so nothing is cut from them; others give what they gave."""
    from unittest import mock

    from valuelink.operators import affix

    pre, suf = cuts
    deps = [("code", "x" * pre + f"{i:04d}" + "y" * suf) for i in range(50)] + [("code", "odd"), ("prose", "")] + [("prose", "w" * i) for i in range(60)]
    refs = [("id", f"{i:04d}") for i in range(100)] + [("small", f"{i:04d}") for i in range(9)] + [("small", "")]
    d, r = spark.createDataFrame(deps, "dep string, v string").distinct(), spark.createDataFrame(refs, "ref string, v string")
    size = d.groupBy("dep").count().withColumnRenamed("count", "dep_distinct")
    assert [tuple(x) for x in affix.possible_affixes(d, r, size, 0.2, 0.5).collect()] == [("code", "id", 2)]
    found = affix.discover_affix_inds(None, [], [], side, max_missing_rate=0.2, min_retention=0.5, values=(d, r)).collect()
    with mock.patch.object(affix, "possible_affixes", lambda d, r, size, *a: d.select("dep").distinct().crossJoin(r.select("ref").distinct()).crossJoin(spark.range(1, 60).selectExpr("int(id) as cut"))):
        assert found == affix.discover_affix_inds(None, [], [], side, max_missing_rate=0.2, min_retention=0.5, values=(d, r)).collect()
    assert [(x.dep, x.ref, x.affix_len, x.matched, x.missing) for x in found] == [("code", "id", 2, 50, 1)]


def test_measured_deals_values_once(spark):
    """Every baseline counts in the same dealt values, "ordered" walks the sets that they come from, and all find the same."""
    from unittest import mock

    from valuelink.operators import baselines, ind_exact
    from valuelink.sources.catalog import Catalog

    nan = float("nan")
    doubles = {"a": [0.0, 1.5, nan], "b": [-0.0, 1.5, nan, 1e300, 0.1], "c": [1.5, None], "d": [0.1], "e": [None]}
    tables = {t: spark.createDataFrame([(v, None if v is None else f"{v}" * 30, i) for i, v in enumerate(vs)], f"{t}_d double, {t}_s string, {t}_i int") for t, vs in doubles.items()}
    tables["f"] = spark.sql("select cast(0.1 as float) as f_d, date'1970-01-02' as f_t, true as f_b, 1.50 as f_x")
    cat = Catalog(tables, dict.fromkeys(tables, "x"))
    want = {(f"{r.dep_table}.{r.dep_col}", f"{r.ref_table}.{r.ref_col}") for r in ind_exact.discover_inds(cat).collect()}
    assert {p for p in want if p[0].endswith("_d")} == {("a.a_d", "b.b_d"), ("c.c_d", "a.a_d"), ("c.c_d", "b.b_d"), ("d.d_d", "b.b_d")}
    deal, fold = mock.Mock(wraps=baselines.dealt), mock.Mock(wraps=ind_exact.ordered_fold)
    with mock.patch.object(baselines, "dealt", deal), mock.patch.object(ind_exact, "ordered_fold", fold):
        got = baselines.measured(cat, ["signature", "ordered", *baselines.METHODS]).collect()
        assert {r.n_inds for r in got} == {len(want)} and len(got) == 7
    assert deal.call_count == 1 and fold.call_args.args[2] is deal.call_args.args[0]
    for m in baselines.METHODS:
        assert {tuple(r) for r in baselines.baseline_inds(cat, m).collect()} == want, m


def test_doubles_are_grouped_before_they_are_texts(spark):
    """Many rows of few doubles are written as texts once a value; where zeros are told apart they are texts at once."""
    from valuelink.functions.attributes import attribute_registry
    from valuelink.plans.signatures import value_signatures
    from valuelink.sources.catalog import Catalog

    cat = Catalog({"t": spark.createDataFrame([(-0.0,), (0.0,), (float("nan"),), (float("nan"),), (1e22,), (None,)], "v double")}, {"t": "x"})
    for signed, texts in ((False, ["0.0", "1.0E22", "NaN"]), (True, ["-0.0", "0.0", "1.0E22", "NaN"])):
        sig = value_signatures(cat, attribute_registry(cat, signed_zero=signed))
        assert sorted(r.string for r in sig.collect()) == texts and dict(sig.dtypes)["string"] == "string"
        plan = sig._jdf.queryExecution().optimizedPlan().toString()
        below = plan[plan.index("Aggregate [") :].split("\n", 1)[1]
        assert ("as string)" in below) == signed
