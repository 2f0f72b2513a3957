"""SQL that DuckDB runs on the same tables, written from set algebra: values by attribute, joined pairwise.

Built from a static list of columns; nothing here runs Spark.
"""

from __future__ import annotations

#: Scalar columns of the given tables by comparison family.
COLUMNS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey int, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey int, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey int, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey int, o_custkey int, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey int, l_partkey int, l_suppkey int, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "documents": "doc_id int, text string, lang string, source string, n_chars int",
    "labels": "doc_id int, quality int, toxic int",
    "benchmark": "item_id int, text string",
    "conversations": "conv_id int, turn int, role string, text string",
    "embeddings": "vec_id int, label int",
    "pages": "page_id int, url string, html string",
    "events": "event_id int, ts timestamp, user_id int, event_type string, value double, props string",
}
TRADE = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem"]
SMALL = ["region", "nation", "supplier"]
SQL_TYPE = {"int": "bigint", "string": "varchar", "double": "double", "timestamp": "timestamp", "number": "varchar"}
PAIR = "dep_table, dep_col, ref_table, ref_col"


def columns(tables: list[str] | None = None, families: list[str] | None = None) -> list[tuple[str, str, str]]:
    out = []
    for t, text in COLUMNS.items():
        if tables is None or t in tables:
            out += [(t, *c.split()) for c in text.split(", ")]
    return [c for c in out if families is None or c[2] in families]


def values_cte(tables: list[str] | None = None, numeric: bool = False) -> str:
    """CTEs lv_<family>(t, c, v, n): distinct values with their rows."""
    by: dict[str, list[str]] = {}
    for t, c, f in columns(tables):
        f = "number" if numeric and f in ("int", "double") else f
        v = f'"{c}"::{SQL_TYPE[f]}'
        if numeric and f == "number":  # numbers by their exact value: whole ones as digits, others as the shortest text of the double
            v = f"case when isfinite(\"{c}\"::double) and trunc(\"{c}\"::double) = \"{c}\" and abs(\"{c}\"::double) < 9.2e18 then \"{c}\"::bigint::varchar else \"{c}\"::double::varchar end"
        by.setdefault(f, []).append(f"select '{t}' as t, '{c}' as c, {v} as v, count(*) as n from {t} where \"{c}\" is not null group by 3")
    return ",\n".join(f"lv_{f} as materialized ({' union all '.join(parts)})" for f, parts in by.items())


def held() -> str:
    """(t, c) of the attributes that hold a value."""
    return " union all ".join(f"select '{t}' as t, '{c}' as c from {t} having count(\"{c}\") > 0" for t, c, _ in columns())


def families_of(tables: list[str] | None = None, numeric: bool = False) -> list[str]:
    return list(dict.fromkeys("number" if numeric and f in ("int", "double") else f for _, _, f in columns(tables)))


def overlap_cte(tables: list[str] | None = None, numeric: bool = False) -> str:
    """CTE ov: every pair with a common value, in the common result columns and with rows."""
    fams = families_of(tables, numeric)
    pairs = " union all ".join(f"select a.t as dep_table, a.c as dep_col, b.t as ref_table, b.c as ref_col, count(*) as matched, sum(a.n) as matched_rows from lv_{f} a join lv_{f} b on a.v = b.v and (a.t <> b.t or a.c <> b.c) group by 1, 2, 3, 4" for f in fams)
    sizes = " union all ".join(f"select t, c, count(*) as d, sum(n) as r from lv_{f} group by 1, 2" for f in fams)
    rows = " union all ".join(f"select '{t}' as t, count(*) as total from {t}" for t in dict.fromkeys(t for t, _, _ in columns(tables)))
    return f"""{values_cte(tables, numeric)},
sz as ({sizes}), tot as ({rows}),
ov as (select {PAIR}, x.d::bigint as dep_distinct, y.d::bigint as ref_distinct, matched::bigint as matched, (x.d - matched)::bigint as missing,
  matched / y.d::double as coverage, y.d = tot.total as ref_unique, x.r::bigint as dep_rows, (x.r - matched_rows)::bigint as missing_rows
  from ({pairs}) p join sz x on x.t = dep_table and x.c = dep_col join sz y on y.t = ref_table and y.c = ref_col join tot on tot.t = ref_table)"""


RESULT = f"{PAIR}, dep_distinct, ref_distinct, matched, missing, coverage, ref_unique"


def inds(where: str = "true", tables: list[str] | None = None, numeric: bool = False, select: str = RESULT) -> str:
    return f"with {overlap_cte(tables, numeric)},\nind as (select * from ov where missing = 0)\nselect {select} from ind where {where}"


def overlaps(where: str, select: str, tables: list[str] | None = None) -> str:
    return f"with {overlap_cte(tables)}\nselect {select} from ov where {where}"


def over_inds(body: str, tables: list[str] | None = None) -> str:
    """``body`` may use ind, ov, sz and tot."""
    return f"with {overlap_cte(tables)},\nind as (select * from ov where missing = 0){body}"


def accession(where: str = "true", fraction: float = 1.0, select: str = "*") -> str:
    parts = " union all ".join(f"select '{t}' as tbl, '{c}' as col, count(*) as n_rows, count(\"{c}\") as n, count(distinct \"{c}\") as d, count(*) filter (where regexp_matches(\"{c}\", '[^0-9]')) as x, count(*) filter (where length(\"{c}\") >= 4) as l, min(length(\"{c}\")) as lo, max(length(\"{c}\")) as hi from {t}" for t, c, _ in columns(families=["string"]))
    return f"""with s as ({parts}),
acc as (select tbl, col, n > 0 and d = n_rows as is_unique, n > 0 and x >= {fraction} * n as has_nondigit, n > 0 and l >= {fraction} * n as long_enough, n > 0 and hi - lo <= 0.2 * hi as even_length, lo::int as min_len, hi::int as max_len from s),
cand as (select *, is_unique and has_nondigit and long_enough and even_length as is_candidate from acc)
select {select} from cand where {where}"""


def gold() -> str:
    from valuelink.operators.hints import GOLD_KEYS

    return f"gold({PAIR}) as (values {', '.join(repr(k) for k in GOLD_KEYS)})"


BARE = "regexp_replace({}, '^[a-z]+_', '')"
HINT_SCORE = f"""select *, 1 - levenshtein({BARE.format('dep_col')}, {BARE.format('ref_col')}) / greatest(length({BARE.format('dep_col')}), length({BARE.format('ref_col')}))::double as alike from ind where ref_unique and ref_distinct >= 2 and coverage >= 0.01"""


def hints_cte() -> str:
    own = BARE.format("dep_col")
    return f""",
h0 as ({HINT_SCORE}),
h1 as (select *, round(alike, 6) as name_similarity, 0.5::double * alike + 0.3::double * coverage + case when contains({own}, substr(ref_table, 1, 4)) or contains({own}, ref_table) then 0.3::double else 0 end - case when dep_distinct <= 2 then 0.3::double else 0 end - case when dep_table = ref_table then 0.2::double else 0 end as raw from h0),
hints as (select *, round(raw, 6) as score, row_number() over (partition by dep_table, dep_col order by raw desc, ref_table, ref_col) as rank from h1)"""


#: Attributes of prose, whose values are texts and no keys.
PROSE = ["documents.text", "benchmark.text", "conversations.text", "pages.html"]


def attribute_names(families: list[str], prose: bool = True) -> list[str]:
    return [f"{t}.{c}" for t, c, f in columns() if f in families and (prose or f"{t}.{c}" not in PROSE)]


def values_of(names: list[str], label: str) -> str:
    return " union ".join(f"select '{n}' as {label}, \"{n.split('.')[1]}\"::varchar as v from {n.split('.')[0]} where \"{n.split('.')[1]}\" is not null" for n in names)


def affix_sql(deps: str, refs: str, side: str, affix: str, retention: float = 0.0, key: str = "variable", rate: float = 0.0, literal: bool = False) -> str:
    """From SQL of (dep, v) and (ref, v): every span at a length that a referenced value has, and the rules applied to all of them."""
    spans = {
        "prefix": "select dep, v, length(v) - l as pre, 0 as suf, right(v, l) as k from d join lens on l < length(v)",
        "suffix": "select dep, v, 0 as pre, length(v) - l as suf, left(v, l) as k from d join lens on l < length(v)",
        "both": "select dep, v, pre, length(v) - l - pre as suf, substr(v, pre + 1, l) as k from (select dep, v, l, unnest(range(1, length(v) - l)) as pre from d join lens on l < length(v) - 1)",
    }
    only = "where ref in (select ref from r0 group by ref having count(distinct length(v)) = 1)" if key == "constant" else ""
    pick = "select * from m" if affix == "constant" else "select * from (select *, row_number() over (partition by dep, ref, v order by length(k) desc, pre) as o from m) where o = 1"
    group = "dep, ref, pre, suf" if affix == "constant" else "dep, ref"
    length = "(pre + suf)::int" if affix == "constant" else "null::int"
    best = "qualify row_number() over (partition by g.dep, ref order by affix_len, pre) = 1" if affix == "constant" else ""
    return f"""with d as ({deps}), r0 as ({refs}), r as (select * from r0 {only}), lens as (select distinct length(v) as l from r where v <> ''),
sz as (select dep, count(*) as n from d group by dep), k as ({spans[side]}),
m as (select k.*, r.ref, left(k.v, pre) || case when pre > 0 and suf > 0 then '…' else '' end || right(k.v, suf) as txt from k join r on r.v = k.k and r.ref <> k.dep),
p as ({pick}), g as (select {group}, count(*) as matched, count(distinct k) as ks, min(txt) as lo, max(txt) as hi from p group by {group})
select g.dep, ref, '{side}' as side, {length} as affix_len, case when lo = hi then lo end as affix_text, n::bigint as dep_distinct, matched::bigint as matched, (n - matched)::bigint as missing, ks / n::double as retention
from g join sz on sz.dep = g.dep where n - matched <= {rate}::double * n and ks >= {retention} * n {"and lo = hi" if literal else ""} {best}"""


#: The grid of affix inclusions: (side, affix, key, dependent values, referenced values), as SQL that both engines run.
PADDED = "select lpad(cast(c_custkey as string), 9, '0') as v from {customer}"
GRID = {
    "suffix_constant_constant": ("select v || 'A0' as v from (" + PADDED + ") x", PADDED),
    "suffix_constant_variable": ("select cast(c_custkey as string) || 'A0' as v from {customer}", "select cast(c_custkey as string) as v from {customer}"),
    "suffix_variable_constant": ("select distinct o_orderpriority as v from {orders}", "select distinct cast(l_linenumber as string) as v from {lineitem}"),
    "suffix_variable_variable": ("select cast(c_custkey as string) || '.' || c_mktsegment as v from {customer}", "select cast(c_custkey as string) as v from {customer}"),
    "prefix_constant_constant": ("select c_name as v from {customer}", PADDED),
    "prefix_constant_variable": ("select n_name as v from {nation}", "select cast(n_nationkey as string) as v from {nation}"),
    "prefix_variable_constant": ("select 'customer#' || v as v from (" + PADDED + ") x union select 'supplier#' || lpad(cast(s_suppkey as string), 9, '0') from {supplier}", PADDED + " union select lpad(cast(s_suppkey as string), 9, '0') from {supplier}"),
    "prefix_variable_variable": ("select distinct url as v from {pages} where right(url, 1) between '0' and '9'", "select cast(doc_id as string) as v from {documents}"),
    "both_constant_constant": ("select 'REF:' || v || '/x' as v from (" + PADDED + ") x", PADDED),
    "both_constant_variable": ("select distinct props as v from {events}", "select cast(s_suppkey as string) as v from {supplier}"),
    "both_variable_constant": ("select distinct event_type || ':' || lpad(cast(user_id as string), 9, '0') || '/' || event_type as v from {events}", PADDED),
    "both_variable_variable": ("select distinct url as v from {pages}", "select cast(doc_id as string) as v from {documents}"),
}
GRID_RATE = 0.02


def plain_names(text: str) -> str:
    return text.replace("{", "").replace("}", "")


def grid_sql(cell: str, rate: float = 0.0) -> str:
    side, affix, key = cell.split("_")
    dep, ref = (plain_names(x) for x in GRID[cell])
    return affix_sql(f"select 'dep' as dep, v from ({dep}) q where v is not null", f"select 'ref' as ref, v from (select distinct v from ({ref}) q) where v is not null", side, affix, key=key, rate=rate)
