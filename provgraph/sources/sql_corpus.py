"""SQL statements over the given tables, with the flows each must have and no others.

A form is a statement with placeholders, its output columns, and its flows as
``outputs < sources how`` parted by ``|``: ``*`` means every output, ``how`` is a category of
the select clause, or ``filter`` or ``group``. Every form is used on three pairs of tables;
statements on nested columns stand by themselves. Expected flows are written down with the
forms, independently of how the extractor works.
"""

from __future__ import annotations

from pyspark.sql import SparkSession

#: Schemas the statements are resolved against; ``kept`` and ``daily`` are targets, ``visits`` is nested.
SCHEMAS = {
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "kept": "a double, b string",
    "daily": "a double, b string, day string",
    "visits": "id bigint, who struct<name:string,home:struct<city:string,zip:int>>, tags map<string,string>, items array<struct<sku:string,n:int>>, day string",
    "foo": "a int, b int, p string",
    "bar": "c int, p string",
}
#: Tables and columns that take the placeholders' places.
PAIRS = (
    {"t": "lineitem", "k": "l_orderkey", "x": "l_quantity", "y": "l_extendedprice", "s": "l_returnflag", "u": "orders", "j": "o_orderkey", "z": "o_totalprice", "w": "o_orderstatus"},
    {"t": "orders", "k": "o_custkey", "x": "o_totalprice", "y": "o_orderkey", "s": "o_orderpriority", "u": "customer", "j": "c_custkey", "z": "c_acctbal", "w": "c_mktsegment"},
    {"t": "customer", "k": "c_nationkey", "x": "c_acctbal", "y": "c_custkey", "s": "c_mktsegment", "u": "nation", "j": "n_nationkey", "z": "n_regionkey", "w": "n_name"},
)
#: Statement; outputs; flows. In flows ``x`` is the column {x} of {t}, and ``z`` that of {u}.
FORMS = (
    ("select {x} from {t}", "{x}", "{x} < x copy"),
    ("select {x} as a, {s} as b from {t}", "a b", "a < x copy | b < s copy"),
    ("select {x} + {y} as a from {t}", "a", "a < x y function"),
    ("select upper({s}) as a, length({s}) as b from {t}", "a b", "a b < s function"),
    ("select cast({x} as string) as a from {t}", "a", "a < x function"),
    ("select 1 as a, {s} as b from {t}", "a b", "b < s copy"),
    ("select concat({s}, '-', cast({y} as string)) as a from {t}", "a", "a < s y function"),
    ("select sum({x}) as a from {t}", "a", "a < x aggregate"),
    ("select count(*) as a from {t}", "a", ""),
    ("select count(distinct {s}) as a, max({x}) as b from {t}", "a b", "a < s aggregate | b < x aggregate"),
    ("select {s} as a, sum({x}) as b from {t} group by {s}", "a b", "a < s copy | b < x aggregate | * < s group"),
    ("select {s} as a, count(*) as b from {t} group by {s} having max({x}) > 3", "a b", "a < s copy | * < s group | * < x filter"),
    ("select sum({x} * {y}) as a from {t} group by {s}, {k}", "a", "a < x y aggregate | * < s k group"),
    ("select {x} as a from {t} where {s} = 'A'", "a", "a < x copy | * < s filter"),
    ("select {x} as a from {t} where {s} = 'A' and {y} between 1 and 9", "a", "a < x copy | * < s y filter"),
    ("select {x} as a from {t} where {s} is null or upper({s}) like 'B%'", "a", "a < x copy | * < s filter"),
    ("select f.{x} as a, g.{z} as b from {t} f join {u} g on f.{k} = g.{j}", "a b", "a < x copy | b < z copy | * < k j filter"),
    ("select f.{x} as a, g.{w} as b from {t} f left join {u} g on f.{k} = g.{j} and g.{w} > 'A'", "a b", "a < x copy | b < w copy | * < k j w filter"),
    ("select f.{x} as a from {t} f left semi join {u} g on f.{k} = g.{j}", "a", "a < x copy | * < k j filter"),
    ("select f.{x} as a from {t} f left anti join {u} g on f.{k} = g.{j}", "a", "a < x copy | * < k j filter"),
    ("select f.{s} as a, g.{s} as b from {t} f join {t} g on f.{k} = g.{y}", "a b", "a b < s copy | * < k y filter"),
    ("select f.a, g.b from (select {k} as i, {x} as a from {t}) f join (select {j} as i, {w} as b from {u}) g using (i)", "a b", "a < x copy | b < w copy | * < k j filter"),
    ("select f.{x} as a, g.{w} as b from {t} f, {u} g where f.{k} = g.{j}", "a b", "a < x copy | b < w copy | * < k j filter"),
    ("with f as (select {x} as a, {s} as b from {t}) select a, b from f", "a b", "a < x copy | b < s copy"),
    ("with f as (select {x} as a, {k} as i from {t}), g as (select f.a, h.{z} as b from f join {u} h on f.i = h.{j}) select a + b as c from g", "c", "c < x z function | * < k j filter"),
    ("with f as (select {s} as a from {t}) select p.a, q.a as b from f p join f q on p.a = q.a", "a b", "a b < s copy | * < s filter"),
    ("select a from (select {x} as a, {y} as b from {t}) where b > 2", "a", "a < x copy | * < y filter"),
    ("select {x} as a from {t} where {k} in (select {j} from {u} where {z} > 0)", "a", "a < x copy | * < k j z filter"),
    ("select {x} as a from {t} f where exists (select 1 from {u} g where g.{j} = f.{k})", "a", "a < x copy | * < k j filter"),
    ("select {x} as a from {t} f where not exists (select 1 from {u} g where g.{j} = f.{k} and g.{w} = 'A')", "a", "a < x copy | * < k j w filter"),
    ("select {s} as a, (select max({z}) from {u}) as b from {t}", "a b", "a < s copy | b < z aggregate"),
    ("select {s} as a, (select max(g.{z}) from {u} g where g.{j} = f.{k}) as b from {t} f", "a b", "a < s copy | b < z aggregate | b < k j filter"),
    ("select {x} as a from {t} where {x} > (select avg({z}) from {u})", "a", "a < x copy | * < x z filter"),
    ("select {s} as a from {t} union all select {w} from {u}", "a", "a < s w copy"),
    ("select {s} as a from {t} union select {w} from {u} where {z} > 1", "a", "a < s w copy | * < z filter"),
    ("select {s} as a from {t} intersect select {w} from {u}", "a", "a < s copy | * < w filter"),
    ("select {s} as a from {t} except select {w} from {u}", "a", "a < s copy | * < w filter"),
    ("select distinct {s} as a from {t}", "a", "a < s copy"),
    ("select {x} as a from {t} order by {y}", "a", "a < x copy"),
    ("select {x} as a from {t} order by {y} desc limit 5", "a", "a < x copy | * < y filter"),
    ("select {x} as a from {t} limit 5", "a", "a < x copy"),
    ("select case when {s} = 'A' then {x} else {y} end as a from {t}", "a", "a < x y function | a < s filter"),
    ("select case {s} when 'A' then 1 when 'B' then {x} end as a from {t}", "a", "a < x function | a < s filter"),
    ("select if({x} > 2, {s}, 'none') as a from {t}", "a", "a < s function | a < x filter"),
    ("select coalesce({s}, cast({x} as string), '?') as a from {t}", "a", "a < s x function"),
    ("select {s} as a, row_number() over (partition by {s} order by {x}) as b from {t}", "a b", "a < s copy | b < s x group"),
    ("select sum({x}) over (partition by {k} order by {y} rows between 2 preceding and current row) as a from {t}", "a", "a < x aggregate | a < k y group"),
    ("select lag({x}, 1) over (order by {y}) as a, rank() over (partition by {s} order by {k}) as b from {t}", "a b", "a < x aggregate | a < y group | b < s k group"),
    ("select a from (select {x} as a, row_number() over (partition by {s} order by {y}) as n from {t}) where n = 1", "a", "a < x copy | * < s y filter"),
    ("select a, count(*) as b from (select substr({s}, 1, 1) as a from {t}) group by a", "a b", "a < s function | * < s group"),
    ("select sum({x}) filter (where {s} = 'A') as a from {t}", "a", "a < x aggregate | a < s filter"),
    ("select {s} as a, {k} as b, sum({x}) as c from {t} group by rollup({s}, {k})", "a b c", "a < s copy | b < k copy | c < x aggregate | * < s k group"),
    ("select {s} as a, sum({x}) as b from {t} group by grouping sets (({s}), ())", "a b", "a < s copy | b < x aggregate | * < s group"),
    ("select * from (select {s} as b, {x} as v, {k} as i from {t}) pivot (sum(v) for b in ('A' as p, 'B' as q))", "i p q", "i < k copy | p q < x s aggregate | * < k s group"),
    ("select a, v from (select {s} as a, {x} as m, {x} * 2 as n from {t}) unpivot (v for c in (m, n))", "a v", "a < s copy | v < x copy | v < x function | * < x filter"),
    ("select f.{s} as a, h.b from {t} f, lateral (select max(g.{z}) as b from {u} g where g.{j} = f.{k}) h", "a b", "a < s copy | b < z aggregate | * < k j filter"),
    ("select {s} as a, v from {t} lateral view explode(split({s}, ',')) e as v", "a v", "a < s copy | v < s function"),
    ("with recursive r(a, n) as (select {s}, 1 from {t} union all select a, n + 1 from r where n < 4) select a from r", "a", "a < s copy"),
    ("insert into kept select {x}, {s} from {t}", "kept: a b", "a < x copy | b < s copy"),
    ("insert into kept (b, a) select {s}, {x} from {t} where {k} > 1", "kept: b a", "a < x copy | b < s copy | * < k filter"),
    ("insert overwrite kept select avg({x}), {s} from {t} group by {s}", "kept: a b", "a < x aggregate | b < s copy | * < s group"),
    ("insert overwrite daily partition (day = '2024-01-01') select {x}, {s} from {t}", "daily: a b", "a < x copy | b < s copy"),
    ("insert overwrite daily partition (day) select {x}, 'k', {s} from {t}", "daily: a b day", "a < x copy | day < s copy"),
    ("create table made using parquet as select {x} as a, lower({s}) as b from {t}", "made: a b", "a < x copy | b < s function"),
    ("create or replace view shown (p, q) as select {s}, count({x}) from {t} group by {s}", "shown: p q", "p < s copy | q < x aggregate | * < s group"),
    ("create temporary view shown as select {s} as p from {t} where {x} < 1", "shown: p", "p < s copy | * < x filter"),
)
#: Statements on nested columns, generators and the example at several granularities.
SINGLE = (
    ("select who.name as a, who.home.city as b from visits", "a b", "a < visits.who.name copy | b < visits.who.home.city copy"),
    ("select who as a from visits", "a", "a < visits.who copy"),
    ("select w.home.zip as a from (select who as w from visits)", "a", "a < visits.who.home.zip copy"),
    ("select upper(who.name) as a from visits where who.home.zip > 9", "a", "a < visits.who.name function | * < visits.who.home.zip filter"),
    ("select named_struct('i', id, 'n', who.name) as a from visits", "a.i a.n", "a.i < visits.id copy | a.n < visits.who.name copy"),
    ("select b.n as a from (select named_struct('i', id, 'n', who.name) as b from visits)", "a", "a < visits.who.name copy"),
    ("select struct(id, day) as a from visits", "a.id a.day", "a.id < visits.id copy | a.day < visits.day copy"),
    ("select tags['x'] as a from visits", "a", "a < visits.tags.x copy"),
    ("select tags['x'] as a from visits where tags['y'] = 'z'", "a", "a < visits.tags.x copy | * < visits.tags.y filter"),
    ("select map('p', day, 'q', who.name) as a from visits", "a.p a.q", "a.p < visits.day copy | a.q < visits.who.name copy"),
    ("select items[0].sku as a from visits", "a", "a < visits.items function"),
    ("select size(items) as a from visits", "a", "a < visits.items function"),
    ("select id as a, i.sku as b from visits lateral view explode(items) e as i", "a b", "a < visits.id copy | b < visits.items function"),
    ("select explode(tags) as (k, v) from visits", "k v", "k v < visits.tags function"),
    ("select sum(i.n) as a from visits lateral view explode(items) e as i group by day", "a", "a < visits.items aggregate | * < visits.day group"),
    ("select transform(items, i -> i.n + 1) as a from visits", "a", "a < visits.items function"),
    ("select a from values (1), (2) as v(a)", "a", ""),
    ("insert into bar (c, p) select a + b as c, p from foo where p = '2024-01-01'", "bar: c p", "c < foo.a foo.b function | p < foo.p copy | * < foo.p filter"),
)
#: What cannot be resolved is known between tables (confidence 3); what cannot be parsed is not known at all.
COARSE = (
    ("select nowhere.q from absent nowhere", "result", "absent"),
    ("insert into kept select q from absent", "kept", "absent"),
    ("create table made using parquet as select q from absent join missing on a = b", "made", "absent missing"),
    ("merge into kept using foo on kept.b = foo.p when matched then update set a = 1", "kept", "foo"),
    ("this is not a statement", "", ""),
)


def _expected(outputs: str, flows: str, source) -> list[tuple[str, str, str, str, str]]:
    """(target.column, source.column, clause, category, qi)."""
    target, _, names = outputs.rpartition(": ")
    columns, out = names.split(), []
    for flow in filter(None, map(str.strip, flows.split("|"))):
        into, _, rest = flow.partition(" < ")
        *sources, how = rest.split()
        clause, category = {"filter": ("filter", "other"), "group": ("group by", "other")}.get(how, ("select", how))
        # what decides on rows reaches a built column as a whole
        whole = list(dict.fromkeys(c.partition(".")[0] for c in columns))
        for name in whole if into == "*" else into.split():
            out += [(f"{target or 'result'}.{name}", source(s), clause, category, 1) for s in sources]
    return out


def corpus() -> list[tuple[str, str, list[tuple]]]:
    """(statement id, statement, expected flows) of all statements."""
    out = []
    for n, (sql, outputs, flows) in enumerate(FORMS):
        for p, pair in enumerate(PAIRS):
            place = lambda s, pair=pair: f"{pair['t'] if s in ('k', 'x', 'y', 's') else pair['u']}.{pair[s]}"
            into = "|".join(f"{side.format(**pair)} < {rest}" for side, rest in (f.split(" < ") for f in flows.split("|") if f.strip()))
            out.append((f"form{n:02}-{p}", sql.format(**pair), _expected(outputs.format(**pair), into, place)))
    out += [(f"single{n:02}", sql, _expected(outputs, flows, lambda s: s)) for n, (sql, outputs, flows) in enumerate(SINGLE)]
    out += [(f"coarse{n:02}", sql, [(target, s, "", "other", 3) for s in sources.split()]) for n, (sql, target, sources) in enumerate(COARSE)]
    return out


def session(spark: SparkSession) -> SparkSession:
    """A session of its own in which the tables of SCHEMAS exist, empty."""
    own = spark.newSession()
    for name, schema in SCHEMAS.items():
        own.createDataFrame([], schema).createOrReplaceTempView(name)
    return own
