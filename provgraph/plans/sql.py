"""DuckDB text of the fixtures that the oracles build on."""

from __future__ import annotations

GRAPH = """
li as (select l.*, p_brand || '/' || p_type as tbl, row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) as rn
       from lineitem l join part on p_partkey = l_partkey),
ord as (select o_orderkey as proc, cast(o_orderdate as date) as ds, cast(c_nationkey as bigint) as provider, o_orderpriority = '1-URGENT' as copied, c_mktsegment = 'MACHINERY' as trial,
        case when o_orderstatus = 'P' then 'half' when c_nationkey < 13 then 'column' else 'table' end as kind from orders join customer on c_custkey = o_custkey),
hop as (select a.l_orderkey as proc, a.l_partkey as src, b.l_partkey as dst, a.tbl as src_tbl, b.tbl as dst_tbl, cast(year(a.l_shipdate) as bigint) as src_per, cast(year(b.l_shipdate) as bigint) as dst_per,
        cast(b.l_shipdate as date) as dst_date, a.rn as rn, cast(case when b.l_discount <= 0.06 then 1 when b.l_discount <= 0.08 then 2 else 3 end as bigint) as qi,
        case b.l_returnflag when 'N' then 'copy' when 'R' then 'function' else 'aggregate' end as category, case b.l_linestatus when 'F' then 'select' else 'group by' end as clause,
        ds, provider, copied, trial, kind from li a join li b on b.l_orderkey = a.l_orderkey and b.rn = a.rn + 1 join ord on ord.proc = a.l_orderkey),
ce as (select * from hop where kind = 'column'),
te as (select proc, src_tbl as src, dst_tbl as dst, cast(3 as bigint) as qi, 'declared' as derivation, provider, ds from hop where kind = 'table'),
half as (select distinct l_orderkey as proc, ds, tbl as asset, case when rn % 2 = 1 then 'read' else 'write' end as access from li join ord on ord.proc = l_orderkey where kind = 'half'),
fan as (select proc, cast(sum(cast(access = 'read' as int)) as bigint) as n_read, cast(sum(cast(access = 'write' as int)) as bigint) as n_write from half group by proc),
st as (select r.proc, r.ds, r.asset as src, w.asset as dst, cast(4 as bigint) as qi from half r join half w on r.proc = w.proc and r.ds = w.ds where r.access = 'read' and w.access = 'write'),
tru as (select distinct proc, src_tbl as src, dst_tbl as dst from hop where kind = 'half' and rn % 2 = 1),
pr as (select distinct proc, src_tbl as tbl, src_per as per, copied from ce), pw as (select distinct proc, dst_tbl as tbl, dst_per as per from ce),
pp_all as (select pr.proc, pr.tbl as src, pr.per as src_part, pw.tbl as dst, pw.per as dst_part, copied from pr join pw on pr.proc = pw.proc),
pp as (select proc, src, src_part, dst, dst_part from pp_all where not copied or src_part = dst_part),
cp as (select ce.proc, ce.src as src_col, pp.src_part, ce.dst as dst_col, pp.dst_part, ce.qi, ce.category, ce.ds from ce join (select distinct * from pp) pp on pp.proc = ce.proc and pp.src = ce.src_tbl and pp.dst = ce.dst_tbl),
cp_all as (select ce.proc, ce.src as src_col, p.src_part, ce.dst as dst_col, p.dst_part from ce join (select distinct proc, src, src_part, dst, dst_part from pp_all) p on p.proc = ce.proc and p.src = ce.src_tbl and p.dst = ce.dst_tbl),
cont as (select p_partkey as child, p_brand || '/' || p_type as parent from part),
ev as (select user_id || '-' || cast(cast(ts as date) as varchar) as proc, json_extract_string(props, '$.k') as asset, case when event_type in ('view', 'click') then 'read' when event_type in ('purchase', 'signup') then 'write' end as access,
       ts, cast(ts as date) as ds, event_id, user_id from events)
"""


def graph(text: str) -> str:
    return f"with recursive {GRAPH} {text}"


def roots(n: int, where: str = "true", source: str = "ce") -> str:
    return f"(select src as node from (select distinct src from {source} where {where}) order by md5(cast(src as varchar)), src limit {n})"


def reach(where: str, n: int, hops: int = 10, source: str = "ce", a: str = "src", b: str = "dst", name: str = "rch", start: str | None = None) -> str:
    return f"""{name}(node, hop) as (select node, 0 from {start or roots(n)} union select e.{b}, hop + 1 from {name} join (select distinct {a}, {b} from {source} where {where}) e on e.{a} = {name}.node where hop < {hops})"""
