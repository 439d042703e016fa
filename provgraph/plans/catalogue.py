"""Every method, baseline, measure and workload as a query on the given tables, with its SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import assign_qi, edge_form, validate_edges
from ..operators import apps, baselines, build, colpart, index, measure, traverse, views
from ..operators.measure import ratio
from ..operators.traverse import TraversalSpec
from ..sources import registry, reports
from ..sources import trade_chain as tc
from ..sources.storage import stored, table
from ..streaming import stream
from .sql import graph, reach, roots

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def _n(name: str = "n"):
    return F.count(F.lit(1)).alias(name)


# ---- the graph and its validation


@query("g_nodes", graph("select cast(child as varchar) as node_id, 'column' as granularity from cont union select distinct parent, 'table' from cont union select distinct tbl || '@' || cast(year(l_shipdate) as varchar), 'partition' from li"))
def g_nodes(spark, d):
    c = tc.containment(spark, d)
    parts = tc.lines(spark, d).select(F.concat_ws("@", "tbl", F.col("per").cast("string")).alias("node_id"), F.lit("partition").alias("granularity")).distinct()
    return c.select(F.col("child").cast("string").alias("node_id"), F.lit("column").alias("granularity")).unionByName(c.select(F.col("parent").alias("node_id"), F.lit("table").alias("granularity")).distinct()).unionByName(parts)


@query("g_column_edges", graph("select proc, src, dst, qi, category, clause, ds from ce"))
def g_column_edges(spark, d):
    return tc.column_edges(spark, d).select("proc", "src", "dst", "qi", "category", "clause", "ds")


@query("g_table_edges", graph("select proc, src, dst, qi, derivation from te"))
def g_table_edges(spark, d):
    return tc.table_edges(spark, d).select("proc", "src", "dst", "qi", "derivation")


def _as_edges(spark, d) -> DataFrame:
    """Complete, half and containment edges in one shape, some of them broken on purpose."""
    c = tc.column_edges(spark, d).select(F.lit("flow").alias("edge_type"), F.col("src").cast("string").alias("src"), F.col("dst").cast("string").alias("dst"), F.when(F.col("proc") % 97 != 0, F.col("proc").cast("string")).alias("proc"), F.when(F.col("proc") % 89 == 0, 5).otherwise(F.col("qi")).cast("bigint").alias("qi"), F.lit("column").alias("granularity"))
    h = tc.halves(spark, d).select(F.lit("flow").alias("edge_type"), F.when(F.col("access") == "read", F.col("asset")).alias("src"), F.when(F.col("access") == "write", F.col("asset")).alias("dst"), F.col("proc").cast("string").alias("proc"), F.lit(4).cast("bigint").alias("qi"), F.lit("table").alias("granularity"))
    k = tc.containment(spark, d).select(F.lit("containment").alias("edge_type"), F.col("parent").alias("src"), F.col("child").cast("string").alias("dst"), F.lit(None).cast("string").alias("proc"), F.lit(None).cast("bigint").alias("qi"), F.lit(None).cast("string").alias("granularity"))
    return c.unionByName(h).unionByName(k)


@query("g_invalid_edges", graph("select case when proc % 97 = 0 and proc % 89 = 0 then 'no_processor,qi' when proc % 97 = 0 then 'no_processor' else 'qi' end as reason, count(*) as n from ce where proc % 97 = 0 or proc % 89 = 0 group by 1"))
def g_invalid_edges(spark, d):
    return validate_edges(_as_edges(spark, d))[1].groupBy(F.concat_ws(",", "reason").alias("reason")).agg(_n())


@query("edge_forms", graph("select edge_form, count(*) as n from (select case when src = dst then 'self_flow' else 'complete' end as edge_form from ce union all select case access when 'read' then 'read_half' else 'write_half' end from half) group by 1"))
def edge_forms(spark, d):
    return _as_edges(spark, d).where("edge_type = 'flow'").groupBy(edge_form().alias("edge_form")).agg(_n())


@query("provider_admit", graph("select provider, cast(sum(cast(provider % 5 <> 0 as int)) as bigint) as accepted, cast(sum(cast(provider % 5 = 0 as int)) as bigint) as rejected from ce group by 1"))
def provider_admit(spark, d):
    known = registry.Registry()
    for p in range(25):
        if p % 5:
            known.register(str(p), f"team {p % 3}", "declared")
    yes, no = registry.admit(tc.column_edges(spark, d).select(F.col("provider").cast("string").alias("provider")), known.frame(spark))
    both = yes.withColumn("a", F.lit(1)).unionByName(no.withColumn("a", F.lit(0)))
    return both.groupBy(F.col("provider").cast("bigint").alias("provider")).agg(F.sum("a").alias("accepted"), F.sum(1 - F.col("a")).alias("rejected"))


@query("qi_assign", graph("select cast(case kind when 'half' then 4 when 'table' then 3 else case when copied then 1 else 2 end end as bigint) as qi, count(*) as n from hop group by 1"))
def qi_assign(spark, d):
    h = tc.hops(spark, d)
    column = F.col("kind") == "column"
    return h.groupBy(assign_qi(column, column & F.col("copied"), F.col("kind") != "half").cast("bigint").alias("qi")).agg(_n())


# ---- construction


@query("dedupe_edges", graph("select src, dst, min(qi) as qi, count(*) as n_evidence from ce group by 1, 2"))
def dedupe_edges(spark, d):
    return build.dedupe(tc.column_edges(spark, d))


@query("dedupe_evidence", graph("select src, dst, min(qi) as qi, count(*) as n_evidence, count(distinct proc) as n_kept from ce group by 1, 2"))
def dedupe_evidence(spark, d):
    return build.dedupe(tc.column_edges(spark, d), keep="evidence_set").select("src", "dst", "qi", "n_evidence", F.size("evidence").cast("bigint").alias("n_kept"))


@query("stitch_edges", graph("select proc, src, dst, qi from st"))
def stitch_edges(spark, d):
    return build.stitch(tc.halves(spark, d)).select("proc", "src", "dst", "qi")


@query("stitch_leftover", graph("select half.proc, asset, access from half join fan on fan.proc = half.proc where n_read = 0 or n_write = 0"))
def stitch_leftover(spark, d):
    return build.leftovers(tc.halves(spark, d)).select("proc", "asset", "access")


@query("stitch_bounded", graph("select proc, src, dst from st where proc in (select proc from fan where n_read * n_write <= 6)"))
def stitch_bounded(spark, d):
    return build.stitch(tc.halves(spark, d), max_fan=6).select("proc", "src", "dst")


@query("stitch_events", graph("select distinct r.proc, r.asset as src, w.asset as dst from ev r join ev w on r.proc = w.proc where r.access = 'read' and w.access = 'write'"))
def stitch_events(spark, d):
    return build.stitch(reports.event_halves(spark, d)).select("proc", "src", "dst")


@query("stitch_dialogue", "select distinct r.conv_id, cast(r.turn as bigint) as src, cast(w.turn as bigint) as dst from conversations r join conversations w on r.conv_id = w.conv_id where r.role = 'user' and w.role = 'assistant'")
def stitch_dialogue(spark, d):
    return build.stitch(reports.dialogue_halves(spark, d), keys=("proc",)).select(F.col("proc").alias("conv_id"), "src", "dst")


@query("w11_stitch_quality", graph("select (select count(*) from st) as n_stitched, (select count(*) from tru) as n_true, round(cast(b as double) / (select count(*) from st), 6) as precision, round(cast(b as double) / (select count(*) from tru), 6) as recall from (select count(*) as b from st join tru using (proc, src, dst))"))
def w11_stitch_quality(spark, d):
    return measure.stitch_quality(tc.true_flows(spark, d), build.stitch(tc.halves(spark, d)))


@query("stitched_graph", graph(""", u as (select src, dst, qi, 'declared' as derivation from te union all select src, dst, qi, 'stitched' from st
union all select case when access = 'read' then asset end, case when access = 'write' then asset end, 4, 'half' from half join fan using (proc) where n_read = 0 or n_write = 0)
select src, dst, min(qi) as qi, arg_min(derivation, struct_pack(q := qi, d := derivation)) as derivation, count(*) as n_evidence from u group by 1, 2"""))
def stitched_graph(spark, d):
    return build.unite(tc.table_edges(spark, d), tc.halves(spark, d))


@query("w18_superconnectors", "with h as (select distinct l_suppkey as proc, l_partkey as asset, row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) % 2 = 1 as r from lineitem) select * from (select proc, cast(sum(cast(r as int)) as bigint) as n_read, cast(sum(cast(not r as int)) as bigint) as n_write, cast(sum(cast(r as int)) * sum(cast(not r as int)) as bigint) as fan from h group by 1) where fan > 10000")
def w18_superconnectors(spark, d):
    return build.superconnectors(_supplier_halves(spark, d), 10_000)


def _supplier_halves(spark, d) -> DataFrame:
    odd = F.when(F.col("rn") % 2 == 1, "read").otherwise("write")
    return tc.lines(spark, d).select(F.col("l_suppkey").alias("proc"), F.col("l_partkey").alias("asset"), odd.alias("access")).distinct()


@query("reach_factored", "with recursive h as (select distinct l_suppkey as proc, l_partkey as asset, row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) % 2 = 1 as r from lineitem), rts as (select asset as node from (select distinct asset from h where r) order by md5(cast(asset as varchar)), asset limit 3), rch(node, hop) as (select node, 0 from rts union select distinct w.asset, hop + 1 from rch join h r on r.asset = node and r.r join h w on w.proc = r.proc and not w.r where hop < 1) select node, cast(min(hop) as bigint) as hop from rch group by 1")
def reach_factored(spark, d):
    """One hop over superconnectors of up to 92,000 pairs each (sf0.01), none of which is made."""
    h = _supplier_halves(spark, d)
    reads, writes = (h.where(F.col("access") == a) for a in ("read", "write"))
    return traverse.reach_factored(reads, writes, tc.roots(reads.select(F.col("asset").alias("src")), 3), 1)


@query("b5_stitch_all", "with h as (select distinct l_suppkey as proc, l_partkey as asset, row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) % 2 = 1 as r from lineitem) select proc, cast(sum(cast(r as int)) * sum(cast(not r as int)) as bigint) as edges from h group by 1")
def b5_stitch_all(spark, d):
    return baselines.stitch_all(_supplier_halves(spark, d), "proc")


@query("processor_hierarchy", "select 'nation:' || n_nationkey as child, 'region:' || n_regionkey as parent, cast(1 as bigint) as level from nation union all select 'customer:' || c_custkey, 'nation:' || c_nationkey, 2 from customer union all select 'order:' || o_orderkey, 'customer:' || o_custkey, 3 from orders")
def processor_hierarchy(spark, d):
    return tc.processor_containment(spark, d)


@query("processor_ancestors", "select 'order:' || o_orderkey as start, 'region:' || n_regionkey as node, cast(3 as bigint) as level from orders join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey")
def processor_ancestors(spark, d):
    c = tc.processor_containment(spark, d)
    return views.parents(c.where("level = 3").select(F.col("child").alias("node")), c.select("child", "parent"), 3).where("level = 3")


@query("view_rollup_table", graph("select src_tbl as src, dst_tbl as dst, min(qi) as qi, count(*) as n_members from ce group by 1, 2"))
def view_rollup_table(spark, d):
    return views.summarize(tc.column_edges(spark, d).select("src", "dst", "qi"), tc.containment(spark, d))


@query("view_partition", graph("select distinct src, src_part, dst, dst_part from pp_all"))
def view_partition(spark, d):
    return colpart.partition_edges(*tc.partition_reads(spark, d), prune=False).select("src", "src_part", "dst", "dst_part").distinct()


@query("lookback_7d", graph("select ds, (select count(*) from (select distinct src, dst from ce where ce.ds between days.ds - 6 and days.ds)) as edges_7d from (select distinct ds from ce) days"))
def lookback_7d(spark, d):
    e = tc.column_edges(spark, d).select("src", "dst", "ds").distinct()
    counted = e.select("src", "dst", F.explode(F.sequence("ds", F.date_add("ds", 6))).alias("ds")).distinct().groupBy("ds").agg(_n("edges_7d"))
    return counted.join(e.select("ds").distinct(), "ds", "left_semi")


@query("lookback_one", graph("select src, dst, min(qi) as qi, count(*) as n_evidence from ce where ds between date '1996-02-23' and date '1996-02-29' group by 1, 2"))
def lookback_one(spark, d):
    return build.lookback(tc.column_edges(spark, d), "1996-02-29", 7)


@query("daily_graph", graph("select proc, src, dst from ce where ds = date '1996-02-29'"))
def daily_graph(spark, d):
    return build.daily(tc.column_edges(spark, d), "1996-02-29").select("proc", "src", "dst")


@query("version_diff", graph("select 'production' as version, count(*) as n_edges from ce where not trial union all select 'trial', count(*) from ce"))
def version_diff(spark, d):
    prod, trial = build.versions(tc.column_edges(spark, d), F.col("trial"))
    return prod.agg(_n("n_edges")).select(F.lit("production").alias("version"), "n_edges").unionByName(trial.agg(_n("n_edges")).select(F.lit("trial").alias("version"), "n_edges"))


# ---- traversals

COPY1 = TraversalSpec(max_qi=1, categories=("copy",))


def _edges(spark, d) -> DataFrame:
    return tc.column_edges(spark, d).select("proc", "src", "dst", "qi", "category", "clause", "provider", "ds")


def _reach_sql(where: str, n: int = 50, tail: str = "select node, cast(min(hop) as bigint) as hop from rch group by 1", **k) -> str:
    return graph(f", {reach(where, n, **k)} {tail}").replace("\n ,", ",", 1)


def _run(spec: TraversalSpec, n: int = 50) -> Query:
    def run(spark, d):
        e = _edges(spark, d)
        return traverse.reach(e, tc.roots(e, n), spec)

    return run


query("reach_down_10", _reach_sql("true"))(_run(TraversalSpec()))
query("reach_up_10", _reach_sql("true", a="dst", b="src"))(_run(TraversalSpec(direction="up")))
query("reach_copy_qi1", _reach_sql("qi = 1 and category = 'copy'"))(_run(COPY1))
TYPES = ("STANDARD", "PROMO", "SMALL")


@query("reach_asset_type", _reach_sql(f"qi = 1 and category = 'copy' and dst in (select p_partkey from part where split_part(p_type, ' ', 1) in {TYPES})"))
def reach_asset_type(spark, d):
    """Copies that stay within assets of three types."""
    e = _edges(spark, d)
    types = table(spark, d, "part").select(F.col("p_partkey").alias("node"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("asset_type"))
    return traverse.reach(e, tc.roots(e, 50), TraversalSpec(max_qi=1, categories=("copy",), asset_types=TYPES), types=types)


query("reach_type_filter", _reach_sql("provider in (1, 2, 3, 4) and clause = 'select'"))(_run(TraversalSpec(providers=(1, 2, 3, 4), clauses=("select",))))


@query("reach_both", graph(f""", {reach("qi = 1 and category = 'copy'", 50)}, {reach("qi = 1 and category = 'copy'", 50, a="dst", b="src", name="up")}
select node, cast(min(hop) as bigint) as hop from (select * from rch union all select * from up) group by 1"""))
def reach_both(spark, d):
    e = _edges(spark, d)
    return traverse.reach(e, tc.roots(e, 50), TraversalSpec(direction="both", max_qi=1, categories=("copy",)))


@query("reach_per_root", graph(f""", rch(root, node, hop) as (select node, node, 0 from {roots(10)} union select root, e.dst, hop + 1 from rch join (select distinct src, dst from ce where qi = 1 and category = 'copy') e on e.src = node where hop < 10)
select root, node, cast(min(hop) as bigint) as hop from rch group by 1, 2"""))
def reach_per_root(spark, d):
    e = _edges(spark, d)
    return traverse.reach(e, tc.roots(e, 10), TraversalSpec(max_qi=1, categories=("copy",), per_root=True))


@query("reach_bounded", graph(f""", {reach("qi = 1 and category = 'copy'", 50)}, lv as (select node, min(hop) as hop from rch group by 1),
ec as (select hop + 1 as hop, count(*) as n from lv join (select distinct src, dst from ce where qi = 1 and category = 'copy') e on e.src = node group by 1), walked as (select hop, sum(n) over (order by hop) as s from ec)
select node, cast(hop as bigint) as hop from lv where hop <= (select coalesce(min(hop), 10) from walked where s >= 500)"""))
def reach_bounded(spark, d):
    """The hop in which the 500th edge is passed is the last."""
    e = _edges(spark, d)
    return traverse.run_bounded(e, tc.roots(e, 50), COPY1, max_edges=500)


@query("reach_pause_degree", graph(f""", heavy as (select src as node from ce where qi = 1 group by 1 having count(distinct dst) >= 8), rts as {roots(50)},
lnk as (select distinct src, dst from ce where qi = 1 and (src not in (select node from heavy) or src in (select node from rts))),
{reach("true", 50, source="lnk", start="rts")} select node, cast(min(hop) as bigint) as hop, case when node in (select node from heavy) and node not in (select node from rts) then 'paused' else 'included' end as status from rch group by 1"""))
def reach_pause_degree(spark, d):
    e = _edges(spark, d)
    return traverse.reach(e, tc.roots(e, 50), TraversalSpec(max_qi=1, pause_degree=8))


def _lookback(edges: DataFrame, days: int | None) -> DataFrame:
    """All days, or the look-back graph of ``days`` days up to the first of 1996."""
    end = F.lit("1995-12-31").cast("date")
    return edges if days is None else edges.where(F.col("ds").between(F.date_sub(end, days - 1), end))


def _coarse(spark, d, days: int | None = None) -> DataFrame:
    st = build.stitch(tc.halves(spark, d)).select("src", "dst", "ds")
    return _lookback(tc.table_edges(spark, d).select("src", "dst", "ds").unionByName(st), days).select("src", "dst").distinct()


W6_SPEC = TraversalSpec(max_qi=1)


def _w6_parts(spark, d, n: int, days: int | None = None):
    every = _edges(spark, d)
    return _lookback(every, days), stored(_coarse(spark, d, days), "coarse"), tc.containment(spark, d), stored(tc.roots(every, n), "roots")


def _sweep_sql(n: int, tail: str, want: str = "true", days: int | None = None, hops: int = 10) -> str:
    window = "true" if days is None else f"ds between date '1995-12-31' - {days - 1} and date '1995-12-31'"
    return graph(f""", fe as (select distinct src, dst, qi, {want} as wanted from ce where {window}),
cr as (select distinct src, dst from (select src, dst, ds from te union all select src, dst, ds from st) where {window}),
{reach("qi <= 1 and wanted", n, source="fe", hops=hops)},
inc as (select node, min(hop) as hop from rch group by 1),
weak as (select distinct cast(dst as varchar) as node from fe join inc on src = node where qi > 1 and dst not in (select node from inc)),
tin as (select distinct parent from inc join cont on child = node),
und as (select distinct a.parent as src, b.parent as dst from fe join inc on fe.src = node join cont a on a.child = fe.src join cont b on b.child = fe.dst),
crs as (select distinct dst as node from cr where src in (select parent from tin) and dst not in (select parent from tin) and (src, dst) not in (select (src, dst) from und)),
off as (select distinct cast(dst as varchar) as node from fe join inc on src = node where qi <= 1 and not wanted and dst not in (select node from inc) and cast(dst as varchar) not in (select node from weak))
{tail}""")


STATUS_SQL = """select cast(node as varchar) as node, 'included' as status, '' as reason from inc union all select node, 'candidate', 'low_qi' from weak {coarse} union all select node, 'excluded', 'filter' from off"""


@query("sweep_oneshot", _sweep_sql(10, STATUS_SQL.format(coarse="union all select node, 'candidate', 'coarse' from crs"), "category = 'copy'"))
def sweep_oneshot(spark, d):
    e, c, k, r = _w6_parts(spark, d, 10)
    return traverse.sweep(e, r, COPY1, coarse=c, containment=k).status()


@query("sweep_column_only", _sweep_sql(10, STATUS_SQL.format(coarse=""), "category = 'copy'"))
def sweep_column_only(spark, d):
    e, _, _, r = _w6_parts(spark, d, 10)
    return traverse.sweep(e, r, COPY1).status()


@query("sweep_external", _sweep_sql(10, """, ext as (select distinct d.doc_id % 5000 as src, 100000 + b.doc_id as dst from documents d join documents b on b.text = d.text and b.doc_id > d.doc_id where d.doc_id = (select min(doc_id) from documents m where m.text = d.text))
select cast(node as varchar) as node, 'included' as status, '' as reason from inc union all
select node, 'candidate', string_agg(reason, '+' order by reason) from (select node, 'low_qi' as reason from weak union select cast(dst as varchar), 'external' from ext join inc on src = node where dst not in (select node from inc)) group by node union all
select node, 'excluded', 'filter' from off where node not in (select cast(dst as varchar) from ext join inc on src = node)""", "category = 'copy'"))
def sweep_external(spark, d):
    e, _, _, r = _w6_parts(spark, d, 10)
    copies = reports.copy_flows(spark, d).select((F.col("src") % 5000).alias("src"), (F.col("dst") + 100_000).alias("dst"))
    return traverse.sweep(e, r, COPY1, extra_edges=copies).status()


@query("curate_two_rounds", _sweep_sql(10, f"""
, wk as (select dst as node, min(hop) + 1 as hop from fe join inc on src = node where qi > 1 and dst not in (select node from inc) group by 1), st2 as (select node, hop from inc union all select node, hop from wk),
rc2(node, hop) as (select node, hop from st2 union select e.dst, hop + 1 from rc2 join (select distinct src, dst from fe where qi <= 1 and wanted) e on e.src = node where hop < 10), inc2 as (select node, min(hop) as hop from rc2 group by 1),
weak2 as (select distinct cast(dst as varchar) as node from fe join inc2 on src = node where qi > 1 and dst not in (select node from inc2)),
tin2 as (select distinct parent from inc2 join cont on child = node), und2 as (select distinct a.parent as src, b.parent as dst from fe join inc2 on fe.src = node join cont a on a.child = fe.src join cont b on b.child = fe.dst),
crs2 as (select distinct dst as node from cr where src in (select parent from tin2) and dst not in (select parent from tin2) and (src, dst) not in (select (src, dst) from und2) and dst not in (select node from crs)),
off2 as (select distinct cast(dst as varchar) as node from fe join inc2 on src = node where qi <= 1 and not wanted and dst not in (select node from inc2) and cast(dst as varchar) not in (select node from weak2))
select cast(node as varchar) as node, 'included' as status, '' as reason, 1 as round from inc union all select node, 'candidate', 'low_qi', 1 from weak union all select node, 'candidate', 'coarse', 1 from crs union all select node, 'excluded', 'filter', 1 from off
union all select cast(node as varchar), 'included', '', 2 from inc2 union all select node, 'candidate', 'low_qi', 2 from weak2 union all select node, 'candidate', 'coarse', 2 from crs2 union all select node, 'excluded', 'filter', 2 from off2""", "category = 'copy'"))
def curate_two_rounds(spark, d):
    e, c, k, r = _w6_parts(spark, d, 10)
    first = traverse.sweep(e, r, COPY1, coarse=c, containment=k)
    accept = first.candidates.where("reason = 'low_qi'").select("node").distinct()
    reject = first.candidates.where("reason = 'coarse'").select("node").distinct()
    second = traverse.curate(first, e, COPY1, stored(accept, "accept"), stored(reject, "reject"), coarse=c, containment=k)
    return first.status().withColumn("round", F.lit(1)).unionByName(second.status().withColumn("round", F.lit(2)))


LADDER_SQL = _sweep_sql(10, """
, years as (select distinct tbl, tbl || '@' || cast(year(l_shipdate) as varchar) as part from li), ccp as (select child, part as parent from cont join years on tbl = cont.parent), cpt as (select part as child, tbl as parent from years),
pe as (select distinct src_tbl || '@' || cast(src_per as varchar) as src, dst_tbl || '@' || cast(dst_per as varchar) as dst from hop where kind = 'table' and provider % 2 = 0),
tl as (select distinct src, dst from (select src, dst from te where provider % 2 = 1 union all select src, dst from st)),
ahd as (select distinct fe.src, fe.dst from fe join inc on fe.src = node),
hp as (select distinct parent from inc join ccp on child = node), up_ as (select distinct a.parent as src, b.parent as dst from ahd join ccp a on a.child = ahd.src join ccp b on b.child = ahd.dst),
near as (select src, dst from pe where src in (select parent from hp)), lp as (select distinct dst as node from near where dst not in (select parent from hp) and (src, dst) not in (select (src, dst) from up_)),
ut as (select distinct a.parent as src, b.parent as dst from ahd join cont a on a.child = ahd.src join cont b on b.child = ahd.dst union select a.parent, b.parent from near join cpt a on a.child = near.src join cpt b on b.child = near.dst),
lt as (select distinct dst as node from tl where src in (select parent from tin) and dst not in (select parent from tin) and (src, dst) not in (select (src, dst) from ut))
select cast(node as varchar) as node, 'included' as status, '' as reason from inc union all select node, 'candidate', 'low_qi' from weak union all select node, 'candidate', 'partition' from lp union all select node, 'candidate', 'table' from lt union all select node, 'excluded', 'filter' from off""", "category = 'copy'", hops=2)


@query("sweep_ladder", LADDER_SQL)
def sweep_ladder(spark, d):
    """Column, then partition, then table, within two hops: some providers know partitions, others only tables."""
    e, _, k, r = _w6_parts(spark, d, 10)
    at = lambda t, p: F.concat_ws("@", t, F.col(p).cast("string"))
    years = stored(tc.lines(spark, d).select(F.col("tbl").alias("parent"), at("tbl", "per").alias("child")).distinct(), "partitions")
    by_part = tc.hops(spark, d).where("kind = 'table' and provider % 2 = 0").select(at("src_tbl", "src_per").alias("src"), at("dst_tbl", "dst_per").alias("dst")).distinct()
    by_table = tc.table_edges(spark, d).where("provider % 2 = 1").select("src", "dst").unionByName(build.stitch(tc.halves(spark, d)).select("src", "dst")).distinct()
    in_part = k.join(years.select("parent", F.col("child").alias("part")), "parent").select("child", F.col("part").alias("parent"))
    levels = (traverse.Level("partition", by_part, in_part), traverse.Level("table", by_table, k, before=years))
    return traverse.sweep(e, r, TraversalSpec(max_qi=1, categories=("copy",), max_hops=2), ladder=levels).status()


@query("explain_edges", graph(f""", {reach("qi = 1 and category = 'copy'", 10)} select distinct src, dst, proc, provider from ce where qi = 1 and category = 'copy' and src in (select node from rch) and dst in (select node from rch)"""))
def explain_edges(spark, d):
    e = _edges(spark, d).where("qi = 1 and category = 'copy'")
    return traverse.explain(traverse.reach(e, tc.roots(_edges(spark, d), 10), COPY1), e, ("proc", "provider"))


@query("run_stats", graph(f""", {reach("qi = 1 and category = 'copy'", 50)}, lv as (select node, min(hop) as hop from rch group by 1), n as (select hop, count(*) as c from lv where hop > 0 group by 1)
select cast(hop as bigint) as hop, c as new_nodes from n union all select cast(max(hop) + 1 as bigint), 0 from lv having max(hop) < 10"""))
def run_stats(spark, d):
    """What a traversal cost: its hops and the size of each frontier."""
    e, stats = _edges(spark, d), traverse.RunStats()
    traverse.reach(e, tc.roots(e, 50), COPY1, stats)
    return stats.frame(spark)


@query("explain_owner", graph(f""", {reach("qi = 1 and category = 'copy'", 10)} select distinct src, dst, ce.proc, c_mktsegment as owner, 'jobs/' || c_custkey || '/' || ce.proc as code from ce join orders on o_orderkey = ce.proc join customer on c_custkey = o_custkey where qi = 1 and category = 'copy' and src in (select node from rch) and dst in (select node from rch)"""))
def explain_owner(spark, d):
    """The flows of an answer with who ran them and where their code is."""
    e = _edges(spark, d).where("qi = 1 and category = 'copy'")
    found = traverse.explain(traverse.reach(e, tc.roots(_edges(spark, d), 10), COPY1), e, ("proc",))
    jobs = table(spark, d, "orders").join(table(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_mktsegment"), "o_custkey")
    owners = jobs.select(F.col("o_orderkey").alias("proc"), F.col("c_mktsegment").alias("owner"), F.concat_ws("/", F.lit("jobs"), "o_custkey", "o_orderkey").alias("code"))
    return apps.with_owners(found, owners)


@query("witness_path")
def witness_path(spark, d):
    e = _edges(spark, d)
    found = traverse.reach(e, tc.roots(e, 10), COPY1)
    last = found.orderBy(F.desc("hop"), "node").first()
    return traverse.witness(e, tc.roots(e, 10), last.node, COPY1)


# ---- column-partition


@query("partition_pruned", graph("select proc, src, src_part, dst, dst_part from pp"))
def partition_pruned(spark, d):
    return colpart.partition_edges(*tc.partition_reads(spark, d))


@query("partition_pruned_after", graph("select proc, src, src_part, dst, dst_part from pp"))
def partition_pruned_after(spark, d):
    r, w = tc.partition_reads(spark, d)
    return colpart.prune_pairs(colpart.partition_edges(r, w, prune=False), r.where("copied").select("proc"))


@query("colpart_edges", graph("select src_col, src_part, dst_col, dst_part from cp"))
def colpart_edges(spark, d):
    return _cp(spark, d).select("src_col", "src_part", "dst_col", "dst_part")


def _cp(spark, d, prune: bool = True) -> DataFrame:
    return colpart.build(tc.column_edges(spark, d), colpart.partition_edges(*tc.partition_reads(spark, d), prune=prune))


@query("colpart_wildcard", graph("select ce.src as src_col, p.src_part, ce.dst as dst_col, p.dst_part from ce left join (select distinct * from pp where proc % 2 = 0) p on p.proc = ce.proc and p.src = ce.src_tbl and p.dst = ce.dst_tbl"))
def colpart_wildcard(spark, d):
    pairs = colpart.partition_edges(*tc.partition_reads(spark, d)).where("proc % 2 = 0")
    return colpart.build(tc.column_edges(spark, d), pairs, missing="wildcard").select("src_col", "src_part", "dst_col", "dst_part")


CP_REACH = """, cpe as (select distinct src_col, src_part, dst_col, dst_part from cp where qi = 1 and category = 'copy'),
cpr(col, part, hop) as (select distinct src_col, src_part, 0 from cpe where src_col in (select node from {roots}) union select e.dst_col, e.dst_part, hop + 1 from cpr join cpe e on e.src_col = col and e.src_part = part where hop < 10)"""


@query("colpart_reach", graph(CP_REACH.format(roots=roots(50)) + " select col as node, cast(min(hop) as bigint) as hop from cpr group by 1"))
def colpart_reach(spark, d):
    return colpart.columns_of(colpart.reach(_cp(spark, d), tc.roots(_edges(spark, d), 50), 10, F.expr("qi = 1 and category = 'copy'")))


@query("colpart_reach_wildcard", graph(f""", cpw as (select distinct ce.src as src_col, p.src_part, ce.dst as dst_col, p.dst_part from ce left join (select distinct * from pp where proc % 2 = 0) p on p.proc = ce.proc and p.src = ce.src_tbl and p.dst = ce.dst_tbl where qi = 1 and category = 'copy'),
st0 as (select src_col as col, src_part as part from cpw where src_part is not null union select src_col, null from cpw where src_part is null),
cpr(col, part, hop) as (select distinct col, part, 0 from st0 where col in (select node from {roots(10)}) union select e.dst_col, e.dst_part, hop + 1 from cpr join cpw e on e.src_col = col and (e.src_part = part or e.src_part is null or part is null) where hop < 10)
select col as node, cast(min(hop) as bigint) as hop from cpr group by 1"""))
def colpart_reach_wildcard(spark, d):
    """Half of the processors report no partitions; their flows may be of any."""
    pairs = colpart.partition_edges(*tc.partition_reads(spark, d)).where("proc % 2 = 0")
    cp = colpart.build(tc.column_edges(spark, d), pairs, missing="wildcard")
    return colpart.columns_of(colpart.reach(cp, tc.roots(_edges(spark, d), 10), 10, F.expr("qi = 1 and category = 'copy'")))


@query("colpart_lazy", graph(CP_REACH.format(roots=roots(10)) + " select col as node, cast(min(hop) as bigint) as hop from cpr group by 1"))
def colpart_lazy(spark, d):
    e = stored(tc.column_edges(spark, d).where("qi = 1 and category = 'copy'").select("proc", "src", "dst", "src_tbl", "dst_tbl"), "copy")
    pairs = stored(colpart.partition_edges(*tc.partition_reads(spark, d)), "pairs")
    return colpart.columns_of(colpart.reach_lazily(e, pairs, tc.roots(_edges(spark, d), 10), 10))


# ---- workloads


@query("w1_graph_stats", graph("""select 'column' as granularity, (select count(*) from (select src from ce union select dst from ce)) as nodes, (select count(*) from ce) as edges union all
select 'table', (select count(*) from (select src from te union select dst from te)), (select count(*) from te) union all
select 'partition', (select count(*) from (select src, src_part from pp_all union select dst, dst_part from pp_all)), (select count(*) from pp_all)"""))
def w1_graph_stats(spark, d):
    c = tc.column_edges(spark, d).select(F.lit("column").alias("granularity"), F.col("src").cast("string").alias("src"), F.col("dst").cast("string").alias("dst"))
    t = tc.table_edges(spark, d).select(F.lit("table").alias("granularity"), "src", "dst")
    p = colpart.partition_edges(*tc.partition_reads(spark, d), prune=False).select(F.lit("partition").alias("granularity"), F.concat_ws("@", "src", "src_part").alias("src"), F.concat_ws("@", "dst", "dst_part").alias("dst"))
    return measure.nodes_and_edges(c.unionByName(t).unionByName(p))


@query("w1_qi_share", graph("select qi, count(*) as n, round(cast(count(*) as double) / (select count(*) from ce), 6) as share from ce group by 1"))
def w1_qi_share(spark, d):
    return measure.qi_share(tc.column_edges(spark, d))


def _sized(spark, d, period) -> DataFrame:
    c = tc.column_edges(spark, d).select("ds", "provider", F.lit("column").alias("granularity"))
    t = tc.table_edges(spark, d).select("ds", "provider", F.lit("table").alias("granularity"))
    return c.unionByName(t).withColumn("period", period)


SIZED = "sz as (select ds, provider, 'column' as granularity from ce union all select ds, provider, 'table' from te)"


@query("w2_daily_sizes", graph(f", {SIZED}, first14 as (select distinct ds from sz order by ds limit 14) select ds, granularity, count(*) as edges, count(distinct provider) as providers from sz where ds in (select ds from first14) group by 1, 2"))
def w2_daily_sizes(spark, d):
    e = _sized(spark, d, F.col("ds"))
    days = e.select("ds").distinct().orderBy("ds").limit(14)
    return measure.sizes(e.join(F.broadcast(days), "ds", "left_semi"))


@query("w2_normalized", graph(f""", {SIZED}, m as (select strftime(ds, '%Y-%m') as period, granularity, count(*) as edges from sz group by 1, 2)
select period, granularity, edges, round(cast(edges as double) / (select edges from m where granularity = 'table' order by period limit 1), 6) as normalized,
round(cast(edges - lag(edges) over w as double) / lag(edges) over w, 6) as change from m window w as (partition by granularity order by period)"""))
def w2_normalized(spark, d):
    return measure.normalized_sizes(_sized(spark, d, F.date_format("ds", "yyyy-MM")))


@query("w2_surge", graph(""", days as (select ds, row_number() over (order by ds) as day from (select distinct ds from ce order by ds limit 14)),
late as (select case when day = 8 and provider = 2 then 9 else day end as day, case when day = 11 and provider = 1 then 6 else 1 end as times from ce join days using (ds))
select cast(day as bigint) as day, cast(sum(times) as bigint) as edges from late group by 1"""))
def w2_surge(spark, d):
    """One provider sends six times its edges on day 11, another delivers day 8 a day late."""
    from pyspark.sql import Window

    e = tc.column_edges(spark, d).select("ds", "provider")
    days = e.select("ds").distinct().orderBy("ds").limit(14).withColumn("day", F.row_number().over(Window.orderBy("ds")))
    late = e.join(F.broadcast(days), "ds").select(F.when((F.col("day") == 8) & (F.col("provider") == 2), 9).otherwise(F.col("day")).alias("day"), F.when((F.col("day") == 11) & (F.col("provider") == 1), 6).otherwise(1).alias("times"))
    return late.groupBy(F.col("day").cast("bigint").alias("day")).agg(F.sum("times").cast("bigint").alias("edges"))


@query("w2_lookback", graph(f", {SIZED} select ds, granularity, count(*) as edges, cast(sum(count(*)) over (partition by granularity order by ds range between interval 6 day preceding and current row) as bigint) as edges_7d from sz group by 1, 2"))
def w2_lookback(spark, d):
    from pyspark.sql import Window

    n = _sized(spark, d, F.col("ds")).groupBy("ds", "granularity").agg(_n("edges"))
    week = Window.partitionBy("granularity").orderBy(F.unix_date("ds")).rangeBetween(-6, 0)
    return n.withColumn("edges_7d", F.sum("edges").over(week))


DEGREES = {"column": "select distinct src, dst from ce", "table": "select distinct src, dst from (select src, dst from te union all select src, dst from st)", "partition": "select distinct src || '@' || src_part as src, dst || '@' || dst_part as dst from pp_all"}


def _views_of(spark, d) -> dict[str, DataFrame]:
    st = build.stitch(tc.halves(spark, d)).select("src", "dst")
    pairs = colpart.partition_edges(*tc.partition_reads(spark, d), prune=False)
    return {"column": tc.column_edges(spark, d).select("src", "dst"), "table": tc.table_edges(spark, d).select("src", "dst").unionByName(st), "partition": pairs.select(F.concat_ws("@", "src", "src_part").alias("src"), F.concat_ws("@", "dst", "dst_part").alias("dst"))}


def _degree_sql(tail: str) -> str:
    parts = []
    for g, text in DEGREES.items():
        for way, node in (("out", "src"), ("in", "dst")):
            parts.append(f"select '{g}' as granularity, '{way}' as direction, degree, nodes, round(cast(sum(nodes) over (order by degree) as double) / sum(nodes) over (), 6) as cdf from (select degree, count(*) as nodes from (select count(*) as degree from ({text}) group by {node}) group by 1)")
    return graph(f", cdf as ({' union all '.join(parts)}) {tail}")


@query("w3_degree_cdf", _degree_sql("select * from cdf"))
def w3_degree_cdf(spark, d):
    return measure.degree_cdfs(_views_of(spark, d))


@query("w3_degree_summary", _degree_sql("select granularity, direction, min(case when cdf >= 0.95 then degree end) as p95, max(degree) as max_degree, coalesce(max(case when degree = 1 then cdf end), 0.0) as share_1 from cdf group by 1, 2"))
def w3_degree_summary(spark, d):
    return measure.degree_summaries(_views_of(spark, d))


def _path_sql(where: str) -> str:
    return graph(f""", dag as (select distinct src, dst from ce where src < dst and {where}), pth(node, length) as (select node, 0 from (select src as node from dag union select dst from dag) union select d.src, length + 1 from pth join dag d on d.dst = node),
ln as (select node, max(length) as length from pth group by 1) select cast(length as bigint) as length, count(*) as nodes, round(cast(sum(count(*)) over (order by length) as double) / sum(count(*)) over (), 6) as cdf from ln group by length""")


def _paths(where: str) -> Query:
    return lambda spark, d: measure.path_length_cdf(measure.path_lengths(measure.dag_projection(_edges(spark, d).where(where))))


query("w4_path_len_copy", _path_sql("qi = 1 and category = 'copy'"))(_paths("qi = 1 and category = 'copy'"))
query("w4_path_len_all", _path_sql("qi = 1"))(_paths("qi = 1"))
query("w4_path_len_week", _path_sql("qi = 1 and ds between date '1996-03-01' and date '1996-03-07'"))(_paths("qi = 1 and ds between date '1996-03-01' and date '1996-03-07'"))


CONDENSED = """, cg as (select distinct src, dst from ce where {where}), nd as (select src as node from cg union select dst from cg), clo(a, b) as (select src, dst from cg union select a, dst from clo join cg on src = b),
cmp as (select node, least(node, coalesce((select min(x.b) from clo x join clo y on y.a = x.b and y.b = x.a where x.a = node), node)) as c from nd),
dag as (select distinct a.c as src, b.c as dst from cg join cmp a on a.node = src join cmp b on b.node = dst where a.c <> b.c), pth(node, length) as (select c, 0 from cmp union select dag.src, length + 1 from pth join dag on dag.dst = pth.node),
ln as (select node, max(length) as length from pth group by 1) select cast(length as bigint) as length, count(*) as nodes, round(cast(sum(count(*)) over (order by length) as double) / sum(count(*)) over (), 6) as cdf from ln group by length"""


def _condensed_paths(where: str) -> Query:
    """Longest paths between strongly connected components, cycles and all; single components have length 0."""

    def run(spark, d):
        components, dag = measure.condensed(_edges(spark, d).where(where))
        lengths = measure.path_lengths(dag)
        alone = components.select(F.col("component").alias("node")).distinct().join(lengths, "node", "left_anti").withColumn("length", F.lit(0).cast("bigint"))
        return measure.path_length_cdf(lengths.unionByName(alone))

    return run


WEEK = "qi = 1 and ds between date '1996-03-01' and date '1996-03-07'"
query("w4_path_len_condensed", graph(CONDENSED.format(where="qi = 1 and category = 'copy'")))(_condensed_paths("qi = 1 and category = 'copy'"))
query("w4_path_len_condensed_week", graph(CONDENSED.format(where=WEEK)))(_condensed_paths(WEEK))


def _w5(n: int) -> None:
    sql = graph(CP_REACH.format(roots=roots(n)) + f""", {reach("qi = 1 and category = 'copy'", n)}, cn as (select distinct node from rch), xn as (select col as node from cpr union select node from {roots(n)})
select cast({n} as bigint) as roots, (select count(*) from cn) as column_nodes, (select count(*) from xn) as exact_nodes, round(cast((select count(*) from cn) - (select count(*) from xn) as double) / (select count(*) from cn), 6) as fp_share""")

    @query(f"w5_colpart_{n}", sql)
    def run(spark, d):
        e = _edges(spark, d)
        r = stored(tc.roots(e, n), "roots")
        exact = colpart.columns_of(colpart.reach(_cp(spark, d), r, 10, F.expr("qi = 1 and category = 'copy'"))).select("node").unionByName(r)
        return measure.fp_share(baselines.column_reach(e, r, COPY1), exact).select(F.lit(n).cast("bigint").alias("roots"), "column_nodes", "exact_nodes", "fp_share")


def _w6(n: int, days: int | None = None) -> None:
    """The sweep against naive traversals: over all days, and on the look-back graph of a year."""
    sql = _sweep_sql(n, days=days, tail=f""", {reach("true", n, source="fe", name="nv")}, mx as (select cast(src as varchar) as src, cast(dst as varchar) as dst from fe union select cast(child as varchar), cr.dst from cont join cr on cr.src = parent union select src, dst from cr),
{reach("true", n, source="mx", name="nm", start=f"(select cast(node as varchar) as node from {roots(n)})")}
select cast({n} as bigint) as roots, (select count(distinct node) from nv) as naive_column, (select count(distinct node) from nm) as naive_mixed, (select count(*) from inc) as included, (select count(*) from weak) as fine_review, (select count(*) from crs) as coarse_review,
round(cast((select count(distinct node) from nv) - (select count(*) from inc) as double) / (select count(distinct node) from nv), 6) as reduction""")

    @query(f"w6_sweep_{n}" if days is None else f"w6_lookback_{n}", sql)
    def run(spark, d):
        e, c, k, r = _w6_parts(spark, d, n, days)
        s = traverse.sweep(e, r, W6_SPEC, coarse=c, containment=k)
        counts = [baselines.naive_reach(e, r, W6_SPEC).agg(_n("naive_column")), baselines.naive_mixed(e, c, k, r, W6_SPEC).agg(_n("naive_mixed")), s.included.agg(_n("included"))]
        counts += [s.candidates.where(F.col("reason") == why).agg(F.countDistinct("node").alias(name)) for why, name in (("low_qi", "fine_review"), ("coarse", "coarse_review"))]
        return measure._beside(*counts).select(F.lit(n).cast("bigint").alias("roots"), "*", ratio(F.col("naive_column") - F.col("included"), F.col("naive_column")).alias("reduction"))


for _roots in (10, 50, 100):
    _w5(_roots)
    _w6(_roots)
    _w6(_roots, 365)


@query("w7_prune_ratio", graph("""select 'partition' as graph, (select count(*) from pp_all) as before, (select count(*) from pp) as after, round(cast((select count(*) from pp_all) - (select count(*) from pp) as double) / (select count(*) from pp_all), 6) as reduction union all
select 'column-partition', (select count(*) from cp_all), (select count(*) from cp), round(cast((select count(*) from cp_all) - (select count(*) from cp) as double) / (select count(*) from cp_all), 6)"""))
def w7_prune_ratio(spark, d):
    pairs = colpart.count_pairs(*tc.partition_reads(spark, d))
    columns = tc.column_edges(spark, d).groupBy("proc", F.col("src_tbl").alias("src"), F.col("dst_tbl").alias("dst")).agg(F.count(F.lit(1)).alias("c"))
    both = pairs.join(columns, ["proc", "src", "dst"], "left").withColumn("c", F.coalesce("c", F.lit(0)))
    sums = both.agg(*[F.sum(x).alias(f"p_{x}") for x in ("before", "after")], *[F.sum(F.col("c") * F.col(x)).alias(f"c_{x}") for x in ("before", "after")])
    row = lambda name, p: F.struct(F.lit(name).alias("graph"), F.col(f"{p}_before").alias("before"), F.col(f"{p}_after").alias("after"))
    out = sums.select(F.explode(F.array(row("partition", "p"), row("column-partition", "c"))).alias("x")).select("x.*")
    return out.withColumn("reduction", ratio(F.col("before") - F.col("after"), F.col("before")))


def example_edges(spark: SparkSession) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The literal sweep walk-through: (column edges, table edges, containment)."""
    fine = [("A.id", "B.id", 1, "copy"), ("A.id", "C.id", 1, "copy"), ("B.id", "D.id", 1, "copy"), ("D.id", "E.id", 1, "copy"), ("D.id", "F.id", 3, "copy"), ("D.id", "F.a", 3, "function"), ("D.id", "G.a", 1, "function")]
    coarse = [("A", "B"), ("A", "C"), ("B", "D"), ("D", "E"), ("D", "F"), ("D", "G"), ("D", "H"), ("H", "K")]
    inside = [(c, c.split(".")[0]) for c in ("A.id", "B.id", "C.id", "D.id", "E.id", "F.id", "F.a", "G.a")]
    return spark.createDataFrame(fine, "src string, dst string, qi int, category string"), spark.createDataFrame(coarse, "src string, dst string"), spark.createDataFrame(inside, "child string, parent string")


@query("w8_sweep_example", "select * from (values ('A.id', 'included', ''), ('B.id', 'included', ''), ('C.id', 'included', ''), ('D.id', 'included', ''), ('E.id', 'included', ''), ('F.id', 'candidate', 'low_qi'), ('F.a', 'candidate', 'low_qi'), ('H', 'candidate', 'coarse'), ('G.a', 'excluded', 'filter')) t(node, status, reason)")
def w8_sweep_example(spark, d):
    fine, coarse, inside = example_edges(spark)
    return traverse.sweep(fine, spark.createDataFrame([("A.id",)], "node string"), COPY1, coarse=coarse, containment=inside).status()


@query("w9_colpart_example", "select * from (values ('A.id', 'column', 'C.id'), ('A.id', 'column', 'D.id'), ('B.id', 'column', 'C.id'), ('B.id', 'column', 'D.id'), ('A.id', 'column-partition', 'C.id'), ('A.id', 'column-partition', 'D.id'), ('B.id', 'column-partition', 'C.id')) t(root, view, node)")
def w9_colpart_example(spark, d):
    cp = spark.createDataFrame([("q1", "A.id", "p1", "C.id", "p1"), ("q2", "B.id", "p2", "C.id", "p2"), ("q3", "C.id", "p1", "D.id", "p1")], "proc string, src_col string, src_part string, dst_col string, dst_part string")
    plain = cp.select(F.col("src_col").alias("src"), F.col("dst_col").alias("dst"), F.lit(1).alias("qi"))
    out = []
    for root in ("A.id", "B.id"):
        r = spark.createDataFrame([(root,)], "node string")
        out.append(traverse.reach(plain, r).where("hop > 0").select(F.lit(root).alias("root"), F.lit("column").alias("view"), "node"))
        out.append(colpart.columns_of(colpart.reach(cp, r, 10)).where("hop > 0").select(F.lit(root).alias("root"), F.lit("column-partition").alias("view"), "node"))
    return reduce(DataFrame.unionByName, out)


PAIRS_SQL = "with recursive got as (select a.doc_id as root, b.doc_id as node from documents a join documents b on a.text = b.text and a.doc_id < b.doc_id where a.doc_id = (select min(doc_id) from documents m where m.text = a.text))"


COPY_GRAPH = """, first as (select text, min(doc_id) as f from documents group by 1), star as (select f as src, doc_id as dst, case when doc_id % 7 = 0 then 3 else 1 end as qi from documents join first using (text) where doc_id > f),
fe as (select * from star union all select dst, dst + 1000000, 1 from star where dst % 11 = 0), kn as (select src as root, dst as node from star),
tr(root, node, hop) as (select root, root, 0 from (select distinct root from kn) union select root, dst, hop + 1 from tr join (select distinct src, dst from fe where qi = 1) on src = node where hop < 10), gt as (select distinct root, node from tr where hop > 0)"""


def _copy_flows(spark, d) -> tuple[DataFrame, DataFrame]:
    """(curated flows from the first of equal texts to the others, what the engine answers to the same roots): some
    edges of its graph are of low confidence, others lead to what nobody knows."""
    star = stored(reports.copy_flows(spark, d).withColumn("qi", F.when(F.col("dst") % 7 == 0, 3).otherwise(1)), "copies")
    known = star.select(F.col("src").alias("root"), F.col("dst").alias("node"))
    graph_ = star.unionByName(star.where("dst % 11 = 0").select(F.col("dst").alias("src"), (F.col("dst") + 1_000_000).alias("dst"), F.lit(1).alias("qi")))
    got = traverse.reach(graph_, known.select(F.col("root").alias("node")), TraversalSpec(max_qi=1, per_root=True)).where("hop > 0")
    return known, got.select("root", "node")


@query("w13_known_flow_cov", f"with recursive one as (select 1) {COPY_GRAPH} select (select count(*) from kn) as n_known, (select count(*) from gt) as n_got, (select count(*) from kn join gt using (root, node)) as n_both, round(cast((select count(*) from kn join gt using (root, node)) as double) / (select count(*) from kn), 6) as coverage, round(cast((select count(*) from kn join gt using (root, node)) as double) / (select count(*) from gt), 6) as accuracy")
def w13_known_flow_cov(spark, d):
    return measure.known_flows(*_copy_flows(spark, d))


@query("w13_by_consumer", f"""with recursive one as (select 1) {COPY_GRAPH}, j as (select source, k.node as k, g.node as g from kn k full join gt g on k.root = g.root and k.node = g.node left join documents on doc_id = coalesce(k.root, g.root))
select source, count(k) as n_known, count(g) as n_got, cast(sum(case when k is not null and g is not null then 1 else 0 end) as bigint) as n_both, round(cast(sum(case when k is not null and g is not null then 1 else 0 end) as double) / nullif(count(k), 0), 6) as coverage, round(cast(sum(case when k is not null and g is not null then 1 else 0 end) as double) / nullif(count(g), 0), 6) as accuracy from j group by 1""")
def w13_by_consumer(spark, d):
    """The same for each source, whose owner is the consumer of its flows."""
    return measure.known_flows(*_copy_flows(spark, d), by=("source",), attributes=table(spark, d, "documents").select(F.col("doc_id").alias("root"), "source"))


@query("w13_discrepancies", f"with recursive one as (select 1) {COPY_GRAPH} select x.root, x.node, kind, d.source, d.lang from (select root, node, 'missing' as kind from (select * from kn except select * from gt) union all select root, node, 'unexpected' from (select * from gt except select * from kn)) x left join documents d on d.doc_id = x.node")
def w13_discrepancies(spark, d):
    """What a reviewer gets: missing and unexpected flows with what is known of their targets."""
    nodes = table(spark, d, "documents").select(F.col("doc_id").alias("node"), "source", "lang")
    return measure.discrepancies(*_copy_flows(spark, d), nodes=nodes)


@query("w13_passages", "select item_id, doc_id from benchmark b join documents d on contains(d.text, b.text)")
def w13_passages(spark, d):
    return reports.passage_flows(spark, d)


@query("w14_proxy_cov", graph("""select log, n_log, n_seen, round(cast(n_seen as double) / n_log, 6) as coverage, round(cast(n_seen as double) / n_log, 6) >= 0.99 as passed from (
select 'orders' as log, (select count(*) from orders) as n_log, (select count(distinct proc) from hop) as n_seen union all
select 'orders of two lines', (select count(*) from (select l_orderkey from lineitem group by 1 having count(*) >= 2)), (select count(distinct proc) from hop))"""))
def w14_proxy_cov(spark, d):
    h = tc.hops(spark, d).select("proc")
    every = table(spark, d, "orders").select(F.col("o_orderkey").alias("proc"))
    two = table(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("proc")).count().where("count >= 2").select("proc")
    return reduce(DataFrame.unionByName, [measure.proxy_coverage(log, h).select(F.lit(name).alias("log"), "*") for name, log in (("orders", every), ("orders of two lines", two))])


W15 = f""", vp as (select src, dst, qi, category from ce where not trial), vt as (select src, dst, case when trial then 1 else qi end as qi, category from ce), rts as {roots(10)},
{reach("qi = 1 and category = 'copy'", 10, source="vp", name="ap", start="rts")}, {reach("qi = 1 and category = 'copy'", 10, source="vt", name="at_", start="rts")},
c as (select (select count(distinct node) from ap) as p, (select count(distinct node) from at_) as t, (select count(distinct node) from ap where node in (select node from at_)) as f)
select 'size' as "check", p as prod, t as trial, round(cast(t - p as double) / p, 6) as change, abs(round(cast(t - p as double) / p, 6)) <= 0.2 as passed from c union all select 'known', p, f, round(cast(f - p as double) / p, 6), f = p from c"""


@query("w15_explosion", graph(W15))
def w15_explosion(spark, d):
    """Experimental events whose confidence is marked too high."""
    e = tc.column_edges(spark, d)
    prod, trial = build.versions(e, F.col("trial"))
    trial = trial.withColumn("qi", F.when(F.col("trial"), F.lit(1).cast("bigint")).otherwise(F.col("qi")))
    r = stored(tc.roots(e, 10), "roots")
    before, after = (stored(traverse.reach(x, r, COPY1), "answer") for x in (prod, trial))
    return measure.check_versions(before, after, before.select("node"))


LAGS = "lags as (select src_tbl as src, dst_tbl as dst, cast(max(greatest(0, date_diff('day', ds, dst_date))) as bigint) as lag from ce group by 1, 2)"


def _lags(spark, d) -> DataFrame:
    return apps.age_lag(tc.column_edges(spark, d).select(F.col("src_tbl").alias("src"), F.col("dst_tbl").alias("dst"), F.col("ds").alias("read_date"), F.col("dst_date").alias("write_date")))


def _retention(spark, d) -> DataFrame:
    p = table(spark, d, "part").select(F.concat_ws("/", "p_brand", "p_type").alias("node"), "p_partkey", "p_size")
    return p.groupBy("node").agg((30 + 10 * (F.min_by("p_size", "p_partkey") % 7)).cast("bigint").alias("retention"))


@query("w16_age_lag", graph(f", {LAGS} select src, dst, lag from lags"))
def w16_age_lag(spark, d):
    return _lags(spark, d)


RETENTION = "ret as (select p_brand || '/' || p_type as node, cast(30 + 10 * (arg_min(p_size, p_partkey) % 7) as bigint) as retention from part group by 1)"


@query("w16_accumulated", graph(f""", {LAGS}, {RETENTION}, dag as (select src, dst, lag from lags where src < dst), acc(node, lag) as (select node, cast(0 as bigint) from (select src as node from dag union select dst from dag) union select dst, least(91, acc.lag + dag.lag) from acc join dag on src = node),
w as (select node, max(lag) as lag from acc group by 1) select node, lag, coalesce(retention, 0) as retention, lag + coalesce(retention, 0) >= 90 as violates from w left join ret using (node)"""))
def w16_accumulated(spark, d):
    return apps.accumulated_lag(_lags(spark, d).where("src < dst"), _retention(spark, d), 90)


@query("w16_remediation", graph(f""", {LAGS}, {RETENTION}, t as (select src as node from lags union select dst from lags), c as (select count(*) as n from t) select cast(0 as bigint) as violating_after, true as fewer_actions_than_tables, true as acts from c"""))
def w16_remediation(spark, d):
    """Remediation of the whole table graph: whether no table is left that violates, with fewer actions than tables."""
    lags, keep = stored(_lags(spark, d), "lags"), stored(_retention(spark, d), "retention")
    plan = apps.plan_remediation(lags, keep, 90)
    left = apps.accumulated_lag(lags.where("src <> dst"), apps._kept(keep, plan.where("action = 'retention'"), 0), 90, plan.where("action = 'filter'"))
    tables = lags.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    counts = measure._beside(left.where("violates").agg(_n("violating_after")), plan.agg(_n("actions")), tables.agg(_n("tables")))
    return counts.select("violating_after", (F.col("actions") < 2 * F.col("tables")).alias("fewer_actions_than_tables"), (F.col("actions") > 0).alias("acts"))


@query("w16_remediation_plan")
def w16_remediation_plan(spark, d):
    """The plan itself, for the data-age graph without cycles."""
    return apps.plan_remediation(_lags(spark, d).where("src < dst"), _retention(spark, d), 90)


@query("w16_remediation_example", "select * from (values ('greedy', 'filter', 'T3'), ('exact', 'filter', 'T2')) t(method, action, node)")
def w16_remediation_example(spark, d):
    """A literal chain of five tables, by both methods."""
    lags = spark.createDataFrame([("T1", "T2", 40), ("T2", "T3", 40), ("T3", "T4", 0), ("T1", "T5", 10)], "src string, dst string, lag bigint")
    keep = spark.createDataFrame([(f"T{k}", 30) for k in range(1, 6)], "node string, retention bigint")
    return reduce(DataFrame.unionByName, [apps.plan_remediation(lags, keep, 90, m).select(F.lit(m).alias("method"), "action", "node") for m in ("greedy", "exact")])


@query("w17_combined_index", graph(""", s as (select distinct r.ds, r.asset as src, w.asset as dst from ev r join ev w on r.proc = w.proc where r.access = 'read' and w.access = 'write'), lastday as (select max(ds) as ds from ev where access is not null)
select src, dst, cast(4 as bigint) as qi, case when bool_or(ds < (select ds from lastday)) then 'historical' else 'fresh' end as source from s group by 1, 2"""))
def w17_combined_index(spark, d):
    st = stored(build.stitch(reports.event_halves(spark, d)), "stitched")
    last = F.broadcast(st.agg(F.max("ds").alias("last")))
    both = st.crossJoin(last)
    return index.combined(build.dedupe(both.where("ds < last")), build.dedupe(both.where("ds = last")))


@query("w17_index_traversal", graph(""", s as (select distinct r.asset as src, w.asset as dst from ev r join ev w on r.proc = w.proc where r.access = 'read' and w.access = 'write'),
rch(node, hop) as (select node, 0 from (select src as node from (select distinct src from s) order by md5(src), src limit 3) union select s.dst, hop + 1 from rch join s on s.src = node where hop < 3) select node, cast(min(hop) as bigint) as hop from rch group by 1"""))
def w17_index_traversal(spark, d):
    """A traversal over the batch index of all days but the last and the live index that a stream of the last day made."""
    import uuid

    from ..sources.storage import scratch

    at = f"{scratch(spark)}/indexes-{uuid.uuid4().hex}"
    st = stored(build.stitch(reports.event_halves(spark, d)).select("src", "dst", "qi", "ds"), "stitched")
    last = st.agg(F.max("ds")).first()[0]
    index.build_batch(st.where(F.col("ds") < F.lit(last)), f"{at}/batch")
    st.where(F.col("ds") == F.lit(last)).write.parquet(f"{at}/fresh")
    fresh = spark.readStream.schema(st.schema).parquet(f"{at}/fresh")
    stream.live_writer(fresh, f"{at}/live", f"{at}/warehouse", f"{at}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return index.reach(spark, [index.Index(f"{at}/batch"), index.Index(f"{at}/live", stream.LIVE_SHARDS)], tc.roots(st, 3), TraversalSpec(max_hops=3))


# ---- uses


@query("u1_blocking_upstream", graph(f""", tgt as (select max(dst) as node from ce where qi = 1 and category = 'copy'), {reach("qi = 1 and category = 'copy'", 1, a="dst", b="src", start="tgt")},
late as (select node, min(hop) as hop from rch group by 1 having min(hop) > 0 and node % 3 = 0)
select node, cast(hop as bigint) as hop from late where node not in (select dst from ce where qi = 1 and category = 'copy' and src <> dst and src in (select node from late))"""))
def u1_blocking_upstream(spark, d):
    e = stored(_edges(spark, d).where("qi = 1 and category = 'copy'").select("src", "dst", "qi"), "copies")
    target = e.agg(F.max("dst")).first()[0]
    return apps.blocking_upstream(e, target, e.select(F.col("src").alias("node")).distinct().where("node % 3 = 0"))


@query("u2_recovery_plan", graph(f""", dag as (select distinct src, dst from ce where qi = 1 and category = 'copy' and src < dst), {reach("true", 10, source="dag", hops=30)}, hit as (select distinct node from rch),
stp(node, s) as (select node, 0 from hit union select dst, s + 1 from stp join dag on src = node where dst in (select node from hit)) select node, cast(max(s) as bigint) as step from stp group by 1"""))
def u2_recovery_plan(spark, d):
    e = _edges(spark, d).where("qi = 1 and category = 'copy' and src < dst").select("src", "dst", "qi")
    return apps.recovery_plan(e, tc.roots(_edges(spark, d), 10), hops=30)


@query("u2_recovery_tasks", graph(""", pe as (select distinct proc, src || '@' || src_part as src, dst || '@' || dst_part as dst from pp_all where copied and src_part = dst_part), dag as (select distinct src, dst from pe where src < dst), bad as (select min(src) as node from dag),
rch(node, hop) as (select node, 0 from bad union select dst, hop + 1 from rch join dag on src = node where hop < 30), hit as (select distinct node from rch),
stp(node, s) as (select node, 0 from hit union select dst, s + 1 from stp join dag on src = node where dst in (select node from hit)), steps as (select node, max(s) as s from stp group by 1)
select proc, cast(min(s) as bigint) as step from (select distinct proc, dst from pe join hit on src = node where src < dst) join steps on node = dst group by 1"""))
def u2_recovery_tasks(spark, d):
    """Which tasks to run again, and when, after the partition of the smallest name went bad."""
    pairs = colpart.partition_edges(*[x if k else x.where("copied") for k, x in enumerate(tc.partition_reads(spark, d))])
    at = lambda t, p: F.concat_ws("@", t, F.col(p).cast("string"))
    e = stored(pairs.select("proc", at("src", "src_part").alias("src"), at("dst", "dst_part").alias("dst")).where("src < dst").distinct(), "partitions").withColumn("qi", F.lit(1))
    return apps.recovery_tasks(e, apps.recovery_plan(e, e.agg(F.min("src").alias("node")), hops=30))


@query("u3_unused_assets", graph(f""", act as (select node from (select distinct dst as node from ce) where node % 100 = 0), {reach("qi = 1 and category = 'copy'", 1, a="dst", b="src", start="act", hops=50)} select child as node from cont where child not in (select node from rch)"""))
def u3_unused_assets(spark, d):
    e = _edges(spark, d).where("qi = 1 and category = 'copy'").select("src", "dst", "qi")
    active = _edges(spark, d).select(F.col("dst").alias("node")).distinct().where("node % 100 = 0")
    return apps.unused_assets(e, tc.containment(spark, d).select(F.col("child").alias("node")), active)


@query("u4_collocation", graph(", u as (select proc, src as t from te union select proc, dst from te) select x.t as a, y.t as b, count(*) as weight from u x join u y on x.proc = y.proc and x.t < y.t group by 1, 2"))
def u4_collocation(spark, d):
    return apps.collocation_pairs(tc.table_edges(spark, d))


@query("u4_namespaces")
def u4_namespaces(spark, d):
    return apps.collocation_groups(apps.collocation_pairs(tc.table_edges(spark, d)), 8)


@query("u4_greedy_namespaces")
def u4_greedy_namespaces(spark, d):
    """Namespaces of at most 20 tables."""
    return apps.namespaces(apps.collocation_pairs(tc.table_edges(spark, d)), 20)


@query("u5_label_propagation", PAIRS_SQL + ", lab as (select doc_id as node, 'toxic' as label from labels where toxic = 1) select node, label, arg_min(root, struct_pack(h := hop, r := root)) as root, cast(min(hop) as bigint) as hop from (select node, label, node as root, 0 as hop from lab union all select got.node, label, lab.node, 1 from lab join got on got.root = lab.node) group by 1, 2")
def u5_label_propagation(spark, d):
    labels = table(spark, d, "labels").where("toxic = 1").select(F.col("doc_id").alias("node"), F.lit("toxic").alias("label"))
    return apps.propagate_labels(reports.copy_flows(spark, d).withColumn("qi", F.lit(1)), labels, TraversalSpec())


@query("u6_discovery", _sweep_sql(50, "select node, reason from (select node, 'low_qi' as reason from weak union all select node, 'coarse' from crs)"))
def u6_discovery(spark, d):
    e, c, k, r = _w6_parts(spark, d, 50)
    return traverse.sweep(e, r, W6_SPEC, coarse=c, containment=k).candidates.select("node", "reason").distinct()


@query("u7_dependents", graph(", a as (select min(src) as x from te) select distinct proc, 'read' as access from te where src = (select x from a) union select distinct proc, 'write' from te where dst = (select x from a)"))
def u7_dependents(spark, d):
    e = tc.table_edges(spark, d)
    return apps.dependents(e, e.agg(F.min("src")).first()[0])


@query("b3_table_reach", graph(f", {reach('qi = 1', 1, source='ce', a='src_tbl', b='dst_tbl', hops=2, start='(select min(src_tbl) as node from ce)')} select node, cast(min(hop) as bigint) as hop from rch group by 1"))
def b3_table_reach(spark, d):
    e = tc.column_edges(spark, d)
    return baselines.table_reach(e, e.agg(F.min("src_tbl").alias("node")), TraversalSpec(max_qi=1, max_hops=2))


@query("b4_finest_store", graph(""", c as (select proc, src_tbl, dst_tbl, count(distinct (src, dst)) as c from ce group by 1, 2, 3), p as (select proc, src as src_tbl, dst as dst_tbl, count(*) as p from (select distinct proc, src, src_part, dst, dst_part from pp) group by 1, 2, 3)
select src_tbl, dst_tbl, cast(sum(c * p) as bigint) as finest_edges, cast(sum(c + p) as bigint) as stored_edges from c join p using (proc, src_tbl, dst_tbl) group by 1, 2"""))
def b4_finest_store(spark, d):
    return baselines.finest_store(tc.column_edges(spark, d), colpart.partition_edges(*tc.partition_reads(spark, d)))


RX = "(trash|scum|worthless|disgusting|stupid|loser)"


@query("b6_scan_labels", PAIRS_SQL + f""", k as (select doc_id from labels where toxic = 1), scan as (select doc_id from documents where regexp_matches(text, '{RX}')), prop as (select doc_id from k where doc_id % 2 = 0 union select node from got join k on k.doc_id = got.root where root % 2 = 0)
select 'scan' as method, round(cast((select count(*) from scan join k using (doc_id)) as double) / (select count(*) from k), 6) as coverage, round(cast((select count(*) from scan join k using (doc_id)) as double) / (select count(*) from scan), 6) as accuracy union all
select 'lineage', round(cast((select count(*) from prop join k using (doc_id)) as double) / (select count(*) from k), 6), round(cast((select count(*) from prop join k using (doc_id)) as double) / (select count(*) from prop), 6)""")
def b6_scan_labels(spark, d):
    """Labelled documents found from their own content, and from half of the labels along copies."""
    known = table(spark, d, "labels").where("toxic = 1").select("doc_id")
    scan = baselines.scan_labels(table(spark, d, "documents"), RX)
    half = known.where("doc_id % 2 = 0").select(F.col("doc_id").alias("node"), F.lit("toxic").alias("label"))
    pushed = apps.propagate_labels(reports.copy_flows(spark, d).withColumn("qi", F.lit(1)), half, TraversalSpec()).select(F.col("node").alias("doc_id"))
    return reduce(DataFrame.unionByName, [measure.known_flows(known, got, ("doc_id",)).select(F.lit(name).alias("method"), "coverage", "accuracy") for name, got in (("scan", scan), ("lineage", pushed))])


# ---- operators around the methods


@query("op_asof_provider", "with e as (select event_id, user_id, ts from events where event_type = 'click'), p as (select user_id, max(value) as value, ts from events where event_type = 'signup' group by user_id, ts) select e.event_id, p.ts as fact_ts, p.value as value from e asof left join p on e.user_id = p.user_id and e.ts >= p.ts")
def op_asof_provider(spark, d):
    e = table(spark, d, "events")
    facts = e.where("event_type = 'signup'").groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    return reports.as_of(e.where("event_type = 'click'"), facts, "user_id", ["value"]).select("event_id", "fact_ts", "value")


@query("op_interval_stitch", graph("select distinct r.proc, r.asset as src, w.asset as dst from ev r join ev w on r.proc = w.proc and r.access = 'read' and w.access = 'write' and w.ts >= r.ts and w.ts <= r.ts + interval 2 hour"))
def op_interval_stitch(spark, d):
    e = reports.event_halves(spark, d)
    return build.interval_stitch(e.where("access = 'read'"), e.where("access = 'write'"), 7200)


@query("op_rollup_sizes", graph(f", {SIZED} select year(ds) as y, granularity, provider, count(*) as n, cast(grouping(y, granularity, provider) as bigint) as gid from (select *, year(ds) as y from sz) group by rollup (y, granularity, provider)").replace("select year(ds) as y,", "select cast(y as bigint) as y,"))
def op_rollup_sizes(spark, d):
    e = _sized(spark, d, F.lit(0)).withColumn("y", F.year("ds").cast("bigint"))
    return e.rollup("y", "granularity", "provider").agg(_n(), F.grouping_id().cast("bigint").alias("gid"))


@query("op_cube_sizes", graph(f", {SIZED} select granularity, provider, count(*) as n, cast(grouping(granularity, provider) as bigint) as gid from sz group by cube (granularity, provider)"))
def op_cube_sizes(spark, d):
    return _sized(spark, d, F.lit(0)).cube("granularity", "provider").agg(_n(), F.grouping_id().cast("bigint").alias("gid"))


@query("op_session_processors", "with g as (select user_id, ts, case when ts >= lag(ts) over w + interval 30 minute or lag(ts) over w is null then 1 else 0 end as s from events window w as (partition by user_id order by ts)), n as (select *, sum(s) over (partition by user_id order by ts rows unbounded preceding) as k from g) select user_id, min(ts) as start, count(*) as n from n group by user_id, k")
def op_session_processors(spark, d):
    return stream.sessions(table(spark, d, "events"))


@query("op_graph_diff", graph(", a as (select distinct src_tbl as src, dst_tbl as dst from ce where strftime(ds, '%Y-%m') = '1996-02'), b as (select distinct src_tbl as src, dst_tbl as dst from ce where strftime(ds, '%Y-%m') = '1996-03') select 'gone' as kind, * from (select * from a except select * from b) union all select 'new', * from (select * from b except select * from a) union all select 'both', * from (select * from a intersect select * from b)"))
def op_graph_diff(spark, d):
    e = tc.column_edges(spark, d).select(F.col("src_tbl").alias("src"), F.col("dst_tbl").alias("dst"), F.date_format("ds", "yyyy-MM").alias("m"))
    a, b = (e.where(F.col("m") == m).select("src", "dst") for m in ("1996-02", "1996-03"))
    return reduce(DataFrame.unionByName, [x.select(F.lit(k).alias("kind"), "src", "dst") for k, x in (("gone", a.subtract(b)), ("new", b.subtract(a)), ("both", a.intersect(b)))])


@query("op_topk_degree", graph("select src as node, count(distinct dst) as degree from ce group by 1 order by degree desc, node limit 20"))
def op_topk_degree(spark, d):
    return measure.degrees(tc.column_edges(spark, d)).orderBy(F.desc("degree"), "node").limit(20)


@query("op_json_props", "select json_extract_string(props, '$.k') as k, count(*) as n from events group by 1")
def op_json_props(spark, d):
    return table(spark, d, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(_n())


@query("op_url_parts", r"select page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) as path from pages")
def op_url_parts(spark, d):
    return table(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"))


@query("op_link_edges", r"""with p as (select page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) as path, html from pages), l as (select page_id, host, path, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as href from p),
e as (select distinct page_id, host || path as src, case when starts_with(href, '/') then host || href else regexp_replace(href, '^[a-z]+://', '') end as dst from l) select page_id, src, dst, dst in (select host || path from p) as known from e""")
def op_link_edges(spark, d):
    return reports.link_edges(spark, d)
