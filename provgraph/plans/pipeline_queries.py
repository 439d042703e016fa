"""Queries on the stages around the graph: validation, enrichment, indexes, the SQL surface and streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import annotation, orphans, validate_nodes
from ..operators import build, enrich, index, traverse, views
from ..operators.traverse import TraversalSpec
from ..sources import registry, reports
from ..sources import trade_chain as tc
from ..sources.storage import scratch, stored, table
from ..streaming import stream
from .catalogue import COPY1, _as_edges, _edges, _n, _sweep_sql, _w6_parts, query
from .sql import graph, reach, roots

# ---- validation and enrichment


@query("g_invalid_nodes", "select reason, count(*) as n from (select case when split_part(p_type, ' ', 1) = 'SMALL' then 'type' when split_part(p_type, ' ', 1) = 'LARGE' then 'granularity' end as reason from part) where reason is not null group by 1")
def g_invalid_nodes(spark, d):
    """Nodes of a type that nobody registered, or at a granularity that their type does not have."""
    types = spark.createDataFrame([(t, "asset", ["table"] if t == "LARGE" else ["table", "column"]) for t in ("STANDARD", "ECONOMY", "MEDIUM", "PROMO", "LARGE")], "node_type string, category string, granularities array<string>")
    nodes = table(spark, d, "part").select(F.col("p_partkey").cast("string").alias("node_id"), F.lit("asset").alias("category"), F.split_part("p_type", F.lit(" "), F.lit(1)).alias("node_type"), F.lit("column").alias("granularity"))
    # an unknown type has no granularities either; the first reason is told
    return validate_nodes(nodes, types)[1].groupBy(F.element_at("reason", 1).alias("reason")).agg(_n())


@query("g_orphans", graph("select cast(node as varchar) as node_id from (select src as node from ce union select dst from ce) where node not in (select p_partkey from part where p_size < 40)"))
def g_orphans(spark, d):
    """Ends of column flows that no node declares, where only parts below a size are declared."""
    flows = _as_edges(spark, d).where("granularity = 'column'")
    return orphans(flows, table(spark, d, "part").where("p_size < 40").select(F.col("p_partkey").cast("string").alias("node_id")))


def _raw(spark: SparkSession, d: str) -> DataFrame:
    """Events as providers send them."""
    e = reports.event_accesses(table(spark, d, "events"))
    env = F.create_map(F.lit("day"), F.col("ds").cast("string"), F.lit("access"), F.col("access"), F.lit("note"), F.lit(None).cast("string"))
    return e.select(F.col("ts").cast("timestamp").alias("ts"), "proc", "asset", "access", F.lit(None).cast("string").alias("granularity"), F.col("access").alias("provider"), env.alias("env"), F.lit(None).cast("string").alias("experiment"))


@query("enrich_subgraph", graph("select distinct case when access = 'read' then 'asset:' || asset end as src, case when access = 'write' then 'asset:' || asset end as dst, 'proc:' || proc as proc, ds from ev where access is not null and asset is not null"))
def enrich_subgraph(spark, d):
    """Half edges of read and write events."""
    return enrich.to_subgraph(_raw(spark, d))[1].select("src", "dst", "proc", "ds")


@query("enrich_nodes", graph("select category, count(*) as n from (select distinct 'asset' as category, asset as name, ds from ev where access is not null and asset is not null union select distinct 'processor', proc, ds from ev where access is not null and asset is not null) group by 1"))
def enrich_nodes(spark, d):
    return enrich.to_subgraph(_raw(spark, d))[0].groupBy("category").agg(_n())


@query("enrich_attributes", graph("select access, count(*) as n, cast(0 as bigint) as others from ev where access is not null and asset is not null group by 1"))
def enrich_attributes(spark, d):
    """Of the environment only the named fields that are present become annotations."""
    kept = enrich.encode_attrs(_raw(spark, d).drop("access"), ["access", "note"])
    return kept.groupBy(annotation("access", ()).alias("access")).agg(_n(), F.sum(F.size("annotations") - 1).alias("others"))


# ---- indexes and the SQL surface


@query("index_neighbours", graph(f"select 'down' as direction, src, dst, qi from ce where src in (select node from {roots(50)}) union all select 'up', src, dst, qi from ce where dst in (select node from {roots(50)})"))
def index_neighbours(spark, d):
    e, at = _edges(spark, d), f"{scratch(spark)}/index-{uuid.uuid4().hex}"
    index.build_batch(e.select("src", "dst", "qi"), at, shards=32)
    asked = stored(tc.roots(e, 50), "roots")
    found = [index.neighbours(spark, at, asked, way, 32).select(F.lit(way).alias("direction"), "src", "dst", "qi") for way in ("down", "up")]
    return found[0].unionByName(found[1])


@query("index_reach", graph(f""", {reach("qi = 1 and category = 'copy'", 50)} select node, cast(min(hop) as bigint) as hop from rch group by 1"""))
def index_reach(spark, d):
    """The same answer as ``reach_copy_qi1``, hop by hop from the batch index."""
    e, at = _edges(spark, d), f"{scratch(spark)}/index-{uuid.uuid4().hex}"
    index.build_batch(e.select("src", "dst", "qi", "category"), at, shards=32)
    return index.reach(spark, [index.Index(at, 32)], tc.roots(e, 50), COPY1)


@query("sql_surface", graph("select qi, category, count(*) as n from ce group by 1, 2"))
def sql_surface(spark, d):
    """The graph's tables by plain SQL."""
    e, prefix = _edges(spark, d), f"lineage_{uuid.uuid4().hex}"
    index.register_views(e.select(F.col("src").alias("node_id")).distinct(), e, prefix)
    return spark.sql(f"select qi, category, count(*) as n from {prefix}_edges group by qi, category")


# ---- traversal details


@query("sweep_dead_end", _sweep_sql(10, """, ends as (select node from inc where node not in (select src from fe where qi <= 1 and wanted))
select cast(node as varchar) as node, 'included' as status, '' as reason from inc union all select distinct cast(dst as varchar), 'candidate', 'low_qi' from fe where src in (select node from ends) and qi > 1 and dst not in (select node from inc)
union all select node, 'excluded', 'filter' from (select distinct cast(dst as varchar) as node from fe join inc on src = node where qi <= 1 and not wanted and dst not in (select node from inc)) where node not in (select cast(dst as varchar) from fe where src in (select node from ends) and qi > 1 and dst not in (select node from inc))""", "category = 'copy'", hops=2))
def sweep_dead_end(spark, d):
    """Proposals from nodes alone that have no confident way on."""
    e, _, _, r = _w6_parts(spark, d, 10)
    return traverse.sweep(e, r, TraversalSpec(max_qi=1, categories=("copy",), max_hops=2), trigger="dead_end").status()


@query("witness_length", graph(f""", {reach("qi = 1 and category = 'copy'", 10)}, lv as (select node, min(hop) as hop from rch group by 1) select cast(max(hop) as bigint) as flows, cast(max(hop) as bigint) as known from lv"""))
def witness_length(spark, d):
    """A shortest path to one of the farthest nodes: as many flows as its hop, all of them edges of the graph."""
    e = stored(_edges(spark, d).where("qi = 1 and category = 'copy'").select("src", "dst", "qi", "category").distinct(), "copies")
    start = stored(tc.roots(_edges(spark, d), 10), "roots")
    last = traverse.reach(e, start, COPY1).orderBy(F.desc("hop"), "node").first()
    path = traverse.witness(e, start, last.node, COPY1)
    flows = path.select("step", F.col("node").alias("src")).join(path.select((F.col("step") - 1).alias("step"), F.col("node").alias("dst")), "step")
    known = flows.join(e.select("src", "dst").distinct(), ["src", "dst"], "left_semi")
    return flows.agg(_n("flows")).crossJoin(known.agg(_n("known")))


# ---- streams


def _streamed(spark: SparkSession, df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """``df`` as a stream of several files, and a folder for its results."""
    at = f"{scratch(spark)}/{label}-{uuid.uuid4().hex}"
    df.repartition(4).write.parquet(f"{at}/in")
    return spark.readStream.schema(df.schema).parquet(f"{at}/in"), at


@query("stream_daily_sizes", "select cast(ts as date) as ds, count(*) as n from events group by 1")
def stream_daily_sizes(spark, d):
    """Events by day, counted by a stream."""
    events, at = _streamed(spark, table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp")), "daily")
    name = f"daily_{uuid.uuid4().hex}"
    stream.daily_windows(events, "60 days").writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


@query("stream_ingest", "select event_type as provider, count(*) as accepted from events where event_type in ('view', 'click') group by 1")
def stream_ingest(spark, d):
    """Events of registered providers, batch by batch; the others go to a table of their own."""
    raw = table(spark, d, "events").select(F.col("event_type").alias("provider"), "event_id")
    events, at = _streamed(spark, raw, "ingest")
    known = registry.Registry().register("view", "a", "raw").register("click", "b", "raw").frame(spark)
    stream.ingest_events(events, known, f"{at}/yes", f"{at}/no", f"{at}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{at}/yes").groupBy("provider").agg(_n("accepted"))


@query("stream_stitch", graph("select distinct r.proc, r.asset as src, w.asset as dst from ev r join ev w on r.proc = w.proc where r.access = 'read' and w.access = 'write'"))
def stream_stitch(spark, d):
    """Read and write halves joined as they come, within a day."""
    halves = reports.event_halves(spark, d).withColumn("ts", F.col("ts").cast("timestamp"))
    (r, at), (w, _) = (_streamed(spark, halves.where(F.col("access") == a), f"stitch-{a}") for a in ("read", "write"))
    joined = stream.stitch_stream(r, w, "60 days").where("src is not null and dst is not null")
    joined.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(joined.schema).parquet(f"{at}/out").select("proc", "src", "dst").distinct()


@query("stream_deduplicated", "select event_type, count(distinct event_id) as n from events group by 1")
def stream_deduplicated(spark, d):
    """Events that are sent twice count once."""
    one = table(spark, d, "events").select("event_id", "event_type", F.col("ts").cast("timestamp").alias("ts"))
    events, at = _streamed(spark, one.unionByName(one.where("event_id % 3 = 0")), "twice")
    stream.deduplicated(events, "60 days").writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(one.schema).parquet(f"{at}/out").groupBy("event_type").agg(_n())


@query("stitched_halves_kept", graph("select derivation, count(*) as n from (select 'stitched' as derivation from (select distinct src, dst from st) union all select 'half' from (select distinct asset, access from half join fan using (proc) where n_read = 0 or n_write = 0)) group by 1"))
def stitched_halves_kept(spark, d):
    """Of half edges alone: the flows they make and the halves that stay."""
    none = tc.table_edges(spark, d).select("src", "dst", "qi").limit(0)
    return build.unite(none, tc.halves(spark, d)).groupBy("derivation").agg(_n())


@query("view_rollup_tasks", graph("select src_tbl as src, dst_tbl as dst, 'customer:' || o_custkey as proc, min(qi) as qi, count(*) as n_members from ce join orders on o_orderkey = ce.proc group by 1, 2, 3"))
def view_rollup_tasks(spark, d):
    """Columns and queries summarised to tables and tasks: a customer's orders are the instances of its task."""
    tasks = table(spark, d, "orders").select(F.col("o_orderkey").alias("child"), F.concat(F.lit("customer:"), "o_custkey").alias("parent"))
    return views.summarize(tc.column_edges(spark, d).select("src", "dst", "proc", "qi"), tc.containment(spark, d), tasks)
