"""The trade chain: every order is a processor, and its consecutive lines are flows
between their parts. Columns are parts, tables are brand/type, partitions are ship years."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .storage import built, table

LINE_ORDER = ("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice")


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines with their number, table and partition; parts are joined before the window, by one shuffle on
    the order. Like ``hops``, a stored table of the global graph that is built once."""
    return built(spark, sf_dir, "lines", ("lineitem", "part"), lambda: _lines(spark, sf_dir))


def _lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    item = table(spark, sf_dir, "lineitem").select("l_orderkey", *LINE_ORDER, "l_discount", "l_returnflag", "l_linestatus")
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.concat_ws("/", "p_brand", "p_type").alias("tbl"))
    number = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER))
    return item.join(part, "l_partkey").withColumn("rn", number).withColumn("per", F.year("l_shipdate").cast("bigint"))


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", F.to_date("o_orderdate").alias("ds"), "o_orderpriority")
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("bigint").alias("provider"), "c_mktsegment")
    kind = F.when(F.col("o_orderstatus") == "P", "half").when(F.col("provider") < 13, "column").otherwise("table")
    return o.join(c, "o_custkey").select(F.col("o_orderkey").alias("proc"), "ds", "provider", kind.alias("kind"), (F.col("o_orderpriority") == "1-URGENT").alias("copied"), (F.col("c_mktsegment") == "MACHINERY").alias("trial"))


def hops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every consecutive pair of lines of an order, with the attributes of its order."""
    return built(spark, sf_dir, "hops", ("lineitem", "part", "orders", "customer"), lambda: _hops(spark, sf_dir), ("kind",))


def _hops(spark: SparkSession, sf_dir: str) -> DataFrame:
    by_order = Window.partitionBy("l_orderkey").orderBy("rn")
    after = lambda c: F.lead(c).over(by_order)
    discount = after("l_discount")
    flow = lines(spark, sf_dir).select(
        F.col("l_orderkey").alias("proc"), F.col("l_partkey").alias("src"), after("l_partkey").alias("dst"), F.col("tbl").alias("src_tbl"), after("tbl").alias("dst_tbl"),
        F.col("per").alias("src_per"), after("per").alias("dst_per"), F.to_date(after("l_shipdate")).alias("dst_date"), "rn",
        F.when(discount <= 0.06, 1).when(discount <= 0.08, 2).otherwise(3).cast("bigint").alias("qi"),
        F.when(after("l_returnflag") == "N", "copy").when(after("l_returnflag") == "R", "function").otherwise("aggregate").alias("category"),
        F.when(after("l_linestatus") == "F", "select").otherwise("group by").alias("clause"),
    )
    return flow.where(F.col("dst").isNotNull()).join(orders(spark, sf_dir), "proc")


def column_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hops(spark, sf_dir).where("kind = 'column'")


def table_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Declared by providers without columns: QI 3."""
    return hops(spark, sf_dir).where("kind = 'table'").select("proc", F.col("src_tbl").alias("src"), F.col("dst_tbl").alias("dst"), F.lit(3).cast("bigint").alias("qi"), F.lit("declared").alias("derivation"), "provider", "ds")


def halves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """proc, ds, asset, access: odd lines of half-edge orders read, even ones write."""
    access = F.when(F.col("rn") % 2 == 1, "read").otherwise("write")
    p = orders(spark, sf_dir).where("kind = 'half'").select("proc", "ds")
    return lines(spark, sf_dir).select(F.col("l_orderkey").alias("proc"), F.col("tbl").alias("asset"), access.alias("access")).distinct().join(p, "proc")


def true_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs a perfect report of the half-edge orders would hold: read line to the next, written one."""
    return hops(spark, sf_dir).where("kind = 'half' and rn % 2 = 1").select("proc", F.col("src_tbl").alias("src"), F.col("dst_tbl").alias("dst")).distinct()


def containment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """child (part), parent (table)."""
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("child"), F.concat_ws("/", "p_brand", "p_type").alias("parent"))


def processor_containment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """child, parent, level: region over nation over customer over order."""
    n = table(spark, sf_dir, "nation").select(F.concat(F.lit("nation:"), "n_nationkey").alias("child"), F.concat(F.lit("region:"), "n_regionkey").alias("parent"), F.lit(1).alias("level"))
    c = table(spark, sf_dir, "customer").select(F.concat(F.lit("customer:"), "c_custkey"), F.concat(F.lit("nation:"), "c_nationkey"), F.lit(2))
    o = table(spark, sf_dir, "orders").select(F.concat(F.lit("order:"), "o_orderkey"), F.concat(F.lit("customer:"), "o_custkey"), F.lit(3))
    return n.union(c).union(o).withColumn("level", F.col("level").cast("bigint"))


def roots(edges: DataFrame, n: int) -> DataFrame:
    """The first ``n`` sources by the MD5 of their id."""
    return edges.select(F.col("src").alias("node")).distinct().orderBy(F.md5(F.col("node").cast("string")), "node").limit(n)


def partition_reads(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(reads, writes): proc, tbl, per, copied of column-capable orders."""
    e = column_edges(spark, sf_dir)
    reads = e.select("proc", F.col("src_tbl").alias("tbl"), F.col("src_per").alias("per"), "copied").distinct()
    writes = e.select("proc", F.col("dst_tbl").alias("tbl"), F.col("dst_per").alias("per")).distinct()
    return reads, writes
