"""The simpler methods that the others are measured against."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import build, traverse


def naive_reach(edges: DataFrame, roots: DataFrame, spec: traverse.TraversalSpec) -> DataFrame:
    """Every edge is followed, whatever its confidence."""
    return traverse.reach(edges, roots, replace(spec, max_qi=4))


def naive_mixed(fine: DataFrame, coarse: DataFrame, containment: DataFrame, roots: DataFrame, spec: traverse.TraversalSpec) -> DataFrame:
    """As ``naive_reach``, and from every column also to its container and along the container's edges.
    A step over containment costs no hop: columns carry their container's edges."""
    text = lambda c, a: F.col(c).cast("string").alias(a)
    f = fine.where(spec.wanted()).select(text("src", "src"), text("dst", "dst"))
    out = containment.select(text("child", "src"), F.col("parent")).join(coarse.select(F.col("src").alias("parent"), text("dst", "dst")).distinct(), "parent").select("src", "dst")
    tables = coarse.select(text("src", "src"), text("dst", "dst"))
    return traverse.reach(f.unionByName(out).unionByName(tables).withColumn("qi", F.lit(4)), roots.select(text("node", "node")), traverse.TraversalSpec(max_hops=spec.max_hops))


def table_reach(column_edges: DataFrame, roots: DataFrame, spec: traverse.TraversalSpec) -> DataFrame:
    """Reachability between tables alone."""
    return traverse.reach(column_edges.drop("src", "dst").withColumnsRenamed({"src_tbl": "src", "dst_tbl": "dst"}), roots, spec)


def column_reach(column_edges: DataFrame, roots: DataFrame, spec: traverse.TraversalSpec) -> DataFrame:
    return traverse.reach(column_edges, roots, spec)


def finest_store(column_edges: DataFrame, pairs: DataFrame) -> DataFrame:
    """src_tbl, dst_tbl, finest_edges, stored_edges: what storing every (column, partition) pair costs
    against columns and partitions apart, from counts alone."""
    c = column_edges.select("proc", "src_tbl", "dst_tbl", "src", "dst").distinct().groupBy("proc", "src_tbl", "dst_tbl").agg(F.count(F.lit(1)).alias("c"))
    p = pairs.select("proc", F.col("src").alias("src_tbl"), F.col("dst").alias("dst_tbl"), "src_part", "dst_part").distinct().groupBy("proc", "src_tbl", "dst_tbl").agg(F.count(F.lit(1)).alias("p"))
    return c.join(p, ["proc", "src_tbl", "dst_tbl"]).groupBy("src_tbl", "dst_tbl").agg(F.sum(F.col("c") * F.col("p")).alias("finest_edges"), F.sum(F.col("c") + F.col("p")).alias("stored_edges"))


def rollup(finest: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Column and partition views synthesised from finest edges (src_col, src_part, dst_col, dst_part)."""
    return finest.select("src_col", "dst_col").distinct(), finest.select("src_part", "dst_part").distinct()


def stitch_all(halves: DataFrame, proc: str) -> DataFrame:
    """proc, edges: the product of reads and writes of a coarse processor, counted without being made."""
    return build.fans(halves.select(F.col(proc).alias("proc"), "asset", "access").distinct()).select("proc", F.col("fan").alias("edges"))


def scan_labels(assets: DataFrame, pattern: str) -> DataFrame:
    """Label each asset from its own content."""
    return assets.where(F.col("text").rlike(pattern)).select("doc_id")
