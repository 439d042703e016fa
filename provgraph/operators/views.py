"""Granularity views and containment."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import bounded, stored


def at(edges: DataFrame, granularity: str) -> DataFrame:
    return edges.where(F.col("granularity") == granularity)


def _closure(nodes: DataFrame, containment: DataFrame, known: str, asked: str, levels: int | None) -> DataFrame:
    step = nodes.select(F.col("node").alias("start"), "node", F.lit(0).cast("bigint").alias("level"))
    found, k = None, 0
    while levels is None or k < levels:
        k += 1
        step = step.join(containment, F.col("node") == F.col(known)).select("start", F.col(asked).alias("node"), F.lit(k).cast("bigint").alias("level")).distinct()
        if levels is None:
            step = stored(step, "containers")
            if step.isEmpty():
                break
        found = step if found is None else found.unionByName(step)
        if k > 64:
            raise ValueError("containment is cyclic or deeper than 64 levels")
    return found if found is not None else step.limit(0)


def parents(nodes: DataFrame, containment: DataFrame, levels: int | None = 1) -> DataFrame:
    """start, node, level: containers of ``nodes`` (column node); all levels if ``levels`` is None."""
    return _closure(nodes, containment, "child", "parent", levels)


def children(nodes: DataFrame, containment: DataFrame, levels: int | None = 1) -> DataFrame:
    return _closure(nodes, containment, "parent", "child", levels)


def summarize(edges: DataFrame, containment: DataFrame, processors: DataFrame | None = None, drop_self: bool = False) -> DataFrame:
    """Endpoints (and processors) rewritten to their parents and merged: src, dst[, proc], qi, n_members.
    An endpoint without a parent stays; a half edge is rewritten on its one side."""
    up = containment.select("child", "parent")
    out = edges.join(bounded(up.select(F.col("child").alias("src"), F.col("parent").alias("_s"))), "src", "left")
    out = out.join(bounded(up.select(F.col("child").alias("dst"), F.col("parent").alias("_d"))), "dst", "left")
    out = out.withColumns({"src": F.coalesce("_s", F.col("src").cast("string")), "dst": F.coalesce("_d", F.col("dst").cast("string"))})
    keys = ["src", "dst"]
    if processors is not None:
        out = out.join(processors.select(F.col("child").alias("proc"), F.col("parent").alias("_p")), "proc", "left").withColumn("proc", F.coalesce("_p", F.col("proc").cast("string")))
        keys.append("proc")
    if drop_self:
        out = out.where(~F.col("src").eqNullSafe(F.col("dst")))
    return out.groupBy(*keys).agg(F.min("qi").alias("qi"), F.count(F.lit(1)).alias("n_members"))
