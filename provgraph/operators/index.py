"""Adjacency by node for historical and fresh lineage, traversals over it, and its SQL surface."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.storage import BROADCAST_ROWS, bounded
from . import build
from .traverse import TraversalSpec, follow

SHARDS = 256
#: Rows that a file of an index should have; larger shards have several files.
FILE_ROWS = 5_000_000


@dataclass(frozen=True)
class Index:
    """A folder with ``by_src`` and ``by_dst``, each in ``shards`` by the hash of the node."""

    path: str
    shards: int = SHARDS


def shard(column: str, shards: int = SHARDS):
    return F.pmod(F.xxhash64(column), F.lit(shards)).cast("int")


def sides(edges: DataFrame, shards: int) -> list[tuple[str, DataFrame]]:
    """Both copies of ``edges``, with the shard of the node that each is asked by."""
    return [(name, edges.where(F.col(node).isNotNull()).withColumn("shard", shard(node, shards))) for name, node in (("by_src", "src"), ("by_dst", "dst"))]


def build_batch(edges: DataFrame, path: str, shards: int = SHARDS) -> None:
    """Two copies, by source and by target. The shard of the node is a partition column, so a frontier
    prunes files; inside a file rows are sorted by confidence and node for skipping. Files grow in number with
    the edges, and a node of very many edges is spread over the files of its shard by its other end."""
    parts = max(1, -(-edges.count() // (shards * FILE_ROWS)))
    for (name, side), node, other in zip(sides(edges, shards), ("src", "dst"), ("dst", "src"), strict=True):
        salt = F.pmod(F.xxhash64(other), F.lit(parts))
        out = side.repartition("shard", salt).sortWithinPartitions("shard", "qi", node)
        out.write.mode("overwrite").partitionBy("shard").parquet(f"{path}/{name}")


def bucketed(edges: DataFrame, name: str, node: str = "src", buckets: int = 64) -> None:
    """The same as a catalogue table whose joins on ``node`` need no exchange."""
    edges.write.mode("overwrite").bucketBy(buckets, node).sortBy(node).saveAsTable(name)


def neighbours(spark: SparkSession, path: str, nodes: DataFrame, direction: str = "down", shards: int = SHARDS) -> DataFrame:
    """Edges of ``nodes`` (column node); the shards of the nodes prune the scan."""
    side, node = ("by_src", "src") if direction == "down" else ("by_dst", "dst")
    asked = nodes.select(F.col("node").alias(node)).distinct()
    wanted = [r.shard for r in asked.select(shard(node, shards).alias("shard")).distinct().collect()]  # at most ``shards`` numbers
    return spark.read.parquet(f"{path}/{side}").where(F.col("shard").isin(wanted)).join(bounded(asked), node, "left_semi").drop("shard", "batch")


def reach(spark: SparkSession, indexes: list[Index], roots: DataFrame, spec: TraversalSpec = TraversalSpec()) -> DataFrame:
    """node, hop: the traversal over historical, fresh or both indexes; every hop reads the shards of its frontier alone."""
    other = "dst" if spec.direction == "down" else "src"

    def step(frontier: DataFrame, n: int) -> DataFrame:
        small = F.broadcast(frontier) if n <= BROADCAST_ROWS else frontier
        found = [neighbours(spark, i.path, small, spec.direction, i.shards).where(spec.confident() & spec.wanted()).select(F.col(other).alias("node")) for i in indexes]
        return reduce(DataFrame.unionByName, found).where("node is not null")

    return follow(None, roots.select("node"), spec.max_hops, step=step)


def combined(historical: DataFrame, fresh: DataFrame, mode: str = "combined", keys: tuple[str, ...] = ("src", "dst")) -> DataFrame:
    """keys, qi, source: an edge of both sides is historical, with the better confidence."""
    h = historical.select(*keys, "qi", F.lit("historical").alias("source"))
    f = fresh.select(*keys, "qi", F.lit("fresh").alias("source"))
    both = {"historical": h, "fresh": f, "combined": h.unionByName(f)}[mode]
    return both.groupBy(*keys).agg(F.min("qi").alias("qi"), F.max("source").alias("source"))


def register_views(nodes: DataFrame, edges: DataFrame, prefix: str = "lineage") -> list[str]:
    frames = {f"{prefix}_nodes": nodes, f"{prefix}_edges": edges, f"{prefix}_edges_best": build.dedupe(edges.where("src is not null and dst is not null"))}
    for name, df in frames.items():
        df.createOrReplaceTempView(name)
    return list(frames)
