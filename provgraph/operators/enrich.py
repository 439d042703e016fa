"""Raw events into declared lineage: subgraphs, attributes and containment of processors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import node_id


def to_subgraph(raw: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(nodes, half edges) of read and write events."""
    asset, proc = node_id(F.lit("asset"), F.col("asset")), node_id(F.lit("proc"), F.col("proc"))
    ds = F.to_date("ts")
    nodes = raw.select(asset.alias("node_id"), F.lit("asset").alias("category"), F.col("asset").alias("name"), ds.alias("ds")).unionByName(raw.select(proc.alias("node_id"), F.lit("processor").alias("category"), F.col("proc").alias("name"), ds.alias("ds"))).dropDuplicates(["node_id", "ds"])
    read = F.col("access") == "read"
    edges = raw.select(
        F.lit("flow").alias("edge_type"), F.coalesce("granularity", F.lit("table")).alias("granularity"), F.when(read, asset).alias("src"), F.when(~read, asset).alias("dst"), proc.alias("proc"),
        F.lit(4).cast("tinyint").alias("qi"), "provider", F.lit("declared").alias("derivation"), ds.alias("ds"), "experiment", F.coalesce("env", F.create_map()).alias("annotations"),
    )
    return nodes, edges.dropDuplicates(["edge_type", "granularity", "src", "dst", "proc", "ds"])


def encode_attrs(raw: DataFrame, keys: list[str]) -> DataFrame:
    """``annotations``: the named environment fields that are present."""
    wanted = F.array(*[F.lit(k) for k in keys])
    return raw.withColumn("annotations", F.map_filter(F.coalesce("env", F.create_map()), lambda k, v: F.array_contains(wanted, k) & v.isNotNull()))


def processor_containment(raw: DataFrame, levels: list[str]) -> DataFrame:
    """parent, child, level: the environment's levels from the outermost in, then the processor."""
    ids = F.array_compact(F.array(*[F.when(F.element_at("env", F.lit(k)).isNotNull(), F.concat(F.lit(f"{k}:"), F.element_at("env", F.lit(k)))) for k in levels], F.concat(F.lit("proc:"), "proc")))
    chain = raw.select(ids.alias("c")).where("size(c) > 1")
    pairs = F.arrays_zip(F.slice("c", 1, F.size("c") - 1).alias("parent"), F.slice("c", 2, F.size("c") - 1).alias("child"))
    return chain.select(F.posexplode(pairs).alias("level", "p")).select("p.parent", "p.child", (F.col("level") + 1).alias("level")).distinct()


def split_half(edges: DataFrame) -> DataFrame:
    """Half edges as proc, ds, asset, access, for stitching."""
    half = edges.where("src is null or dst is null")
    return half.select("proc", "ds", F.coalesce("src", "dst").alias("asset"), F.when(F.col("dst").isNull(), "read").otherwise("write").alias("access"))
