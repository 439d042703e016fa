"""The graph model: nodes, edges, their validation and annotations."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .sources.storage import bounded

NODE = "node_id string, category string, node_type string, granularity string, name string, attrs map<string,string>, ds date, experiment string"
EDGE = "edge_type string, granularity string, src string, dst string, proc string, qi tinyint, clause string, category string, provider string, team string, derivation string, src_part string, dst_part string, ds date, experiment string, annotations map<string,string>"
RAW_EVENT = "event_id bigint, ts timestamp, proc string, asset string, access string, granularity string, provider string, env map<string,string>, sql_text string, experiment string"
GRANULARITIES = ("table", "partition", "column")
CATEGORIES = ("copy", "aggregate", "function", "other")
EDGE_KEY = ("edge_type", "granularity", "src", "dst", "proc", "clause", "category", "ds")


def _reasons(*checks: tuple[str, Column]) -> Column:
    return F.array_compact(F.array(*[F.when(F.coalesce(broken, F.lit(False)), F.lit(name)) for name, broken in checks]))


def _split(df: DataFrame, reasons: Column) -> tuple[DataFrame, DataFrame]:
    judged = df.withColumn("reason", reasons)
    return judged.where(F.size("reason") == 0).drop("reason"), judged.where(F.size("reason") > 0)


def validate_nodes(nodes: DataFrame, asset_types: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(valid, invalid with reasons). ``asset_types``: node_type, category, granularities; small."""
    known = bounded(asset_types.select("node_type", F.col("category").alias("_category"), "granularities"))
    joined = nodes.join(known, "node_type", "left")
    reasons = _reasons(
        ("category", ~F.col("category").isin("asset", "processor") | F.col("category").isNull()),
        ("type", F.col("_category").isNull() | (F.col("_category") != F.col("category"))),
        ("id", F.col("node_id").isNull() | (F.trim("node_id") == "")),
        ("granularity", F.col("granularity").isNotNull() & ~F.array_contains("granularities", F.col("granularity"))),
    )
    ok, bad = _split(joined, reasons)
    return ok.select(nodes.columns), bad.select(*nodes.columns, "reason")


def validate_edges(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(valid, invalid with reasons); one pass, no shuffle."""
    flow = F.col("edge_type") == "flow"
    reasons = _reasons(
        ("edge_type", F.col("edge_type").isNull() | ~F.col("edge_type").isin("flow", "containment")),
        ("no_processor", flow & F.col("proc").isNull()),
        ("no_endpoint", flow & F.col("src").isNull() & F.col("dst").isNull()),
        ("open_containment", (F.col("edge_type") == "containment") & (F.col("src").isNull() | F.col("dst").isNull())),
        ("qi", F.col("qi").isNotNull() & ~F.col("qi").between(1, 4)),
        ("granularity", F.col("granularity").isNotNull() & ~F.col("granularity").isin(*GRANULARITIES)),
    )
    return _split(edges, reasons)


def orphans(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edge endpoints that no node declares."""
    ends = edges.select(F.explode(F.array_compact(F.array("src", "dst"))).alias("node_id")).distinct()
    return ends.join(nodes.select("node_id"), "node_id", "left_anti")


def edge_form(src: str = "src", dst: str = "dst") -> Column:
    a, b = F.col(src), F.col(dst)
    return F.when(a.isNull(), "write_half").when(b.isNull(), "read_half").when(a == b, "self_flow").otherwise("complete")


def assign_qi(src_col_known: Column, dst_col_known: Column, tables_known: Column, given: Column | None = None) -> Column:
    """1 both columns known, 2 one of them, 3 only tables, 4 only a shared processor; a provider's own value wins."""
    rule = F.when(src_col_known & dst_col_known, 1).when(tables_known & (src_col_known | dst_col_known), 2).when(tables_known, 3).otherwise(4)
    return (F.coalesce(given, rule) if given is not None else rule).cast("int")


def annotation(name: str, columns: tuple[str, ...] = ("provider", "team", "clause", "category")) -> Column:
    return F.col(name) if name in columns else F.element_at("annotations", F.lit(name))


def node_id(node_type: Column, name: Column, column: Column | None = None, partition: Column | None = None) -> Column:
    """``type:name[#column][@partition]``."""
    parts = [node_type, F.lit(":"), name]
    if column is not None:
        parts.append(F.coalesce(F.concat(F.lit("#"), column), F.lit("")))
    if partition is not None:
        parts.append(F.coalesce(F.concat(F.lit("@"), partition), F.lit("")))
    return F.concat(*parts)


def parse_node_id(node: Column) -> Column:
    rx = r"^([^:]+):([^#@]*)(?:#([^@]*))?(?:@(.*))?$"
    return F.struct(*[F.nullif(F.regexp_extract(node, rx, k), F.lit("")).alias(n) for k, n in enumerate(("node_type", "name", "column", "partition"), 1)])
