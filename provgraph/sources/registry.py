"""Providers: registration and admission of what they report."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .storage import bounded

PROVIDER = "provider string, team string, kind string, asset_types array<string>, granularities array<string>, max_quality tinyint"


@dataclass
class Registry:
    entries: dict[str, tuple] = field(default_factory=dict)

    def register(self, provider: str, team: str, kind: str = "both", asset_types: tuple[str, ...] = (), granularities: tuple[str, ...] = ("table", "partition", "column"), max_quality: int = 1) -> Registry:
        if kind not in ("declared", "raw", "both"):
            raise ValueError(f"unknown kind {kind}")
        self.entries[provider] = (provider, team, kind, list(asset_types), list(granularities), max_quality)
        return self

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(list(self.entries.values()), PROVIDER)


def admit(events: DataFrame, registry: DataFrame, kind: str | None = None) -> tuple[DataFrame, DataFrame]:
    """(accepted, rejected). A provider reports what it registered: its kind of lineage and, where the events have
    these columns, its asset types (none registered: all), its granularities, and no better quality than it may give."""
    known = registry if kind is None else registry.where(F.col("kind").isin(kind, "both"))
    known = bounded(known.select("provider", F.lit(True).alias("_known"), "asset_types", "granularities", "max_quality"))
    fits = F.coalesce(F.col("_known"), F.lit(False))
    if "asset_type" in events.columns:
        fits = fits & ((F.size("asset_types") == 0) | F.coalesce(F.array_contains("asset_types", F.col("asset_type")), F.lit(False)))
    if "granularity" in events.columns:
        fits = fits & (F.col("granularity").isNull() | F.array_contains("granularities", F.col("granularity")))
    if "qi" in events.columns:
        fits = fits & (F.col("qi").isNull() | (F.col("qi") >= F.col("max_quality")))
    judged = events.join(known, "provider", "left").withColumn("_fits", F.coalesce(fits, F.lit(False)))
    return judged.where("_fits").select(events.columns), judged.where("not _fits").select(events.columns)


def publish_declared(nodes: DataFrame, edges: DataFrame, path: str) -> None:
    """A day's declared subgraph replaces what was published for that day before."""
    for name, df, parts in (("nodes", nodes, ["ds"]), ("edges", edges, ["ds", "granularity", "edge_type"])):
        df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*parts).parquet(f"{path}/{name}")
