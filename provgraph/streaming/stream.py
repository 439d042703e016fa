"""Fresh lineage by Structured Streaming: ingestion, deduplication, stitching and late events."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.index import sides
from ..sources.registry import admit
from ..sources.reports import event_accesses


def ingest_events(stream: DataFrame, registry: DataFrame, accepted: str, rejected: str, checkpoint: str):
    """Admitted events to one folder and the others to a second, batch by batch."""

    def both(batch: DataFrame, number: int) -> None:
        batch = batch.persist()
        yes, no = admit(batch, registry)
        yes.write.mode("overwrite").parquet(f"{accepted}/batch={number}")
        no.write.mode("overwrite").parquet(f"{rejected}/batch={number}")
        batch.unpersist()

    return stream.writeStream.foreachBatch(both).option("checkpointLocation", checkpoint)


def deduplicated(stream: DataFrame, delay: str = "1 day", keys: tuple[str, ...] = ("event_id",)) -> DataFrame:
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark([*keys])


def accesses(events: DataFrame) -> DataFrame:
    return event_accesses(events)


def stitch_stream(reads: DataFrame, writes: DataFrame, delay: str = "1 day") -> DataFrame:
    """proc, src, dst (null for a half without its other side): a full outer join on the processor
    within ``delay``; state goes once the watermark has passed."""
    r = reads.withWatermark("ts", delay).select(F.col("proc").alias("r_proc"), F.col("asset").alias("src"), F.col("ts").alias("r_ts")).alias("r")
    w = writes.withWatermark("ts", delay).select(F.col("proc").alias("w_proc"), F.col("asset").alias("dst"), F.col("ts").alias("w_ts")).alias("w")
    near = F.expr(f"r_proc = w_proc and w_ts >= r_ts - interval {delay} and w_ts <= r_ts + interval {delay}")
    return r.join(w, near, "full_outer").select(F.coalesce("r_proc", "w_proc").alias("proc"), "src", "dst")


#: Shards of the live index, whose batches are small.
LIVE_SHARDS = 16


def live_writer(stream: DataFrame, live: str, warehouse: str, checkpoint: str):
    """One declared stream into two stores: the live index (both sides, by shard of the node) and the daily tables.
    A batch that is run again replaces what it wrote."""

    def both(batch: DataFrame, number: int) -> None:
        batch = batch.persist()
        for name, side in sides(batch, LIVE_SHARDS):
            side.withColumn("batch", F.lit(number)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch", "shard").parquet(f"{live}/{name}")
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("ds", "batch").parquet(warehouse)
        batch.unpersist()

    return stream.writeStream.foreachBatch(both).option("checkpointLocation", checkpoint)


def compact(spark, live: str, target: str) -> None:
    """The small files of many batches as one index of the same shards."""
    for name in ("by_src", "by_dst"):
        spark.read.parquet(f"{live}/{name}").drop("batch").repartition("shard").write.mode("overwrite").partitionBy("shard").parquet(f"{target}/{name}")


def split_late(stream: DataFrame, on_time: str, late: str, state: str, checkpoint: str, delay: str = "1 day"):
    """Events that come more than ``delay`` after the latest one of the batches before go to ``late``, for the next batch
    graph; all others to ``on_time``. The latest time of every batch is kept in ``state``, a row each."""

    def both(batch: DataFrame, number: int) -> None:
        spark, batch = batch.sparkSession, batch.persist()
        known = spark.read.schema("latest timestamp, batch int").option("ignoreMissingFiles", "true").parquet(state) if number else None
        before = known.where(F.col("batch") < number).agg(F.max("latest")).first()[0] if known is not None else None
        behind = F.lit(False) if before is None else F.col("ts") < F.lit(before) - F.expr(f"interval {delay}")
        for path, rows in ((on_time, batch.where(~behind)), (late, batch.where(behind))):
            rows.withColumn("batch", F.lit(number)).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch").parquet(path)
        top = batch.agg(F.max("ts").alias("latest")).withColumn("batch", F.lit(number))
        top.coalesce(1).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch").parquet(state)
        batch.unpersist()

    return stream.writeStream.foreachBatch(both).option("checkpointLocation", checkpoint)


def daily_windows(stream: DataFrame, delay: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", delay).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.to_date("w.start").alias("ds"), "n")


def sliding_windows(stream: DataFrame, days: int = 7, delay: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", delay).groupBy(F.window("ts", f"{days} days", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.to_date("w.end").alias("ds"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, start, n: a processor's activity without a pause of ``gap``; batch or streaming."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("s.start").alias("start"), "n")
