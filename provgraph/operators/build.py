"""Construction of the global graph: deduplication, stitching, daily graphs and versions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.storage import bounded


def dedupe(edges: DataFrame, keys: Sequence[str] = ("src", "dst"), keep: str = "best_qi", evidence: str = "proc", most: int | None = None) -> DataFrame:
    """One row per key with the best QI and the number of rows; ``keep='evidence_set'`` adds all
    pieces of evidence, or the ``most`` smallest if that is given; ``keep='first'`` the smallest one."""
    aggregates = [F.min("qi").alias("qi"), F.count(F.lit(1)).alias("n_evidence")]
    if keep == "evidence_set":
        every = F.sort_array(F.collect_set(evidence))
        aggregates.append((every if most is None else F.slice(every, 1, most)).alias("evidence"))
    elif keep == "first":
        aggregates.append(F.min_by(evidence, F.struct("qi", evidence)).alias("evidence"))
    return edges.groupBy(*keys).agg(*aggregates)


def drop_internal(halves: DataFrame, rule: Column) -> DataFrame:
    """Halves without accesses that an engine makes for itself."""
    return halves.where(~F.coalesce(rule, F.lit(False)))


def fans(halves: DataFrame, keys: Sequence[str] = ("proc",)) -> DataFrame:
    read = F.col("access") == "read"
    return halves.groupBy(*keys).agg(F.sum(read.cast("bigint")).alias("n_read"), F.sum((~read).cast("bigint")).alias("n_write")).withColumn("fan", F.col("n_read") * F.col("n_write"))


def superconnectors(halves: DataFrame, bound: int, keys: Sequence[str] = ("proc",)) -> DataFrame:
    """Processors whose reads times writes exceed ``bound``."""
    return fans(halves, keys).where(F.col("fan") > bound)


def stitch(halves: DataFrame, keys: Sequence[str] = ("proc", "ds"), max_fan: int | None = None, within: Column | None = None) -> DataFrame:
    """Every read of a processor joined with every write: keys, src, dst, qi 4, derivation.

    ``halves``: keys, asset, access; repeated rows count once. Processors over ``max_fan`` are
    left out (see ``leftovers``). ``within``: a condition on the aliases r and w, such as a
    distance in time. Both sides are dealt by the same keys, so one exchange serves both."""
    one = halves.select(*keys, "asset", "access", *(["ts"] if within is not None and "ts" in halves.columns else [])).distinct()
    if max_fan is not None:
        one = one.join(bounded(superconnectors(one, max_fan, keys).select(*keys)), [*keys], "left_anti")
    r, w = one.where("access = 'read'").alias("r"), one.where("access = 'write'").alias("w")
    same = [F.col(f"r.{k}") == F.col(f"w.{k}") for k in keys]
    joined = r.join(w, [*same, *([within] if within is not None else [])])
    out = joined.select(*[F.col(f"r.{k}").alias(k) for k in keys], F.col("r.asset").alias("src"), F.col("w.asset").alias("dst"))
    return (out.distinct() if within is not None else out).withColumns({"qi": F.lit(4).cast("bigint"), "derivation": F.lit("stitched")})


def leftovers(halves: DataFrame, keys: Sequence[str] = ("proc", "ds"), max_fan: int | None = None) -> DataFrame:
    """Halves that stay: of processors without the other side, and of superconnectors."""
    one = halves.select(*keys, "asset", "access").distinct()
    lonely = fans(one, keys).where((F.col("fan") == 0) | (F.lit(max_fan is not None) & (F.col("fan") > F.lit(max_fan or 0))))
    return one.join(lonely.select(*keys), [*keys], "left_semi")


def unite(complete: DataFrame, halves: DataFrame, keys: Sequence[str] = ("proc", "ds"), max_fan: int | None = None) -> DataFrame:
    """The global graph in one table: src, dst, qi, derivation, n_evidence. Declared edges, edges stitched from halves, and
    the halves that stay (one end null). Where a flow is both declared and stitched, the declared one counts.
    ``complete``: src, dst, qi and, to be kept apart by them, granularity and experiment if both sides have them."""
    apart = [c for c in ("granularity", "experiment") if c in complete.columns and c in halves.columns]
    by = [*keys, *apart]
    made = stitch(halves, by, max_fan).select("src", "dst", F.col("qi").cast("bigint").alias("qi"), *apart, F.lit("stitched").alias("derivation"))
    rest = leftovers(halves, by, max_fan)
    read = F.col("access") == "read"
    open_ = rest.select(F.when(read, F.col("asset")).alias("src"), F.when(~read, F.col("asset")).alias("dst"), F.lit(4).cast("bigint").alias("qi"), *apart, F.lit("half").alias("derivation"))
    declared = complete.select("src", "dst", F.col("qi").cast("bigint").alias("qi"), *apart, F.lit("declared").alias("derivation"))
    every = declared.unionByName(made).unionByName(open_)
    return every.groupBy("src", "dst", *apart).agg(F.min("qi").alias("qi"), F.min_by("derivation", F.struct("qi", "derivation")).alias("derivation"), F.count(F.lit(1)).alias("n_evidence"))


def interval_stitch(reads: DataFrame, writes: DataFrame, seconds: int) -> DataFrame:
    """proc, src, dst: a read at most ``seconds`` before a write of the same processor. Times are cut
    into buckets of that width, so the range condition becomes two equalities."""
    b = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / seconds)
    r = reads.select("proc", F.col("asset").alias("src"), F.col("ts").alias("r_ts"), F.explode(F.array(b("ts"), b("ts") + 1)).alias("bucket"))
    w = writes.select("proc", F.col("asset").alias("dst"), F.col("ts").alias("w_ts"), b("ts").alias("bucket"))
    near = (F.col("w_ts") >= F.col("r_ts")) & (F.col("w_ts") <= F.col("r_ts") + F.make_dt_interval(secs=F.lit(seconds)))
    return r.join(w, ["proc", "bucket"]).where(near).select("proc", "src", "dst").distinct()


def daily(edges: DataFrame, ds: str) -> DataFrame:
    return edges.where(F.col("ds") == F.lit(ds).cast("date"))


def lookback(edges: DataFrame, ds: str, days: int, keys: Sequence[str] = ("src", "dst")) -> DataFrame:
    """Edges of the ``days`` days up to ``ds``, merged."""
    end = F.lit(ds).cast("date")
    return dedupe(edges.where(F.col("ds").between(F.date_sub(end, days - 1), end)), keys)


def versions(edges: DataFrame, tag: Column) -> tuple[DataFrame, DataFrame]:
    """(production only, production and experiment)."""
    return edges.where(~F.coalesce(tag, F.lit(False))), edges
