"""The column-partition view: partition pairs with pruning, and traversal on their product."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.storage import BROADCAST_ROWS, bounded, stored, stored_counted
from .traverse import follow

STATE = ("col", "part")


def partition_copied(col_edges: DataFrame, part_columns: DataFrame) -> DataFrame:
    """proc, src_tbl, dst_tbl whose partition column is copied: ``part_columns`` (tbl, col)."""
    s, d = part_columns.select(F.col("tbl").alias("src_tbl"), F.col("col").alias("src")), part_columns.select(F.col("tbl").alias("dst_tbl"), F.col("col").alias("dst"))
    return col_edges.where("category = 'copy'").join(bounded(s), ["src_tbl", "src"]).join(bounded(d), ["dst_tbl", "dst"]).select("proc", "src_tbl", "dst_tbl").distinct()


def partition_edges(reads: DataFrame, writes: DataFrame, prune: bool = True) -> DataFrame:
    """proc, src, src_part, dst, dst_part: all read with all written partitions of a processor. With
    ``prune``, processors that copy the partition column are joined on its value as well, so
    unequal pairs are never made. ``reads``: proc, tbl, per, copied; ``writes``: proc, tbl, per."""
    w = writes.select("proc", F.col("tbl").alias("dst"), F.col("per").alias("dst_part"))
    r = reads.select("proc", F.col("tbl").alias("src"), F.col("per").alias("src_part"), "copied")
    columns = ("proc", "src", "src_part", "dst", "dst_part")
    if not prune:
        return r.join(w, "proc").select(*columns)
    equal = r.where("copied").withColumn("dst_part", F.col("src_part")).join(w, ["proc", "dst_part"]).select(*columns)
    return equal.unionByName(r.where("not copied").join(w, "proc").select(*columns))


def count_pairs(reads: DataFrame, writes: DataFrame) -> DataFrame:
    """proc, src, dst (tables), before, after: partition pairs without and with pruning, counted from the partitions of
    either side; no pair is made."""
    r = reads.groupBy("proc", F.col("tbl").alias("src"), "copied").agg(F.count(F.lit(1)).alias("r"))
    w = writes.groupBy("proc", F.col("tbl").alias("dst")).agg(F.count(F.lit(1)).alias("w"))
    every = r.join(w, "proc").select("proc", "src", "dst", "copied", (F.col("r") * F.col("w")).alias("before"))
    equal = reads.where("copied").select("proc", F.col("tbl").alias("src"), "per").join(writes.select("proc", F.col("tbl").alias("dst"), "per"), ["proc", "per"])
    equal = equal.groupBy("proc", "src", "dst").agg(F.count(F.lit(1)).alias("equal"))
    after = F.when(F.col("copied"), F.coalesce("equal", F.lit(0))).otherwise(F.col("before"))
    return every.join(equal, ["proc", "src", "dst"], "left").select("proc", "src", "dst", "before", after.alias("after"))


def prune_pairs(pairs: DataFrame, copied: DataFrame) -> DataFrame:
    """The same on existing pairs: unequal ones of ``copied`` processors (proc) go."""
    unequal = pairs.where("src_part <> dst_part").join(copied.select("proc").distinct(), "proc", "left_semi")
    return pairs.join(unequal, ["proc", "src", "src_part", "dst", "dst_part"], "left_anti")


def build(col_edges: DataFrame, pairs: DataFrame, missing: str = "drop") -> DataFrame:
    """Column edges with the partition pairs of the same processor and tables. ``missing='wildcard'``
    carries edges without any pair under null partitions. Keys start with the processor, so the
    exchange of one join serves the other."""
    p = pairs.select("proc", F.col("src").alias("src_tbl"), F.col("dst").alias("dst_tbl"), "src_part", "dst_part").distinct()
    joined = col_edges.join(p, ["proc", "src_tbl", "dst_tbl"], "left" if missing == "wildcard" else "inner")
    rest = [c for c in ("qi", "category", "clause", "ds", "provider") if c in col_edges.columns]
    return joined.select("proc", F.col("src").alias("src_col"), "src_part", F.col("dst").alias("dst_col"), "dst_part", *rest)


#: A partition that is not known; it may be any.
ANY = "*"


def reach(cp: DataFrame, roots: DataFrame, max_hops: int, where: Column | None = None) -> DataFrame:
    """col, part, hop from root columns (column node; all partitions) or root states (node, part).

    A null partition of an edge (see ``build``) may be any: such an edge is followed from every state of its
    column, and what it leads to, in an unknown partition (null), goes on by every edge of the column.
    Each case is an equality of its own, so no join has an alternative in its condition."""
    e = (cp if where is None else cp.where(where)).select("src_col", "src_part", "dst_col", "dst_part").distinct()
    kind = dict(e.dtypes)["src_part"]
    state = lambda c, p: F.struct(F.col(c).alias("col"), p.cast("string").alias("part"))
    known = e.where("src_part is not null and dst_part is not null")
    links = known.select(state("src_col", F.col("src_part")).alias("src"), state("dst_col", F.col("dst_part")).alias("dst"))
    open_, n_open = stored_counted(e.where("src_part is null or dst_part is null").select("src_col", "dst_col").distinct(), "open")
    if n_open:
        ends = known.select(F.col("src_col").alias("col"), F.col("src_part").cast("string").alias("part")).unionByName(known.select(F.col("dst_col").alias("col"), F.col("dst_part").cast("string").alias("part"))).distinct()
        every = ends.unionByName(open_.select(F.explode(F.array("src_col", "dst_col")).alias("col"), F.lit(ANY).alias("part"))).distinct()
        narrow = F.broadcast(open_) if n_open <= BROADCAST_ROWS else open_
        wild = every.join(narrow, F.col("col") == F.col("src_col")).select(state("src_col", F.col("part")).alias("src"), state("dst_col", F.lit(ANY)).alias("dst"))
        onward = known.join(narrow.select(F.col("dst_col").alias("src_col")).distinct(), "src_col", "left_semi").select(state("src_col", F.lit(ANY)).alias("src"), state("dst_col", F.col("dst_part")).alias("dst"))
        links = links.unionByName(wild).unionByName(onward)
    links = stored(links.distinct(), "states")
    states = links.select(F.col("src").alias("node")).distinct()
    if "part" in roots.columns:
        start = roots.select(state("node", F.col("part")).alias("node"))
    else:
        start = states.join(bounded(roots.select(F.col("node").alias("_root"))), F.col("node.col") == F.col("_root"), "left_semi")
    found = follow(links, start, max_hops)
    return found.select("node.col", F.nullif("node.part", F.lit(ANY)).cast(kind).alias("part"), "hop")


def columns_of(states: DataFrame) -> DataFrame:
    return states.groupBy(F.col("col").alias("node")).agg(F.min("hop").alias("hop"))


def reach_lazily(col_edges: DataFrame, pairs: DataFrame, roots: DataFrame, max_hops: int) -> DataFrame:
    """Without the materialised view: each hop joins only the frontier's column edges with their pairs."""
    p = pairs.select("proc", F.col("src").alias("src_tbl"), F.col("dst").alias("dst_tbl"), "src_part", "dst_part").distinct()
    first = col_edges.join(roots.select(F.col("node").alias("src")), "src", "left_semi").join(p, ["proc", "src_tbl", "dst_tbl"])
    seen = frontier = stored(first.select(F.col("src").alias("col"), F.col("src_part").alias("part")).distinct().withColumn("hop", F.lit(0).cast("bigint")), "lazy")
    for hop in range(1, max_hops + 1):
        now = frontier.select(F.col("col").alias("src"), F.col("part").alias("src_part"))
        step = col_edges.join(now.select("src").distinct(), "src", "left_semi").join(p, ["proc", "src_tbl", "dst_tbl"]).join(now, ["src", "src_part"])
        step = step.select(F.col("dst").alias("col"), F.col("dst_part").alias("part")).distinct().join(seen, ["col", "part"], "left_anti")
        frontier = stored(step.withColumn("hop", F.lit(hop).cast("bigint")), "lazy")
        if frontier.isEmpty():
            break
        seen = seen.unionByName(frontier)
    return seen
