"""Coverage, accuracy, sizes, degrees, path lengths and comparisons."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.storage import stored


def ratio(a: Column, b: Column) -> Column:
    return F.round(F.try_divide(a.cast("double"), b.cast("double")), 6)


def _count(df: DataFrame, name: str) -> DataFrame:
    return df.agg(F.count(F.lit(1)).alias(name))


def _beside(*frames: DataFrame) -> DataFrame:
    """One-row frames as one row."""
    return reduce(lambda a, b: a.crossJoin(b), frames)


def known_flows(known: DataFrame, got: DataFrame, keys: tuple[str, ...] = ("root", "node"), by: tuple[str, ...] = (), attributes: DataFrame | None = None) -> DataFrame:
    """[by,] n_known, n_got, n_both, coverage, accuracy; a ratio over nothing is null. What to measure ``by``
    (a consumer, an asset type) is a key, or comes from ``attributes``, which has it beside some of the keys."""
    k, g = known.select(*keys).distinct().withColumn("k", F.lit(1)), got.select(*keys).distinct().withColumn("g", F.lit(1))
    both = k.join(g, list(keys), "full")
    if attributes is not None:
        on = [c for c in attributes.columns if c in keys]
        both = both.join(attributes.select(*on, *[b for b in by if b not in keys]).distinct(), on, "left")
    out = (both.groupBy(*by) if by else both.groupBy()).agg(F.count("k").alias("n_known"), F.count("g").alias("n_got"), F.coalesce(F.sum(F.col("k") * F.col("g")), F.lit(0)).alias("n_both"))
    return out.withColumns({"coverage": ratio(F.col("n_both"), F.col("n_known")), "accuracy": ratio(F.col("n_both"), F.col("n_got"))})


def coverage(known: DataFrame, got: DataFrame, keys: tuple[str, ...] = ("root", "node")) -> float | None:
    return known_flows(known, got, keys).first().coverage


def accuracy(known: DataFrame, got: DataFrame, keys: tuple[str, ...] = ("root", "node")) -> float | None:
    return known_flows(known, got, keys).first().accuracy


def discrepancies(known: DataFrame, got: DataFrame, keys: tuple[str, ...] = ("root", "node"), nodes: DataFrame | None = None) -> DataFrame:
    """keys, kind: known flows that are missing, and returned ones that are unexpected; with what ``nodes`` (node, any
    metadata) tells of their targets."""
    k, g = known.select(*keys).distinct(), got.select(*keys).distinct()
    out = k.join(g, list(keys), "left_anti").withColumn("kind", F.lit("missing")).unionByName(g.join(k, list(keys), "left_anti").withColumn("kind", F.lit("unexpected")))
    return out if nodes is None else out.join(nodes, "node", "left")


def apply_review(known: DataFrame, reviewed: DataFrame, keys: tuple[str, ...] = ("root", "node")) -> DataFrame:
    """Where the review found the known set stale (``verdict='stale'``), missing flows leave it and unexpected ones join."""
    stale = reviewed.where("verdict = 'stale'")
    kept = known.select(*keys).join(stale.where("kind = 'missing'").select(*keys), list(keys), "left_anti")
    return kept.unionByName(stale.where("kind = 'unexpected'").select(*keys)).distinct()


def proxy_coverage(log: DataFrame, edges: DataFrame, threshold: float = 0.99) -> DataFrame:
    """n_log, n_seen, coverage, passed: logged processors that the graph also has."""
    seen = log.select("proc").distinct().join(edges.select("proc").distinct().withColumn("s", F.lit(1)), "proc", "left")
    out = seen.agg(F.count(F.lit(1)).alias("n_log"), F.count("s").alias("n_seen")).withColumn("coverage", ratio(F.col("n_seen"), F.col("n_log")))
    return out.withColumn("passed", F.col("coverage") >= threshold)


def stitch_quality(true: DataFrame, stitched: DataFrame) -> DataFrame:
    """n_stitched, n_true, precision, recall over (proc, src, dst)."""
    m = known_flows(true, stitched, ("proc", "src", "dst"))
    return m.select(F.col("n_got").alias("n_stitched"), F.col("n_known").alias("n_true"), F.col("accuracy").alias("precision"), F.col("coverage").alias("recall"))


def sizes(edges: DataFrame, by: tuple[str, ...] = ("ds", "granularity"), approximate: bool = False) -> DataFrame:
    distinct = F.approx_count_distinct if approximate else F.countDistinct
    return edges.groupBy(*by).agg(F.count(F.lit(1)).alias("edges"), distinct("provider").alias("providers"))


def nodes_and_edges(edges: DataFrame, by: str = "granularity") -> DataFrame:
    ends = edges.select(by, F.explode(F.array("src", "dst")).alias("node")).distinct().groupBy(by).agg(F.count(F.lit(1)).alias("nodes"))
    return ends.join(edges.groupBy(by).agg(F.count(F.lit(1)).alias("edges")), by)


def normalized_sizes(edges: DataFrame, base: str = "table") -> DataFrame:
    """period, granularity, edges, normalized (by the base granularity of the first period) and change
    to the period before. Few periods: the windows run over counts, not over edges."""
    n = edges.groupBy("period", "granularity").agg(F.count(F.lit(1)).alias("edges"))
    first = n.where(F.col("granularity") == base).agg(F.min_by("edges", "period").alias("one"))
    order = Window.partitionBy("granularity").orderBy("period")
    return n.crossJoin(F.broadcast(first)).select("period", "granularity", "edges", ratio(F.col("edges"), F.col("one")).alias("normalized"), ratio(F.col("edges") - F.lag("edges").over(order), F.lag("edges").over(order)).alias("change"))


def qi_share(edges: DataFrame) -> DataFrame:
    n = edges.groupBy("qi").agg(F.count(F.lit(1)).alias("n"))
    return n.crossJoin(F.broadcast(n.agg(F.sum("n").alias("total")))).select("qi", "n", ratio(F.col("n"), F.col("total")).alias("share"))


def degrees(edges: DataFrame, direction: str = "out") -> DataFrame:
    """node, degree: distinct neighbours."""
    a, b = ("src", "dst") if direction == "out" else ("dst", "src")
    return edges.select(F.col(a).alias("node"), F.col(b).alias("other")).distinct().groupBy("node").agg(F.count(F.lit(1)).alias("degree"))


def degree_cdf(edges: DataFrame, direction: str = "out") -> DataFrame:
    """degree, nodes, cdf: cumulated over the distinct degrees, never over nodes."""
    n = degrees(edges, direction).groupBy("degree").agg(F.count(F.lit(1)).alias("nodes"))
    up_to = F.sum("nodes").over(Window.orderBy("degree"))
    return n.crossJoin(F.broadcast(n.agg(F.sum("nodes").alias("total")))).select("degree", "nodes", ratio(up_to, F.col("total")).alias("cdf"))


def degree_summary(edges: DataFrame, direction: str = "out") -> DataFrame:
    """p95 (smallest degree with at least 95 % of nodes at or below), max_degree, share_1."""
    c = degree_cdf(edges, direction)
    one = F.coalesce(F.max(F.when(F.col("degree") == 1, F.col("cdf"))), F.lit(0.0))
    return c.agg(F.min(F.when(F.col("cdf") >= 0.95, F.col("degree"))).alias("p95"), F.max("degree").alias("max_degree"), one.alias("share_1"))


def degree_cdfs(views: dict[str, DataFrame]) -> DataFrame:
    """granularity, direction, degree, nodes, cdf of all views (src, dst) and both directions in one pass."""
    text = lambda c: F.col(c).cast("string").alias(c)
    every = reduce(DataFrame.unionByName, [e.select(F.lit(g).alias("granularity"), text("src"), text("dst")) for g, e in views.items()]).distinct()
    ends = F.array(F.struct(F.lit("out").alias("direction"), F.col("src").alias("node")), F.struct(F.lit("in").alias("direction"), F.col("dst").alias("node")))
    degree = every.select("granularity", F.explode(ends).alias("e")).groupBy("granularity", "e.direction", "e.node").agg(F.count(F.lit(1)).alias("degree"))
    n = degree.groupBy("granularity", "direction", "degree").agg(F.count(F.lit(1)).alias("nodes"))
    one = Window.partitionBy("granularity", "direction")
    up_to, whole = F.sum("nodes").over(one.orderBy("degree")), F.sum("nodes").over(one.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return n.select("granularity", "direction", "degree", "nodes", ratio(up_to, whole).alias("cdf"))


def degree_summaries(views: dict[str, DataFrame]) -> DataFrame:
    """granularity, direction, p95, max_degree, share_1 of all views and both directions."""
    one = F.coalesce(F.max(F.when(F.col("degree") == 1, F.col("cdf"))), F.lit(0.0))
    return degree_cdfs(views).groupBy("granularity", "direction").agg(F.min(F.when(F.col("cdf") >= 0.95, F.col("degree"))).alias("p95"), F.max("degree").alias("max_degree"), one.alias("share_1"))


def dag_projection(edges: DataFrame) -> DataFrame:
    return edges.where("src < dst").select("src", "dst").distinct()


def path_lengths(edges: DataFrame, most: int = 400) -> DataFrame:
    """node, length: hops of the longest path from each node of an acyclic graph. A node's length is the
    last round in which it still has a successor that survived the round before, so every round only
    joins the shrinking set of survivors."""
    links = stored(edges.select("src", "dst").distinct(), "links")
    nodes = stored(links.select(F.explode(F.array("src", "dst")).alias("node")).distinct(), "nodes")
    alive, settled = nodes, None
    for length in range(most + 1):
        ahead = stored(links.join(alive.select(F.col("node").alias("dst")), "dst", "left_semi").select(F.col("src").alias("node")).distinct(), "alive")
        ended = alive.join(ahead, "node", "left_anti").withColumn("length", F.lit(length).cast("bigint"))
        settled = ended if settled is None else settled.unionByName(ended)
        if ahead.isEmpty():
            return settled
        alive = ahead
    raise ValueError("a cycle, or a path above the limit")


def condensed(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(node, component), (src, dst between components): strongly connected components by colouring with
    the smallest id forward and backward, until every node has found its own. Nodes that nothing left
    leads to, or that lead to nothing left, are their own components and are peeled off first, so
    chains never wait for colours. Each round settles the smallest id's component at least."""
    links = stored(edges.select("src", "dst").where("src <> dst").distinct(), "links")
    nodes = stored(edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct(), "nodes")
    left, inner, done, parts = nodes, links, nodes.limit(0).withColumn("component", F.col("node")), 0
    while not left.isEmpty():
        kept = stored(inner.select(F.col("src").alias("node")).distinct().join(inner.select(F.col("dst").alias("node")).distinct(), "node", "left_semi"), "kept")
        if kept.count() < left.count():
            found = left.join(kept, "node", "left_anti").withColumn("component", F.col("node"))
        else:
            found = _firsts(left, inner)
            kept = stored(left.join(found, "node", "left_anti"), "left")
        done, parts, left = done.unionByName(found), parts + 1, kept
        if parts % 16 == 0:
            done = stored(done, "components")
        inner = stored(inner.join(left.select(F.col("node").alias("src")), "src", "left_semi").join(left.select(F.col("node").alias("dst")), "dst", "left_semi"), "inner")
    done = stored(done, "components")
    out = links.join(done.select(F.col("node").alias("src"), F.col("component").alias("a")), "src").join(done.select(F.col("node").alias("dst"), F.col("component").alias("b")), "dst")
    return done, out.where("a <> b").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()


def _firsts(left: DataFrame, inner: DataFrame) -> DataFrame:
    """node, component: for each colour the component of its smallest id."""
    colour = left.withColumn("c", F.col("node"))
    while True:  # the smallest id that reaches each node
        better = inner.join(colour.select(F.col("node").alias("src"), "c"), "src").groupBy(F.col("dst").alias("node")).agg(F.min("c").alias("d"))
        after = stored(colour.join(better, "node", "left").select("node", F.least("c", F.coalesce("d", "c")).alias("c"), F.col("c").alias("was")), "colour")
        colour = after.select("node", "c")
        if after.where("c <> was").isEmpty():
            break
    same = stored(inner.join(colour.select(F.col("node").alias("src"), F.col("c").alias("a")), "src").join(colour.select(F.col("node").alias("dst"), F.col("c").alias("b")), "dst").where("a = b").select("src", "dst"), "same")
    back = stored(colour.where("node = c").select("node", "c"), "back")
    front, steps = back, 0
    while True:  # nodes of a colour that reach its smallest id
        step = same.join(front.select(F.col("node").alias("dst"), "c"), "dst").select(F.col("src").alias("node"), "c").distinct().join(back, ["node", "c"], "left_anti")
        front = stored(step, "back")
        if front.isEmpty():
            return back.select("node", F.col("c").alias("component"))
        back, steps = back.unionByName(front), steps + 1
        if steps % 16 == 0:
            back = stored(back, "back")


def path_length_cdf(lengths: DataFrame) -> DataFrame:
    n = lengths.groupBy("length").agg(F.count(F.lit(1)).alias("nodes"))
    return n.crossJoin(F.broadcast(n.agg(F.sum("nodes").alias("total")))).select("length", "nodes", ratio(F.sum("nodes").over(Window.orderBy("length")), F.col("total")).alias("cdf"))


def fp_share(column_nodes: DataFrame, exact_nodes: DataFrame) -> DataFrame:
    """Both sizes, and the share of column results that the finer view does not have."""
    e = exact_nodes.select("node").distinct().withColumn("e", F.lit(1))
    out = column_nodes.select("node").distinct().join(e, "node", "left").agg(F.count(F.lit(1)).alias("column_nodes"), F.count("e").alias("exact_nodes"))
    return out.withColumn("fp_share", ratio(F.col("column_nodes") - F.col("exact_nodes"), F.col("column_nodes")))


def prune_ratio(parts: list[tuple[str, DataFrame, DataFrame]]) -> DataFrame:
    """graph, before, after, reduction."""
    out = [_beside(_count(b, "before"), _count(a, "after")).select(F.lit(name).alias("graph"), "before", "after", ratio(F.col("before") - F.col("after"), F.col("before")).alias("reduction")) for name, b, a in parts]
    return reduce(DataFrame.unionByName, out)


def check_versions(prod: DataFrame, trial: DataFrame, known: DataFrame, bound: float = 0.2) -> DataFrame:
    """check, prod, trial, change, passed: size of two answers within ``bound``, and known nodes still found."""
    size = _beside(_count(prod, "prod"), _count(trial, "trial")).select(F.lit("size").alias("check"), "prod", "trial")
    found = _beside(_count(known, "prod"), _count(known.join(trial.select("node"), "node", "left_semi"), "trial")).select(F.lit("known").alias("check"), "prod", "trial")
    both = size.unionByName(found).withColumn("change", ratio(F.col("trial") - F.col("prod"), F.col("prod")))
    return both.withColumn("passed", F.when(F.col("check") == "size", F.abs("change") <= bound).otherwise(F.col("change") == 0))
