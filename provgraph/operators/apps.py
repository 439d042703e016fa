"""Uses of the graph: debugging, recovery, removal, collocation, labels, deprecation and data age."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import bounded, stored, stored_counted
from .traverse import TraversalSpec, adjacency, follow, reach


def blocking_upstream(edges: DataFrame, node, unfinished: DataFrame, hops: int = 10) -> DataFrame:
    """node, hop: unfinished nodes upstream of ``node`` with nothing unfinished above them."""
    up = reach(edges, edges.sparkSession.createDataFrame([(node,)], f"node {dict(edges.dtypes)['src']}"), TraversalSpec(direction="up", max_hops=hops))
    late = stored(up.where("hop > 0").join(unfinished.select("node"), "node", "left_semi"), "late")
    feeds = edges.select("src", "dst").distinct().join(late.select(F.col("node").alias("src")), "src", "left_semi").where("src <> dst").select(F.col("dst").alias("node")).distinct()
    return late.join(feeds, "node", "left_anti")


def recovery_plan(edges: DataFrame, bad: DataFrame, hops: int = 10) -> DataFrame:
    """node, step: what to rerun after ``bad`` (column node), each after all it depends on where the
    affected part has no cycle; nodes on cycles follow at the last step."""
    hit = stored(reach(edges, bad, TraversalSpec(max_hops=hops)).select("node"), "hit")
    inner = stored(edges.select("src", "dst").where("src <> dst").distinct().join(hit.select(F.col("node").alias("src")), "src", "left_semi").join(hit.select(F.col("node").alias("dst")), "dst", "left_semi"), "inner")
    left, out, step = hit, None, 0
    while True:
        waits = inner.join(left.select(F.col("node").alias("src")), "src", "left_semi").select(F.col("dst").alias("node")).distinct()
        ready = stored(left.join(waits, "node", "left_anti"), "ready")
        last = ready.isEmpty()
        now = (left if last else ready).withColumn("step", F.lit(step).cast("bigint"))
        out = now if out is None else out.unionByName(now)
        if last:
            return out
        left, step = stored(left.join(ready, "node", "left_anti"), "left"), step + 1


def recovery_tasks(edges: DataFrame, plan: DataFrame) -> DataFrame:
    """proc, step: the processors that write what a recovery plan (node, step) makes anew from what it holds; each runs
    at the first step of what it writes."""
    bad = plan.select("node")
    inside = edges.select("proc", "src", "dst").distinct().join(bounded(bad.withColumnRenamed("node", "src")), "src", "left_semi")
    return inside.join(bounded(plan), F.col("dst") == F.col("node")).groupBy("proc").agg(F.min("step").alias("step"))


def with_owners(evidence: DataFrame, processors: DataFrame) -> DataFrame:
    """Evidence (proc, ...) with what is known of its processors (proc, owner, code); null where nothing is."""
    return evidence.join(processors, "proc", "left")


def unused_assets(edges: DataFrame, assets: DataFrame, active: DataFrame, hops: int = 50) -> DataFrame:
    """Assets (node) that feed nothing active, themselves included."""
    used = reach(edges, active, TraversalSpec(direction="up", max_hops=hops)).select("node")
    return assets.select("node").distinct().join(used, "node", "left_anti")


def collocation_pairs(edges: DataFrame, most: int | None = None) -> DataFrame:
    """a, b, weight: tables used by one processor, each pair once per processor. Processors of more than ``most``
    tables, whose pairs grow with the square, say little of any two and may be left out."""
    use = edges.select("proc", F.explode(F.array("src", "dst")).alias("t")).distinct()
    if most is not None:
        use = use.join(bounded(use.groupBy("proc").count().where(F.col("count") > most).select("proc")), "proc", "left_anti")
    other = use.withColumnRenamed("t", "b")
    return use.withColumnRenamed("t", "a").join(other, "proc").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("weight"))


def collocation_groups(pairs: DataFrame, least: int) -> DataFrame:
    """node, namespace: tables connected by pairs of at least ``least``, under their smallest name."""
    links = stored(pairs.where(F.col("weight") >= least).select("a", "b"), "pairs")
    both = links.select(F.col("a").alias("src"), F.col("b").alias("dst")).unionByName(links.select(F.col("b").alias("src"), F.col("a").alias("dst")))
    label = both.select(F.col("src").alias("node")).distinct().withColumn("namespace", F.col("node"))
    while True:  # labels only fall, so this ends
        near = both.join(label.select(F.col("node").alias("dst"), "namespace"), "dst").groupBy(F.col("src").alias("node")).agg(F.min("namespace").alias("n"))
        after = stored(label.join(near, "node").select("node", F.least("namespace", "n").alias("namespace")), "groups")
        if after.exceptAll(label).isEmpty():
            break
        label = after
    return label


def namespaces(pairs: DataFrame, most: int) -> DataFrame:
    """node, namespace: tables grouped greedily, the heaviest pairs of groups first, at most ``most`` tables together.
    In a round every group looks for the partner it weighs most with among those it still fits, and two that choose
    each other become one (under the smaller name); weights between groups are sums over their tables."""
    links = stored(pairs.select("a", "b", "weight").where("a <> b"), "pairs")
    member = stored(links.select(F.explode(F.array("a", "b")).alias("node")).distinct().withColumn("namespace", F.col("node")), "namespaces")
    while True:
        named = links.join(member.select(F.col("node").alias("a"), F.col("namespace").alias("x")), "a").join(member.select(F.col("node").alias("b"), F.col("namespace").alias("y")), "b").where("x <> y")
        weight = named.groupBy(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).agg(F.sum("weight").alias("weight"))
        size = member.groupBy("namespace").agg(F.count(F.lit(1)).alias("size"))
        fits = weight.join(size.select(F.col("namespace").alias("x"), F.col("size").alias("p")), "x").join(size.select(F.col("namespace").alias("y"), F.col("size").alias("q")), "y").where(F.col("p") + F.col("q") <= most)
        fits = stored(fits.select("x", "y", "weight"), "fits")
        ends = fits.select(F.col("x").alias("g"), "x", "y", "weight").unionByName(fits.select(F.col("y").alias("g"), "x", "y", "weight"))
        # of equal weights the pair of the smaller names wins, for both of its groups alike
        best = ends.groupBy("g").agg(F.max("weight").alias("weight")).join(ends, ["g", "weight"]).groupBy("g").agg(F.min(F.struct("x", "y")).alias("pair"))
        merged = best.groupBy("pair").agg(F.count(F.lit(1)).alias("c")).where("c = 2").select(F.col("pair.x").alias("into"), F.col("pair.y").alias("namespace"))
        merged, n = stored_counted(merged, "merged")
        if not n:
            return member
        member = stored(member.join(bounded(merged), "namespace", "left").select("node", F.coalesce("into", "namespace").alias("namespace")), "namespaces")


def propagate_labels(edges: DataFrame, labels: DataFrame, spec: TraversalSpec) -> DataFrame:
    """node, label, root, hop: labels (node, label) pushed along flows, the nearest origin kept."""
    links = adjacency(edges, spec)
    start = labels.select("node", F.col("label"), F.col("node").alias("root"))
    found = follow(links, start, spec.max_hops, ("node", "label", "root"))
    return found.groupBy("node", "label").agg(F.min_by("root", F.struct("hop", "root")).alias("root"), F.min("hop").alias("hop"))


def dependents(edges: DataFrame, asset) -> DataFrame:
    """proc, access: processors that still read or write ``asset``."""
    reads = edges.where(F.col("src") == F.lit(asset)).select("proc", F.lit("read").alias("access"))
    return reads.unionByName(edges.where(F.col("dst") == F.lit(asset)).select("proc", F.lit("write").alias("access"))).distinct()


def age_lag(flows: DataFrame) -> DataFrame:
    """src, dst, lag: the worst positive distance in days from the read to the written date."""
    return flows.groupBy("src", "dst").agg(F.max(F.greatest(F.lit(0), F.datediff("write_date", "read_date"))).cast("bigint").alias("lag"))


def accumulated_lag(lags: DataFrame, retention: DataFrame, n: int, filtered: DataFrame | None = None, rounds: int | None = None) -> DataFrame:
    """node, lag, retention, violates: the worst sum of lags along a path, never above n + 1 (so cycles
    end), zero where deleted users are filtered; violation at lag + retention >= n."""
    lags = stored(lags, "lags")
    ways = bounded(lags)
    nodes = lags.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    clear = bounded(filtered.select("node").distinct().withColumn("f", F.lit(True))) if filtered is not None else None
    state = stored(nodes.withColumn("lag", F.lit(0).cast("bigint")), "age")
    done = 0
    while True:  # lags only rise up to n + 1, so this ends
        if done == rounds:
            raise ValueError("lags that have not settled within the limit of rounds")
        done += 1
        into = ways.join(state.select(F.col("node").alias("src"), F.col("lag").alias("before")), "src").groupBy(F.col("dst").alias("node")).agg(F.max(F.col("before") + F.col("lag")).alias("sum"))
        after = state.join(into, "node", "left").select("node", F.least(F.greatest("lag", F.coalesce("sum", F.lit(0))), F.lit(n + 1)).alias("lag"), F.col("lag").alias("was"))
        if clear is not None:
            after = after.join(clear, "node", "left").select("node", F.when(F.col("f"), F.lit(0).cast("bigint")).otherwise(F.col("lag")).alias("lag"), "was")
        after, moved = stored_counted(after, "age", changed=F.expr("lag <> was"))
        state = after.select("node", "lag")
        if not moved:
            break
    kept = F.coalesce("retention", F.lit(0))
    return state.join(retention, "node", "left").select("node", "lag", kept.alias("retention"), (F.col("lag") + kept >= n).alias("violates"))


def _kept(retention: DataFrame, cut: DataFrame, least: int) -> DataFrame:
    held = retention.join(bounded(cut.select("node").withColumn("cut", F.lit(True))), "node", "left")
    return held.select("node", F.when(F.col("cut"), F.least("retention", F.lit(least).cast("bigint"))).otherwise(F.col("retention")).alias("retention"))


#: Rounds in which filters may still be taken back; longer paths and circles are settled by filters that stay.
FREE_ROUNDS = 48


def plan_remediation(lags: DataFrame, retention: DataFrame, n: int, method: str = "greedy", least_retention: int = 0, free_rounds: int = FREE_ROUNDS) -> DataFrame:
    """action ('filter' deleted users, or cut the 'retention'), node: after these no table violates the limit.

    Greedy: a table that violates by its retention alone is cut to the least. Then all tables decide together, round by
    round: each takes the worst lag of those before it, and filters where that breaks its limit, which ends its lag
    and that of all below it. On a graph without circles this settles in as many rounds as its longest path, and
    filters as late as possible, which is the least on a path. Where it does not settle, filters stay from
    then on and lags only rise, so it ends as well. One join a round, however many tables act in it.
    Exact: the smallest set for each connected part of the graph, each in a task of its own; parts of at
    most MOST_TABLES tables. A limit that even the least retention breaks has no plan and raises."""
    if least_retention >= n:
        raise ValueError("the least retention breaks the limit by itself")
    if method == "exact":
        return _exact_parts(lags, retention, n, least_retention)
    lags = stored(lags.where("src <> dst").groupBy("src", "dst").agg(F.max("lag").alias("lag")), "lags")
    ways = bounded(lags)
    tables = lags.select(F.explode(F.array("src", "dst")).alias("node")).unionByName(retention.select("node")).distinct()
    cut = F.coalesce("retention", F.lit(0)) >= n
    held = tables.join(retention, "node", "left").select("node", F.when(cut, least_retention).otherwise(F.coalesce("retention", F.lit(0))).cast("bigint").alias("kept"), cut.alias("cut"))
    start = stored(held.withColumns({"x": F.lit(0).cast("bigint"), "f": F.lit(False)}), "remedies")
    state, turn, free = start, 0, True
    while True:
        turn += 1
        into = ways.join(state.select(F.col("node").alias("src"), "x"), "src").groupBy(F.col("dst").alias("node")).agg(F.max(F.col("x") + F.col("lag")).alias("sum"))
        cand = F.least(F.coalesce("sum", F.lit(0)), F.lit(n + 1))
        worst = cand if free else F.greatest("x", cand)
        breaks = worst + F.col("kept") >= n
        filters = breaks if free else F.col("f") | breaks
        after = state.join(into, "node", "left").select("node", "kept", "cut", F.when(filters, F.lit(0)).otherwise(worst).cast("bigint").alias("x"), filters.alias("f"), F.col("x").alias("x0"), F.col("f").alias("f0"))
        after, moved = stored_counted(after, "remedies", changed=F.expr("x <> x0 or f <> f0"))
        state = after.drop("x0", "f0")
        if not moved:
            break
        if free and turn == free_rounds:
            free, state = False, state.withColumn("x", F.lit(0).cast("bigint"))
    acts = F.array_compact(F.array(F.when(F.col("f"), F.lit("filter")), F.when(F.col("cut"), F.lit("retention"))))
    return state.select(F.explode(acts).alias("action"), "node")


#: Tables of a connected part that the exact method takes.
MOST_TABLES = 16


def _exact_parts(lags: DataFrame, retention: DataFrame, n: int, least_retention: int) -> DataFrame:
    edges = lags.where("src <> dst").groupBy("src", "dst").agg(F.max("lag").alias("lag"))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    alone = retention.select("node").join(ends, "node", "left_anti")
    parts = collocation_groups(edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.lit(1).alias("weight")), 1).unionByName(alone.select("node", F.col("node").alias("namespace")))
    parts = stored(parts, "parts")
    largest = parts.groupBy("namespace").count().agg(F.max("count")).first()[0] or 0
    if largest > MOST_TABLES:
        raise ValueError(f"the exact method takes connected parts of at most {MOST_TABLES} tables, not {largest}")
    inner = edges.join(parts.withColumnRenamed("node", "src"), "src").select("namespace", F.col("src").alias("node"), F.col("dst").alias("other"), F.col("lag").cast("bigint").alias("number"))
    kept = parts.join(retention, "node", "left").select("namespace", "node", F.lit(None).cast(dict(parts.dtypes)["node"]).alias("other"), F.coalesce("retention", F.lit(0)).cast("bigint").alias("number"))
    kind = dict(parts.dtypes)["node"]

    def solve(rows):
        import pandas as pd

        one = rows[rows.other.isna()]
        ways = rows[~rows.other.isna()]
        best = _smallest(list(zip(ways.node, ways.other, ways.number, strict=True)), dict(zip(one.node, one.number, strict=True)), n, least_retention)
        return pd.DataFrame(best, columns=["action", "node"])

    return inner.unionByName(kept).groupBy("namespace").applyInPandas(solve, f"action string, node {kind}")


def _smallest(edges: list[tuple], kept: dict, n: int, least: int) -> list[tuple[str, object]]:
    """The smallest set of actions, by trying sets of growing size."""
    nodes = sorted(kept)
    into: dict = {t: [(s, w) for s, d, w in edges if d == t] for t in nodes}

    def fine(actions) -> bool:
        filtered, cut = {t for k, t in actions if k == "filter"}, {t for k, t in actions if k == "retention"}
        lag = dict.fromkeys(nodes, 0)
        while True:  # lags only rise, up to n + 1
            after = {d: 0 if d in filtered else min(n + 1, max([lag[d], *(lag[s] + w for s, w in into[d])])) for d in nodes}
            if after == lag:
                break
            lag = after
        return all(lag[t] + (min(least, kept[t]) if t in cut else kept[t]) < n for t in nodes)

    actions = [("filter", t) for t in nodes] + [("retention", t) for t in nodes]
    return next(list(some) for size in range(len(actions) + 1) for some in combinations(actions, size) if fine(some))
