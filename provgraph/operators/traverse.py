"""Traversals: reachability, the granularity sweep, curation, evidence and witness paths.

Every hop is one join of the frontier with the adjacency, an anti join with what was seen,
and a write to shared storage that cuts the lineage and counts the new frontier. Frontiers and
what was seen are broadcast only while these counts are small."""

from __future__ import annotations

import uuid
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.storage import BROADCAST_ROWS, bounded, scratch, stored, stored_counted


@dataclass(frozen=True)
class TraversalSpec:
    """Filters of a request. Levels of doubt above ``max_qi`` are not followed."""

    direction: str = "down"
    max_hops: int = 10
    max_qi: int = 4
    categories: tuple[str, ...] | None = None
    clauses: tuple[str, ...] | None = None
    providers: tuple = ()
    asset_types: tuple[str, ...] | None = None
    pause_degree: int | None = None
    pause_roots: bool = False
    per_root: bool = False

    def confident(self) -> Column:
        return F.coalesce(F.col("qi"), F.lit(4)) <= self.max_qi

    def wanted(self) -> Column:
        out = F.lit(True)
        if self.categories is not None:
            out = out & F.col("category").isin(*self.categories)
        if self.clauses is not None:
            out = out & F.col("clause").isin(*self.clauses)
        if self.providers:
            out = out & F.col("provider").isin(*self.providers)
        return out


@dataclass
class RunStats:
    """What a run did: hops and, for each, the size of the frontier it found."""

    hops: int = 0
    frontier: list[int] = field(default_factory=list)

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame([(k + 1, n) for k, n in enumerate(self.frontier)], "hop bigint, new_nodes bigint")


def oriented(edges: DataFrame, direction: str) -> DataFrame:
    if direction == "up":
        return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *[c for c in edges.columns if c not in ("src", "dst")])
    return edges


def of_types(edges: DataFrame, spec: TraversalSpec, types: DataFrame | None) -> DataFrame:
    """Oriented edges without those into assets of other types than the request asks for.
    ``types``: node, asset_type."""
    if spec.asset_types is None:
        return edges
    if types is None:
        raise ValueError("a filter of asset types needs the types of nodes")
    wanted = types.where(F.col("asset_type").isin(*spec.asset_types)).select(F.col("node").alias("dst")).distinct()
    return edges.join(bounded(wanted), "dst", "left_semi")


def adjacency(edges: DataFrame, spec: TraversalSpec, types: DataFrame | None = None) -> DataFrame:
    """Narrow, distinct (src, dst) of the edges to follow, stored once for all hops."""
    followed = oriented(edges.where(spec.confident() & spec.wanted()), spec.direction).select("src", "dst").where("src is not null and dst is not null")
    return stored(of_types(followed, spec, types).distinct(), "adjacency")


def heavy_nodes(edges: DataFrame, bound: int) -> DataFrame:
    """Nodes with at least ``bound`` distinct neighbours ahead."""
    return edges.groupBy("src").agg(F.countDistinct("dst").alias("degree")).where(F.col("degree") >= bound).select(F.col("src").alias("node"))


class Seen:
    """What a traversal has found, hop by hop, each hop in a folder of its own."""

    def __init__(self, spark, schema, keys: tuple[str, ...]):
        self.spark, self.keys, self.schema = spark, list(keys), schema
        self.base, self.paths, self.total = f"{scratch(spark)}/hops-{uuid.uuid4().hex}", [], 0

    def add(self, df: DataFrame) -> tuple[DataFrame, int]:
        at = f"{self.base}/{len(self.paths)}"
        out, n = stored_counted(df.select(*self.schema.names), path=at)
        if n:
            self.paths, self.total = [*self.paths, at], self.total + n
        return out, n

    def frame(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(*self.paths) if self.paths else self.spark.createDataFrame([], self.schema)

    def without(self, step: DataFrame) -> DataFrame:
        """``step`` without what was found before."""
        if not self.paths:
            return step
        known = self.frame().select(*self.keys)
        return step.join(F.broadcast(known) if self.total <= BROADCAST_ROWS else known, self.keys, "left_anti")


def follow(links: DataFrame, roots: DataFrame, max_hops: int, keys: tuple[str, ...] = ("node",), stats: RunStats | None = None, barred: DataFrame | None = None, step=None) -> DataFrame:
    """keys and ``hop`` of everything within ``max_hops``. Roots are hop 0, or start at their own ``hop``
    where they have one; what starts beyond the budget is found but not expanded. ``step(frontier)``
    gives the nodes ahead of a frontier instead of a join with ``links`` (src, dst)."""
    extra = [k for k in keys if k != "node"]
    first = F.min("hop").cast("bigint") if "hop" in roots.columns else F.lit(0).cast("bigint")
    starts, n_starts = stored_counted(roots.groupBy(*keys).agg(first.alias("hop")), "starts")
    at = [0] if "hop" not in roots.columns else [r.hop for r in starts.select("hop").distinct().orderBy("hop").collect()]  # hops of a budget
    seen, n = Seen(roots.sparkSession, starts.schema, keys), 0
    hop, frontier = 0, None
    while hop <= max_hops or hop <= max(at, default=0):
        ahead = None
        if n and hop <= max_hops:
            small = F.broadcast(frontier) if n <= BROADCAST_ROWS else frontier
            if step is not None:
                ahead = step(frontier, n)
            else:
                ahead = links.join(small.select(F.col("node").alias("src"), *extra), "src").select(F.col("dst").alias("node"), *extra)
            ahead = seen.without(ahead.distinct())
            if barred is not None:
                ahead = ahead.join(bounded(barred), "node", "left_anti")
        if hop in at:
            fresh = starts.where(F.col("hop") == hop).select(*keys)
            ahead = seen.without(fresh) if ahead is None else ahead.unionByName(seen.without(fresh)).distinct()
        if ahead is None:
            later = [h for h in at if h > hop]
            if not later:
                break
            hop, n = min(later), 0
            continue
        frontier, n = seen.add(ahead.withColumn("hop", F.lit(hop).cast("bigint")))
        if stats is not None and hop:
            stats.hops, stats.frontier = hop, [*stats.frontier, n]
        hop += 1
    return seen.frame()


def reach(edges: DataFrame, roots: DataFrame, spec: TraversalSpec = TraversalSpec(), stats: RunStats | None = None, types: DataFrame | None = None) -> DataFrame:
    """[root,] node, hop[, status]. ``roots``: column node. With ``pause_degree`` a heavy node is
    returned as paused and not expanded. ``types`` (node, asset_type) goes with ``asset_types``."""
    if spec.direction == "both":
        both = [reach(edges, roots, replace(spec, direction=d), types=types) for d in ("down", "up")]
        keys = [c for c in both[0].columns if c not in ("hop", "status")]
        return both[0].unionByName(both[1]).groupBy(*keys).agg(F.min("hop").alias("hop"))
    links = adjacency(edges, spec, types)
    start = roots.select("node").distinct()
    keys = ("root", "node") if spec.per_root else ("node",)
    if spec.per_root:
        start = start.withColumn("root", F.col("node"))
    if spec.pause_degree is None:
        return follow(links, start, spec.max_hops, keys, stats)
    heavy = stored(heavy_nodes(links, spec.pause_degree), "heavy")
    stopped = heavy if spec.pause_roots else heavy.join(roots.select("node"), "node", "left_anti")
    open_links = links.join(bounded(stopped.withColumnRenamed("node", "src")), "src", "left_anti")
    found = follow(open_links, start, spec.max_hops, keys, stats)
    return found.join(bounded(stopped.withColumn("_stopped", F.lit(True))), "node", "left").select(*keys, "hop", F.when(F.col("_stopped"), "paused").otherwise("included").alias("status"))


def run_bounded(edges: DataFrame, roots: DataFrame, spec: TraversalSpec, max_edges: int) -> DataFrame:
    """A service call: the traversal stops after the hop in which ``max_edges`` edges are passed."""
    links, walked = adjacency(edges, spec), 0
    start = roots.select("node").distinct().withColumn("hop", F.lit(0).cast("bigint"))
    seen = Seen(edges.sparkSession, start.schema, ("node",))
    frontier, n = seen.add(start)
    for hop in range(1, spec.max_hops + 1):
        small = F.broadcast(frontier) if n <= BROADCAST_ROWS else frontier
        ahead, passed = stored_counted(links.join(small.select(F.col("node").alias("src")), "src"), "ahead")
        frontier, n = seen.add(seen.without(ahead.select(F.col("dst").alias("node")).distinct()).withColumn("hop", F.lit(hop).cast("bigint")))
        walked += passed
        if not n or walked >= max_edges:
            break
    return seen.frame()


def reach_factored(reads: DataFrame, writes: DataFrame, roots: DataFrame, max_hops: int = 10) -> DataFrame:
    """node, hop over read and write halves (proc, asset) as they are: from assets to the processors that read them, from
    these to what they write. A processor costs its reads and writes, never their product, so superconnectors
    need no bound; the answer is that of the stitched edges."""
    r, w = stored(reads.select("proc", F.col("asset").alias("node")).distinct(), "reads"), stored(writes.select("proc", "asset").distinct(), "writes")

    def step(frontier: DataFrame, n: int) -> DataFrame:
        small = F.broadcast(frontier) if n <= BROADCAST_ROWS else frontier
        through = stored(r.join(small.select("node"), "node", "left_semi").select("proc").distinct(), "through")
        return w.join(bounded(through), "proc", "left_semi").select(F.col("asset").alias("node"))

    return follow(None, roots.select("node"), max_hops, step=step)


_POOL = ThreadPoolExecutor(4)


def submit(edges: DataFrame, roots: DataFrame, spec: TraversalSpec) -> Future:
    """The traversal as a future, in its own job group."""

    def go() -> DataFrame:
        edges.sparkSession.sparkContext.setJobGroup("traversal", "asynchronous traversal", True)
        return reach(edges, roots, spec)

    return _POOL.submit(go)


@dataclass
class SweepResult:
    included: DataFrame  # node, hop
    candidates: DataFrame  # node, reason, via, hop (one after the nearest node that proposes it)
    excluded: DataFrame  # node
    paused: DataFrame  # node

    def status(self) -> DataFrame:
        """node, status, reason: one row per node, the stronger status first."""
        parts = [
            self.included.select("node", F.lit("included").alias("status"), F.lit("").alias("reason")),
            self.candidates.groupBy("node").agg(F.concat_ws("+", F.sort_array(F.collect_set("reason"))).alias("reason")).select("node", F.lit("candidate").alias("status"), "reason"),
            self.paused.select("node", F.lit("paused").alias("status"), F.lit("degree").alias("reason")),
            self.excluded.select("node", F.lit("excluded").alias("status"), F.lit("filter").alias("reason")),
        ]
        return reduce(DataFrame.unionByName, parts)


@dataclass
class Level:
    """A coarser granularity: its edges (src, dst), the containment (child, parent) of the finest nodes in
    it and, where a level lies between, that of the level before it."""

    name: str
    edges: DataFrame
    containment: DataFrame
    before: DataFrame | None = None


def _text(df: DataFrame) -> DataFrame:
    return df.select(F.col("node").cast("string").alias("node"))


def sweep(edges: DataFrame, roots: DataFrame, spec: TraversalSpec, *, coarse: DataFrame | None = None, containment: DataFrame | None = None, ladder: tuple[Level, ...] = (), extra_edges: DataFrame | None = None, rejected: DataFrame | None = None, trigger: str = "any", types: DataFrame | None = None) -> SweepResult:
    """Follow confident edges, then propose one hop of doubtful and of coarser ones.

    ``coarse`` (src, dst) are edges between containers, ``containment`` (child, parent); ``ladder``
    has several such levels, from fine to coarse, each for the assets that have it. What a
    finer level explains is not proposed by a coarser one.
    ``extra_edges`` come from data sets that are not on board and are only proposed.
    ``trigger='dead_end'`` proposes from nodes alone that have no confident way on."""
    levels = (*ladder, *([Level("coarse", coarse, containment)] if coarse is not None else []))
    fine = oriented(edges, spec.direction).select("src", "dst", F.coalesce("qi", F.lit(4)).alias("qi"), spec.wanted().alias("wanted"))
    fine = stored(of_types(fine, spec, types).distinct(), "fine")
    links = fine.where((F.col("qi") <= spec.max_qi) & F.col("wanted")).select("src", "dst").distinct()
    stopped = None
    if spec.pause_degree is not None:
        stopped = stored(heavy_nodes(links, spec.pause_degree).join(roots.select("node"), "node", "left_anti"), "heavy")
        links = links.join(bounded(stopped.withColumnRenamed("node", "src")), "src", "left_anti")
    reached = follow(stored(links, "links"), roots, spec.max_hops, barred=rejected)
    paused = reached.join(bounded(stopped), "node", "left_semi").select("node") if stopped is not None else reached.select("node").limit(0)
    included = reached.join(bounded(stopped), "node", "left_anti") if stopped is not None else reached
    included = stored(included, "included")
    known = bounded(reached.select("node"))
    ahead = stored(fine.join(bounded(included.select(F.col("node").alias("src"), "hop")), "src"), "ahead")
    out = ahead.join(known.withColumnRenamed("node", "dst"), "dst", "left_anti")
    origins = included.select(F.col("node").alias("src"), "hop")
    if trigger == "dead_end":
        origins = origins.join(links.select("src").distinct(), "src", "left_anti")
    starts = bounded(origins.select("src"))
    next_hop = (F.col("hop") + 1).alias("hop")
    proposals = [out.where(F.col("qi") > spec.max_qi).join(starts, "src", "left_semi").select(F.col("dst").cast("string").alias("node"), F.lit("low_qi").alias("reason"), F.col("src").cast("string").alias("via"), next_hop)]
    explained = None
    for level in levels:
        up = level.containment.select("child", "parent")
        holders = origins.join(up, F.col("src") == F.col("child")).select(F.col("parent").alias("src"), F.col("child").cast("string").alias("via"), "hop")
        holders = stored(holders.groupBy("src").agg(F.min("via").alias("via"), F.min("hop").alias("hop")), "holders")
        all_holders = included.join(up, F.col("node") == F.col("child")).select(F.col("parent").alias("dst")).distinct()
        understood = ahead.select("src", "dst").distinct().join(up.select(F.col("child").alias("src"), F.col("parent").alias("a")), "src").join(up.select(F.col("child").alias("dst"), F.col("parent").alias("b")), "dst").select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()
        if explained is not None and level.before is not None:
            inside = level.before.select("child", "parent")
            lifted = explained.join(inside.select(F.col("child").alias("src"), F.col("parent").alias("a")), "src").join(inside.select(F.col("child").alias("dst"), F.col("parent").alias("b")), "dst")
            understood = understood.unionByName(lifted.select(F.col("a").alias("src"), F.col("b").alias("dst"))).distinct()
        near = bounded(holders)
        pairs = oriented(level.edges, spec.direction).select("src", "dst").distinct().join(near, "src")
        explained = stored(pairs.select("src", "dst"), "level")
        pairs = pairs.join(understood, ["src", "dst"], "left_anti").join(bounded(all_holders), "dst", "left_anti")
        proposals.append(pairs.select(F.col("dst").cast("string").alias("node"), F.lit(level.name).alias("reason"), "via", next_hop))
    if extra_edges is not None:
        more = oriented(extra_edges, spec.direction).select("src", "dst").distinct().join(bounded(origins), "src").join(known.withColumnRenamed("node", "dst"), "dst", "left_anti")
        proposals.append(more.select(F.col("dst").cast("string").alias("node"), F.lit("external").alias("reason"), F.col("src").cast("string").alias("via"), next_hop))
    candidates = reduce(DataFrame.unionByName, proposals).groupBy("node", "reason", "via").agg(F.min("hop").alias("hop"))
    if rejected is not None:
        candidates = candidates.join(bounded(_text(rejected)), "node", "left_anti")
    candidates = stored(candidates.join(bounded(_text(reached)), "node", "left_anti"), "candidates")
    off = out.where((F.col("qi") <= spec.max_qi) & ~F.col("wanted")).select(F.col("dst").cast("string").alias("node")).distinct()
    excluded = off.join(candidates.select("node").distinct(), "node", "left_anti").join(_text(paused), "node", "left_anti")
    return SweepResult(included.select(F.col("node").cast("string").alias("node"), "hop"), candidates, excluded, _text(paused))


def curate(previous: SweepResult, edges: DataFrame, spec: TraversalSpec, accept: DataFrame, reject: DataFrame | None = None, *, coarse: DataFrame | None = None, containment: DataFrame | None = None) -> SweepResult:
    """One more round: accepted candidates go on beside what is included, rejected ones never return.
    Included nodes keep their hop, and an accepted one is a hop after what proposed it, so the
    budget of hops holds over all rounds. An accepted container is followed at its own level."""
    fine = edges.select(F.col("src").cast("string").alias("src"), F.col("dst").cast("string").alias("dst"), *[c for c in edges.columns if c not in ("src", "dst")])
    taken = accept.select(F.col("node").cast("string").alias("node")).distinct()
    if coarse is not None:
        end = "dst" if spec.direction == "up" else "src"
        own = coarse.join(bounded(taken.withColumnRenamed("node", end)), end, "left_semi")
        fine = fine.unionByName(own.select(F.col("src").cast("string").alias("src"), F.col("dst").cast("string").alias("dst"), *[c for c in ("qi", "category") if c in own.columns]), allowMissingColumns=True)
    at = previous.candidates.groupBy("node").agg(F.min("hop").alias("hop"))
    started = taken.join(at, "node", "left").select("node", F.coalesce("hop", F.lit(0)).cast("bigint").alias("hop"))
    roots = previous.included.select("node", "hop").unionByName(started)
    up = containment.select(F.col("child").cast("string").alias("child"), "parent") if containment is not None else None
    return sweep(fine, roots, spec, coarse=coarse, containment=up, rejected=reject)


def curate_with(previous: SweepResult, edges: DataFrame, spec: TraversalSpec, policy: Column, rounds: int | None = None, **more) -> SweepResult:
    """Accept the candidates for which ``policy`` holds and reject the rest, until none is left."""
    refused, done = None, 0
    while True:
        accept = previous.candidates.where(policy).select("node").distinct()
        refuse = previous.candidates.where(~policy).select("node").distinct()
        refused = refuse if refused is None else stored(refused.unionByName(refuse).distinct(), "rejected")
        if accept.isEmpty():
            return previous
        if done == rounds:
            raise ValueError("candidates are left at the limit of rounds")
        previous, done = curate(previous, edges, spec, stored(accept, "accepted"), refused, **more), done + 1


def explain(found: DataFrame, edges: DataFrame, evidence: tuple[str, ...] = ("proc",)) -> DataFrame:
    """Edges between found nodes, with their evidence."""
    ids = found.select("node").distinct()
    inside = edges.join(bounded(ids.withColumnRenamed("node", "src")), "src", "left_semi").join(bounded(ids.withColumnRenamed("node", "dst")), "dst", "left_semi")
    return inside.select("src", "dst", *evidence).distinct()


def witness(edges: DataFrame, roots: DataFrame, node, spec: TraversalSpec = TraversalSpec()) -> DataFrame:
    """step, node: one shortest path from a root to ``node``; smallest predecessors on ties."""
    links = adjacency(edges, spec)
    found = follow(links, roots, spec.max_hops)
    at = found.where(F.col("node") == F.lit(node)).select("hop").first()
    if at is None:
        return found.select(F.col("hop").alias("step"), "node").limit(0)
    path = [(at.hop, node)]
    for hop in range(at.hop - 1, -1, -1):  # as long as the path, one row each
        back = links.where(F.col("dst") == F.lit(path[-1][1])).join(found.where(F.col("hop") == hop), F.col("src") == F.col("node"))
        path.append((hop, back.agg(F.min("src")).first()[0]))
    kind = dict(found.dtypes)["node"]
    return edges.sparkSession.createDataFrame(path[::-1], f"step bigint, node {kind}")
