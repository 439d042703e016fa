"""Worked examples, brute force and metamorphic checks of the lineage methods."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from provgraph import model
from provgraph.operators import apps, baselines, build, colpart, enrich, index, measure, traverse, views
from provgraph.operators.traverse import TraversalSpec
from provgraph.plans import catalogue
from provgraph.sources.registry import Registry, admit


def _rows(df):
    return sorted(tuple(r) for r in df.collect())


def _ids(spark, *names):
    return spark.createDataFrame([(n,) for n in names], "node string")


def test_ambiguous_stitching(spark):
    halves = spark.createDataFrame([("p", 1, "r1", "read"), ("p", 1, "r2", "read"), ("p", 1, "w1", "write"), ("p", 1, "w2", "write"), ("q", 1, "x", "read"), ("p", 1, "r1", "read")], "proc string, ds int, asset string, access string")
    st = build.stitch(halves)
    assert len(_rows(st)) == 4 and {r.qi for r in st.collect()} == {4}
    true = spark.createDataFrame([("p", "r1", "w1"), ("p", "r2", "w2")], "proc string, src string, dst string")
    assert tuple(measure.stitch_quality(true, st).first()) == (4, 2, 0.5, 1.0)
    assert _rows(build.leftovers(halves)) == [("q", 1, "x", "read")]
    assert build.stitch(halves, max_fan=3).count() == 0 and build.leftovers(halves, max_fan=3).count() == 5
    assert [r.proc for r in build.superconnectors(halves.distinct(), 3).collect()] == ["p"]
    assert build.stitch(build.drop_internal(halves, F.col("asset") == "r2")).count() == 2


def test_sweep_walk_through_and_curation(spark):
    fine, coarse, inside = catalogue.example_edges(spark)
    s = traverse.sweep(fine, _ids(spark, "A.id"), catalogue.COPY1, coarse=coarse, containment=inside)
    assert {r.node for r in s.included.collect()} == {"A.id", "B.id", "C.id", "D.id", "E.id"}
    assert {(r.node, r.reason) for r in s.candidates.collect()} == {("F.id", "low_qi"), ("F.a", "low_qi"), ("H", "coarse")}
    assert [r.node for r in s.excluded.collect()] == ["G.a"]
    two = traverse.curate(s, fine, catalogue.COPY1, _ids(spark, "H"), _ids(spark, "F.id", "F.a"), coarse=coarse.withColumns({"qi": F.lit(3), "category": F.lit("copy")}), containment=inside)
    assert {r.node for r in two.candidates.collect()} == {"K"}
    end = traverse.sweep(fine, _ids(spark, "A.id"), catalogue.COPY1, coarse=coarse, containment=inside, trigger="dead_end")
    assert {r.node for r in end.candidates.collect()} == set()


def _bfs(edges, roots, hops):
    seen, front = {r: 0 for r in roots}, set(roots)
    for h in range(1, hops + 1):
        front = {b for a, b in edges if a in front} - seen.keys()
        seen |= dict.fromkeys(front, h)
    return seen


def test_reach_against_brute_force(spark):
    r = random.Random(5)
    pairs = [(r.randint(0, 30), r.randint(0, 30), r.randint(1, 4)) for _ in range(60)]
    e = spark.createDataFrame([(f"n{a}", f"n{b}", q) for a, b, q in pairs], "src string, dst string, qi int")
    for hops in (0, 1, 3, 10):
        got = {x.node: x.hop for x in traverse.reach(e, _ids(spark, "n1", "n2"), TraversalSpec(max_hops=hops, max_qi=3)).collect()}
        assert got == _bfs({(f"n{a}", f"n{b}") for a, b, q in pairs if q <= 3}, ["n1", "n2"], hops)
    down = {x.node for x in traverse.reach(e, _ids(spark, "n1")).collect()}
    for other in list(down)[:4]:  # x reaches y exactly if y is reached from x backwards
        assert "n1" in {x.node for x in traverse.reach(e, _ids(spark, other), TraversalSpec(direction="up", max_hops=31)).collect()}
    twice = {x.node for x in traverse.reach(e.unionByName(e), _ids(spark, "n1")).collect()}
    assert twice == down <= {x.node for x in baselines.naive_reach(e, _ids(spark, "n1"), TraversalSpec()).collect()}
    assert traverse.submit(e, _ids(spark, "n1"), TraversalSpec()).result().count() == len(down)
    assert traverse.reach(e, _ids(spark, "unknown")).count() == 1
    path = [x.node for x in traverse.witness(e, _ids(spark, "n1"), max(down), TraversalSpec()).collect()]
    assert path[0] == "n1" and all((a, b) in {(f"n{x}", f"n{y}") for x, y, _ in pairs} for a, b in zip(path, path[1:], strict=False))


def test_column_partition_walk_through(spark):
    assert len(_rows(catalogue.w9_colpart_example(spark, ""))) == 7


def test_pruning_equals_pruning_afterwards(spark):
    reads = spark.createDataFrame([(1, "a", 1, True), (1, "a", 2, True), (2, "a", 1, False)], "proc int, tbl string, per int, copied boolean")
    writes = spark.createDataFrame([(1, "b", 1), (1, "b", 3), (2, "b", 5)], "proc int, tbl string, per int")
    now = _rows(colpart.partition_edges(reads, writes))
    later = colpart.prune_pairs(colpart.partition_edges(reads, writes, prune=False), reads.where("copied").select("proc"))
    assert now == _rows(later) == [(1, "a", 1, "b", 1), (2, "a", 1, "b", 5)]
    assert "CartesianProduct" not in colpart.partition_edges(reads, writes)._jdf.queryExecution().toString()


def test_path_lengths_and_condensation(spark):
    e = spark.createDataFrame([("a", "b"), ("b", "c"), ("a", "c"), ("c", "d"), ("d", "c"), ("d", "e")], "src string, dst string")
    comp, dag = measure.condensed(e)
    assert {r.node: r.component for r in comp.collect()} == {"a": "a", "b": "b", "c": "c", "d": "c", "e": "e"}
    assert {r.node: r.length for r in measure.path_lengths(dag).collect()} == {"a": 3, "b": 2, "c": 1, "e": 0}


def test_condensation_of_a_long_chain_with_cycles(spark):
    n = 62
    chain = [(k, k + 1) for k in range(n)] + [(n, 200), (200, 201), (201, 200), (201, 300), (300, 301), (301, 302), (302, 300), (302, 400), (500, 500)]
    comp, dag = measure.condensed(spark.createDataFrame(chain, "src long, dst long"))
    want = {k: k for k in [*range(n + 1), 400, 500]} | {200: 200, 201: 200, 300: 300, 301: 300, 302: 300}
    assert {r.node: r.component for r in comp.collect()} == want and comp.count() == len(want)
    assert _rows(dag) == sorted({(want[a], want[b]) for a, b in chain if want[a] != want[b]})


def test_all_evidence_is_kept(spark):
    e = spark.createDataFrame([("a", "b", k % 40, 1) for k in range(80)], "src string, dst string, proc int, qi int")
    assert [r.evidence for r in build.dedupe(e, keep="evidence_set").collect()] == [list(range(40))]


def test_loops_do_not_end_half_way(spark):
    lags = spark.createDataFrame([("a", "b", 1), ("b", "c", 1), ("c", "d", 1)], "src string, dst string, lag bigint")
    keep = spark.createDataFrame([("a", 1)], "node string, retention bigint")
    with pytest.raises(ValueError):
        apps.accumulated_lag(lags, keep, 90, rounds=1)


def test_validation(spark):
    e = spark.createDataFrame([("flow", None, "a", "b", 1), ("flow", "p", None, None, 1), ("containment", None, "a", None, None), ("flow", "p", "a", "a", 9), ("flow", "p", "a", "b", 2)], "edge_type string, proc string, src string, dst string, qi int").withColumn("granularity", F.lit("table"))
    ok, bad = model.validate_edges(e)
    assert ok.count() == 1 and {tuple(r.reason) for r in bad.collect()} == {("no_processor",), ("no_endpoint",), ("open_containment",), ("qi",)}
    types = spark.createDataFrame([("queue", "asset", ["table", "column"])], "node_type string, category string, granularities array<string>")
    n = spark.createDataFrame([("1", "asset", "queue", "column"), ("2", "asset", "queue", "partition"), ("", "asset", "nope", None)], "node_id string, category string, node_type string, granularity string")
    good, wrong = model.validate_nodes(n, types)
    assert good.count() == 1 and wrong.count() == 2
    assert [r.node_id for r in model.orphans(spark.createDataFrame([("1", "9")], "src string, dst string"), n).collect()] == ["9"]


def test_registry_and_enrichment(spark):
    known = Registry().register("x", "team", "raw").frame(spark)
    raw = spark.createDataFrame([(1, "2024-01-01 00:00:00", "p", "t1", "read", None, "x", {"task": "t", "run": "r"}, None, None), (2, "2024-01-01 00:00:01", "p", "t2", "write", None, "y", {"task": "t"}, None, None)], "event_id long, ts string, proc string, asset string, access string, granularity string, provider string, env map<string,string>, sql_text string, experiment string").withColumn("ts", F.to_timestamp("ts"))
    yes, no = admit(raw, known, "raw")
    assert (yes.count(), no.count()) == (1, 1)
    nodes, edges = enrich.to_subgraph(raw)
    assert nodes.count() == 3 and build.stitch(enrich.split_half(edges)).count() == 1
    assert _rows(enrich.processor_containment(raw, ["task", "run"])) == [("run:r", "proc:p", 2), ("task:t", "proc:p", 1), ("task:t", "run:r", 1)]
    assert enrich.encode_attrs(raw, ["run"]).where("event_id = 1").first().annotations == {"run": "r"}


def test_data_age(spark):
    lags = spark.createDataFrame([("T1", "T2", 40), ("T2", "T3", 40), ("T3", "T4", 0), ("T1", "T5", 10)], "src string, dst string, lag bigint")
    keep = spark.createDataFrame([(f"T{k}", 30) for k in range(1, 6)], "node string, retention bigint")
    assert {r.node for r in apps.accumulated_lag(lags, keep, 90).where("violates").collect()} == {"T3", "T4"}
    for method in ("greedy", "exact"):
        plan = apps.plan_remediation(lags, keep, 90, method).collect()
        assert len(plan) == 1 and plan[0].action == "filter" and plan[0].node in ("T2", "T3")
    loop = spark.createDataFrame([("A", "B", 1), ("B", "A", 1)], "src string, dst string, lag bigint")
    assert apps.accumulated_lag(loop, keep, 9).where("violates").count() == 2


def test_containment_and_summary(spark):
    c = spark.createDataFrame([("x.a", "x"), ("x.b", "x"), ("y.a", "y"), ("x", "db"), ("y", "db")], "child string, parent string")
    assert _rows(views.parents(_ids(spark, "x.a"), c, None)) == [("x.a", "db", 2), ("x.a", "x", 1)]
    e = spark.createDataFrame([("x.a", "y.a", 2), ("x.b", "y.a", 1), ("x.a", "x.b", 3), ("q", None, 4)], "src string, dst string, qi int")
    assert {(r.src, r.dst, r.qi, r.n_members) for r in views.summarize(e, c).collect()} == {("x", "y", 1, 2), ("x", "x", 3, 1), ("q", None, 4, 1)}


def test_index(spark, tmp_path):
    e = spark.createDataFrame([("a", "b", 1), ("b", "c", 2), ("x", "c", 1)], "src string, dst string, qi int")
    index.build_batch(e, str(tmp_path), shards=4)
    assert _rows(index.neighbours(spark, str(tmp_path), _ids(spark, "c"), "up", shards=4).select("src", "dst")) == [("b", "c"), ("x", "c")]
    both = index.combined(e, spark.createDataFrame([("a", "b", 3), ("n", "m", 1)], "src string, dst string, qi int"))
    assert {(r.src, r.qi, r.source) for r in both.collect()} >= {("a", 1, "historical"), ("n", 1, "fresh")}
    assert index.register_views(e, e) and spark.sql("select count(*) from lineage_edges").first()[0] == 3


def test_review(spark):
    known = spark.createDataFrame([("r", "a"), ("r", "b")], "root string, node string")
    got = spark.createDataFrame([("r", "a"), ("r", "c")], "root string, node string")
    assert (measure.coverage(known, got), measure.accuracy(known, got)) == (0.5, 0.5)
    assert measure.coverage(known.limit(0), got) is None
    work = measure.discrepancies(known, got)
    assert _rows(work) == [("r", "b", "missing"), ("r", "c", "unexpected")]
    assert _rows(measure.apply_review(known, work.withColumn("verdict", F.lit("stale")))) == [("r", "a"), ("r", "c")]


@pytest.mark.parametrize("name", ["w11_stitch_quality", "g_invalid_edges", "w7_prune_ratio", "w8_sweep_example"])
def test_queries_against_duckdb(spark, name):
    import duckdb

    con, d = duckdb.connect(), "/root/testdata/sf0.001"
    for t in "region nation customer supplier part orders lineitem events documents pages benchmark labels conversations".split():
        con.sql(f"create view {t} as select * from '{d}/{t}.parquet'")
    got = catalogue.QUERIES[name](spark, d)
    columns = sorted(got.columns)
    want = con.sql(catalogue.ORACLES[name]).select(*[f'"{c}"' for c in columns]).fetchall()
    assert sorted(map(str, (tuple(r) for r in got.select(*columns).collect()))) == sorted(map(str, want))


def test_stream_equals_batch(spark, tmp_path):
    from provgraph.sources.reports import event_accesses
    from provgraph.streaming import stream

    events = spark.read.parquet("/root/testdata/sf0.001/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    live = stream.deduplicated(spark.readStream.schema(events.schema).parquet(str(tmp_path / "in")), "40 days")
    q = stream.accesses(live).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got, want = build.stitch(spark.read.parquet(str(tmp_path / "out"))).select("proc", "src", "dst"), build.stitch(event_accesses(events)).select("proc", "src", "dst")
    assert want.count() > 0 and got.exceptAll(want).count() == want.exceptAll(got).count() == 0


def test_streamed_stitch_equals_batch(spark, tmp_path):
    from provgraph.sources.reports import event_accesses
    from provgraph.streaming import stream

    events = event_accesses(spark.read.parquet("/root/testdata/sf0.001/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))).dropDuplicates(["proc", "asset", "access"])
    for kind in ("read", "write"):
        events.where(F.col("access") == kind).write.parquet(str(tmp_path / kind))
    r, w = (spark.readStream.schema(events.schema).parquet(str(tmp_path / kind)) for kind in ("read", "write"))
    q = stream.stitch_stream(r, w).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = spark.read.parquet(str(tmp_path / "out")).where("src is not null and dst is not null").select("proc", "src", "dst").distinct()
    want = build.stitch(events).select("proc", "src", "dst").distinct()
    assert want.count() > 0 and got.exceptAll(want).count() == want.exceptAll(got).count() == 0


def test_stateful_stitch_tells_what_stayed_alone(spark, tmp_path):
    from provgraph.streaming.stateful import stitch_stateful

    rows = [("p", "a", "read", "2024-01-01"), ("p", "b", "write", "2024-01-01"), ("p", "a", "read", "2024-01-01"), ("q", "c", "read", "2024-01-01"), ("r", "z", "write", "2024-02-01"), ("s", "y", "read", "2024-03-01")]
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        for k, row in enumerate(rows):
            spark.createDataFrame([row], "proc string, asset string, access string, ts string").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
            halves = spark.readStream.schema("proc string, asset string, access string, ts timestamp").parquet(str(tmp_path / "in"))
            q = stitch_stateful(halves).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
            q.awaitTermination(120)
    finally:
        spark.conf.set(provider, before)
    got = spark.read.parquet(str(tmp_path / "out"))
    assert {tuple(r) for r in got.collect()} >= {("p", "a", "b"), ("q", "c", None)} and got.where("src is not null and dst is not null").count() == 1


def test_live_index_ingestion_and_late_events(spark, tmp_path):
    from provgraph.streaming import stream

    e = spark.createDataFrame([("a", "b", 1, "2024-01-01"), ("b", "c", 2, "2024-01-02"), ("c", None, 4, "2024-01-02")], "src string, dst string, qi int, ds string")
    e.repartition(3).write.parquet(str(tmp_path / "edges"))
    for _ in range(2):  # a restart from the checkpoint adds nothing
        fresh = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "edges"))
        stream.live_writer(fresh, str(tmp_path / "live"), str(tmp_path / "daily"), str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination(120)
    live = index.Index(str(tmp_path / "live"), stream.LIVE_SHARDS)
    assert {(r.node, r.hop) for r in index.reach(spark, [live], _ids(spark, "a")).collect()} == {("a", 0), ("b", 1), ("c", 2)}
    assert {(r.node, r.hop) for r in index.reach(spark, [live], _ids(spark, "c"), TraversalSpec(direction="up", max_qi=2)).collect()} == {("c", 0), ("b", 1), ("a", 2)}
    stream.compact(spark, live.path, str(tmp_path / "compact"))
    assert _rows(index.neighbours(spark, str(tmp_path / "compact"), _ids(spark, "c"), "up", stream.LIVE_SHARDS).select("src", "dst")) == [("b", "c")]
    assert spark.read.parquet(str(tmp_path / "daily")).count() == 3
    times = spark.createDataFrame([(1, "2024-01-05 00:00:00"), (2, "2024-01-01 00:00:00"), (3, "2024-01-04 12:00:00")], "id int, ts string").withColumn("ts", F.to_timestamp("ts"))
    for k in (1, 2, 3):
        times.where(F.col("id") == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
        late = spark.readStream.schema(times.schema).parquet(str(tmp_path / "events"))
        stream.split_late(late, str(tmp_path / "ok"), str(tmp_path / "late"), str(tmp_path / "state"), str(tmp_path / "cp2")).trigger(availableNow=True).start().awaitTermination(120)
    assert [r.id for r in spark.read.parquet(str(tmp_path / "late")).collect()] == [2] and {r.id for r in spark.read.parquet(str(tmp_path / "ok")).collect()} == {1, 3}
    known = Registry().register("x", "team", "raw").frame(spark)
    raw = spark.createDataFrame([("x", 1), ("y", 2)], "provider string, n int")
    raw.write.parquet(str(tmp_path / "raw"))
    stream.ingest_events(spark.readStream.schema(raw.schema).parquet(str(tmp_path / "raw")), known, str(tmp_path / "yes"), str(tmp_path / "no"), str(tmp_path / "cp3")).trigger(availableNow=True).start().awaitTermination(120)
    assert [r.n for r in spark.read.parquet(str(tmp_path / "yes")).collect()] == [1] and [r.n for r in spark.read.parquet(str(tmp_path / "no")).collect()] == [2]


def test_sql_lineage(spark):
    from provgraph.operators import sqllineage
    from provgraph.sources import sql_corpus

    own, corpus = sql_corpus.session(spark), sql_corpus.corpus()
    assert len(corpus) >= 150
    for name, sql, flows in corpus:
        got = {(f"{f.target}.{f.dst}" if f.dst else f.target, f"{f.source}.{f.src}" if f.src else f.source, f.clause, f.category, f.qi) for f in sqllineage.column_lineage(own, sql)}
        assert got == set(flows), (name, sql)
    log = own.createDataFrame([(1, "select a from foo"), (2, "select  a\n from foo ;"), (3, None), (4, "no statement")], "proc int, sql_text string")
    assert _rows(sqllineage.extract(own, log).select("proc", "dst", "src")) == [(1, "a", "a"), (2, "a", "a")]
    assert sqllineage.digest("select a from foo") == sqllineage.digest("select  a\n from foo ;")
    own.sql("create or replace temporary view through as select a as x, upper(p) as y from foo")
    assert [(f.src, f.category) for f in sqllineage.column_lineage(own, "select y as q, x from through")] == [("p", "function"), ("a", "copy")]
    shares = [sqllineage.extract(own, log, k, 3).count() for k in range(3)]
    assert sum(shares) == 2 and sorted(shares) == [0, 0, 2]


@pytest.mark.parametrize(("name", "read"), [("sql_lineage_corpus", "orders.parquet"), ("sql_partition_copied", "orders.parquet"), ("w10_sql_granularities", "events.parquet")])
def test_sql_queries_take_their_log_from_a_table(spark, name, read):
    import duckdb

    from provgraph.plans import sql_queries  # noqa: F401  registers them

    con, d = duckdb.connect(), "/root/testdata/sf0.001"
    con.execute(f"create view {read.partition('.')[0]} as select * from '{d}/{read}'")
    got = catalogue.QUERIES[name](spark, d)
    assert any(f.endswith(read) for f in got.inputFiles())
    want = con.execute(catalogue.ORACLES[name])
    assert got.columns == [c[0] for c in want.description] and _rows(got) == sorted(want.fetchall())


def test_session_listener(spark, tmp_path):
    import time

    from provgraph.operators import sqllineage
    from provgraph.sources import sql_corpus

    own = sql_corpus.session(spark)
    listener = sqllineage.SessionListener(own, capacity=2)
    own.sql("select a + b as c, p from foo").write.parquet(str(tmp_path / "bar"))
    own.sql("select max(a) as m from foo").collect()
    for _ in range(100):
        if listener.plans.qsize() == 2:
            break
        time.sleep(0.1)
    flows = {(f.dst, f.src, f.category) for f in listener.flows()}
    listener.stop()
    assert flows == {("c", "a", "function"), ("c", "b", "function"), ("p", "p", "copy"), ("m", "a", "aggregate")}


def test_curation_keeps_the_budget_of_hops(spark):
    e = spark.createDataFrame([(f"n{k:02}", f"n{k + 1:02}", 3 if k == 3 else 1) for k in range(13)], "src string, dst string, qi int")
    spec = TraversalSpec(max_qi=1, max_hops=6)
    one = traverse.sweep(e, _ids(spark, "n00"), spec)
    assert {(r.node, r.hop) for r in one.candidates.collect()} == {("n04", 4)} and one.included.count() == 4
    two = traverse.curate(one, e, spec, _ids(spark, "n04"))
    assert {r.node: r.hop for r in two.included.collect()} == {f"n{k:02}": k for k in range(7)}
    up = traverse.sweep(e, _ids(spark, "n06"), TraversalSpec(direction="up", max_qi=1))
    coarse, inside = spark.createDataFrame([("T1", "T2", 3)], "src string, dst string, qi int"), spark.createDataFrame([("n06", "T2")], "child string, parent string")
    up = traverse.sweep(e, _ids(spark, "n06"), TraversalSpec(direction="up", max_qi=1), coarse=coarse, containment=inside)
    assert ("T1", "coarse") in {(r.node, r.reason) for r in up.candidates.collect()}
    done = traverse.curate_with(one, e, spec, F.col("reason") == "low_qi")
    assert done.included.count() == 7 and done.candidates.count() == 0


def test_asset_types_and_bounded_edges(spark):
    e = spark.createDataFrame([("a", "b", 1), ("b", "c", 1), ("a", "x", 1), ("x", "c2", 1)], "src string, dst string, qi int")
    types = spark.createDataFrame([("a", "table"), ("b", "table"), ("c", "table"), ("x", "queue"), ("c2", "table")], "node string, asset_type string")
    spec = TraversalSpec(asset_types=("table",))
    assert {r.node for r in traverse.reach(e, _ids(spark, "a"), spec, types=types).collect()} == {"a", "b", "c"}
    with pytest.raises(ValueError):
        traverse.reach(e, _ids(spark, "a"), spec)
    stats = traverse.RunStats()
    traverse.reach(e, _ids(spark, "a"), TraversalSpec(), stats)
    assert stats.hops == 3 and stats.frontier == [2, 2, 0] and _rows(stats.frame(spark)) == [(1, 2), (2, 2), (3, 0)]
    fan = spark.createDataFrame([("a", f"m{k}", 1) for k in range(4)] + [(f"m{k}", "z", 1) for k in range(4)] + [("z", "y", 1)], "src string, dst string, qi int")
    assert {r.node for r in traverse.run_bounded(fan, _ids(spark, "a"), TraversalSpec(), 5).collect()} == {"a", "m0", "m1", "m2", "m3", "z"}


def test_unknown_partitions_may_be_any(spark):
    r = random.Random(3)
    cp = [(f"c{r.randint(0, 6)}", r.choice([1, 2, None]), f"c{r.randint(0, 6)}", r.choice([1, 2])) for _ in range(14)]
    cp = [(a, p, b, None if p is None else q) for a, p, b, q in cp]
    seen = {("c1", p) for a, p, _, _ in cp if a == "c1"}
    front = set(seen)
    while front:
        front = {(b, q) for a, p, b, q in cp for x, y in front if a == x and (p is None or y is None or p == y)} - seen
        seen |= front
    df = spark.createDataFrame([(k, *x) for k, x in enumerate(cp)], "proc int, src_col string, src_part int, dst_col string, dst_part int")
    got = {x.col for x in colpart.reach(df, _ids(spark, "c1"), 20).collect()}
    assert got == {c for c, _ in seen}


def test_remediation_leaves_no_violation(spark):
    r = random.Random(17)
    for _ in range(4):
        edges = {(f"T{r.randint(0, 5)}", f"T{r.randint(0, 5)}"): r.choice([0, 10, 30, 60]) for _ in range(7)}
        lags = spark.createDataFrame([(a, b, w) for (a, b), w in edges.items()], "src string, dst string, lag bigint")
        keep = spark.createDataFrame([(f"T{k}", r.choice([0, 30, 95])) for k in range(7)], "node string, retention bigint")
        plans = {}
        for method in ("greedy", "exact"):
            plan = plans[method] = apps.plan_remediation(lags, keep, 90, method).select("action", "node").collect()
            acts = spark.createDataFrame(plan, "action string, node string")
            left = apps.accumulated_lag(lags.where("src <> dst"), apps._kept(keep, acts.where("action = 'retention'"), 0), 90, acts.where("action = 'filter'"))
            assert left.where("violates").count() == 0
        assert len(plans["exact"]) <= len(plans["greedy"])
    many = spark.createDataFrame([(f"r{k}", 95) for k in range(500)] + [("bad", 30)], "node string, retention bigint")
    one = spark.createDataFrame([("src", "bad", 80), *((f"x{k}", f"r{k}", 0) for k in range(500))], "src string, dst string, lag bigint")
    assert apps.plan_remediation(one, many, 90).groupBy("action").count().collect() and apps.plan_remediation(one, many, 90).count() == 501
    with pytest.raises(ValueError):
        apps.plan_remediation(one, many, 90, least_retention=90)


def test_united_graph_prefers_what_is_declared(spark):
    halves = spark.createDataFrame([("p", 1, "a", "read"), ("p", 1, "b", "write"), ("q", 1, "c", "read")], "proc string, ds int, asset string, access string")
    declared = spark.createDataFrame([("a", "b", 3), ("x", "y", 1)], "src string, dst string, qi int")
    assert {(r.src, r.dst, r.qi, r.derivation, r.n_evidence) for r in build.unite(declared, halves).collect()} == {("a", "b", 3, "declared", 2), ("x", "y", 1, "declared", 1), ("c", None, 4, "half", 1)}


def test_providers_report_what_they_registered(spark):
    known = Registry().register("x", "team", asset_types=("table",), granularities=("table",), max_quality=3).frame(spark)
    e = spark.createDataFrame([(1, "x", "table", "table", 3), (2, "x", "queue", "table", 3), (3, "x", "table", "column", 3), (4, "x", "table", "table", 1), (5, "y", "table", "table", 3), (6, "x", "table", None, None)], "n int, provider string, asset_type string, granularity string, qi int")
    yes, no = admit(e, known)
    assert {r.n for r in yes.collect()} == {1, 6} and {r.n for r in no.collect()} == {2, 3, 4, 5}


def test_measures_by_consumer(spark):
    known, got = spark.createDataFrame([("a", 1), ("a", 2), ("b", 3)], "root string, node int"), spark.createDataFrame([("a", 1), ("b", 9)], "root string, node int")
    teams = spark.createDataFrame([("a", "t1"), ("b", "t2")], "root string, team string")
    assert {tuple(r) for r in measure.known_flows(known, got, by=("team",), attributes=teams).collect()} == {("t1", 2, 1, 1, 0.5, 1.0), ("t2", 1, 1, 0, 0.0, 0.0)}


def test_factored_halves_reach_what_stitched_edges_do(spark):
    r = random.Random(8)
    halves = spark.createDataFrame([(r.randint(0, 5), 1, f"a{r.randint(0, 12)}", r.choice(["read", "write"])) for _ in range(30)], "proc int, ds int, asset string, access string").distinct()
    reads, writes = halves.where("access = 'read'"), halves.where("access = 'write'")
    for hops in (1, 3):
        want = _rows(traverse.reach(build.stitch(halves, keys=("proc",)), _ids(spark, "a1", "a2"), TraversalSpec(max_hops=hops)))
        assert _rows(traverse.reach_factored(reads, writes, _ids(spark, "a1", "a2"), hops)) == want


def test_namespaces_are_greedy_and_bounded(spark):
    r = random.Random(4)
    weights = {(f"t{a:02}", f"t{b:02}"): r.randint(1, 6) for a in range(12) for b in range(a + 1, 12) if r.random() < 0.4}
    got = {x.node: x.namespace for x in apps.namespaces(spark.createDataFrame([(a, b, w) for (a, b), w in weights.items()], "a string, b string, weight int"), 4).collect()}
    group = {n: n for pair in weights for n in pair}
    while True:  # the same rule, one group at a time
        sizes, between = {}, {}
        for g in group.values():
            sizes[g] = sizes.get(g, 0) + 1
        for (a, b), w in weights.items():
            x, y = sorted((group[a], group[b]))
            if x != y:
                between[x, y] = between.get((x, y), 0) + w
        fits = {p: w for p, w in between.items() if sizes[p[0]] + sizes[p[1]] <= 4}
        best = {g: min((-w, p) for p, w in fits.items() if g in p)[1] for g in sizes if any(g in p for p in fits)}
        merge = {p for p in fits if all(best.get(g) == p for g in p)}
        if not merge:
            break
        group = {n: next((x for x, y in merge if g == y), g) for n, g in group.items()}
    assert got == group and max(list(got.values()).count(g) for g in got.values()) <= 4


def test_small_operators(spark, tmp_path):
    from provgraph.sources.registry import publish_declared

    e = spark.createDataFrame([("p", "a", "b", {"owner": "x"}), ("q", "a", "b", {})], "proc string, src string, dst string, annotations map<string,string>")
    assert [r.o for r in e.select(model.annotation("owner").alias("o")).collect()] == ["x", None]
    wide = e.withColumns({"ds": F.lit("2024-01-01"), "granularity": F.lit("table"), "edge_type": F.lit("flow")})
    for _ in range(2):  # published again, a day is replaced
        publish_declared(spark.createDataFrame([("n", "2024-01-01")], "node_id string, ds string"), wide, str(tmp_path))
    assert spark.read.parquet(str(tmp_path / "edges")).count() == 2 and spark.read.parquet(str(tmp_path / "nodes")).count() == 1
    finest = spark.createDataFrame([("a", 1, "b", 2), ("a", 1, "c", 2)], "src_col string, src_part int, dst_col string, dst_part int")
    columns, parts = baselines.rollup(finest)
    assert _rows(columns) == [("a", "b"), ("a", "c")] and _rows(parts) == [(1, 2)]
    many = spark.createDataFrame([("p", f"t{k}", f"t{k + 1}") for k in range(5)] + [("q", "t0", "t1")], "proc string, src string, dst string")
    assert apps.collocation_pairs(many, most=3).count() == 1 and apps.collocation_pairs(many).count() == 15
    assert model.assign_qi(F.lit(True), F.lit(True), F.lit(True), F.lit(3)) is not None and spark.range(1).select(model.assign_qi(F.lit(True), F.lit(False), F.lit(True), F.lit(None)).alias("q")).first().q == 2


def test_passages_start_anywhere(spark, tmp_path):
    from provgraph.sources.reports import passage_flows

    docs = [(1, "xone two three four five six seven eight nine tenx"), (2, "a two three"), (3, None), (4, "other words here")]
    items = [(1, "one two three four five six seven eight nine ten"), (2, "two three"), (3, "her"), (4, "a two three"), (5, "nowhere to be found at all"), (6, None)]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(items, "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    want = sorted((i, d) for i, p in items for d, t in docs if p and t and p in t)
    assert _rows(passage_flows(spark, str(tmp_path))) == want


def test_passages_of_any_number_and_length(spark, tmp_path):
    """More passages without inner words than were allowed, the empty one, rows without an id, and one long text: its
    words are cut once and not for every place."""
    import time

    from provgraph.sources.reports import passage_flows

    long = " ".join(f"w{k}" for k in range(40_000))
    docs = [(1, long), (2, "x7 y"), (2, "w5 w6 w7 w8"), (None, "a w3 w4 w5 b"), (4, ""), (5, "two  blanks \u00e9 here")]
    items = [(k, f"w{k} w{k + 1}") for k in range(120)] + [(200, ""), (201, long[50_000:50_400]), (None, "w3 w4 w5"), (202, "o  blanks \u00e9 h"), (203, "7"), (203, "6 w7 w"), (204, None)]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(items, "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    began, key = time.monotonic(), lambda r: [(x is None, x or 0) for x in r]
    got = sorted((tuple(r) for r in passage_flows(spark, str(tmp_path)).collect()), key=key)
    assert got == sorted(((i, d) for i, p in items for d, t in docs if p is not None and p in t), key=key)
    assert time.monotonic() - began < 60


def test_exports_functions_and_made_edges(spark, tmp_path):
    import xml.etree.ElementTree as ET

    from provgraph.functions import table as functions
    from provgraph.sinks.export import export
    from provgraph.sources import synthetic

    e = spark.createDataFrame([("a<1", 'b"2', 1), ("c", "a<1", 2)], "src string, dst string, qi int")
    for form in ("dot", "graphml", "json"):
        export(e, str(tmp_path / form), form)
    root = ET.fromstring("".join(r.value for r in spark.read.text(str(tmp_path / "graphml")).collect()))
    assert {x.get("id") for x in root.iter() if x.tag.endswith("node")} == {"a<1", 'b"2', "c"}
    assert spark.read.text(str(tmp_path / "dot")).count() == 4 and spark.read.json(str(tmp_path / "json")).count() == 2
    with pytest.raises(ValueError):
        export(e, str(tmp_path / "x"), most=1)
    functions.register(spark)
    assert _rows(spark.sql("select * from walk_path(array('a', 'b', 'c'))")) == [(1, "a", "b"), (2, "b", "c")]
    assert tuple(spark.sql("select node_kind(i), node_name(i), node_column(i), node_partition(i) from values ('table:t#c') as v(i)").first()) == ("table", "t", "c", None)
    synthetic.register(spark)
    made = spark.read.format("lineage_synthetic").option("rows", 1003).option("partitions", 3).option("skew", 0.5).load()
    assert made.count() == 1003 and made.select("proc").distinct().count() == 1003 and made.where("src = 0").count() > 400
    assert traverse.reach(made, spark.createDataFrame([(0,)], "node bigint")).count() > 50
