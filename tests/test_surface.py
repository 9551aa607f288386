import pytest
from pyspark.sql import functions as F

import graphs as g
from incidence_engine import measures
from incidence_engine.algorithms import betweenness, components, search
from incidence_engine.baselines import clique
from incidence_engine.functions.custom import ExpandMembers, h_index_udf
from incidence_engine.ids import dense_ids, prefix_sum
from incidence_engine.model import Hypergraph
from incidence_engine.operators import frontier as ops
from incidence_engine.operators.buckets import BucketQueue
from incidence_engine.operators.traversal import Traversal, trace_frame
from incidence_engine.plans import layout
from incidence_engine.sources import build, files
from incidence_engine.streaming import events as stream


def test_validate(spark):
    graph = g.undirected(spark, g.FIG1)
    graph.validate()
    twice = Hypergraph(graph.incidence.union(graph.incidence), graph.vertices, graph.hyperedges)
    with pytest.raises(ValueError, match="repeated"):
        twice.validate()


def test_dense_ids_and_prefix_sum(spark):
    rows = spark.createDataFrame([(k,) for k in ["b", "a", None, "c", "b"]], "k string")
    assert {r["k"]: r["id"] for r in dense_ids(rows, "k").collect()} == {"a": 0, "b": 1, "c": 2}
    numbers = spark.range(100).withColumn("x", F.col("id") % 7)
    got = {r["id"]: r["before"] for r in prefix_sum(numbers, ["id"], "x").collect()}
    total = 0
    for i in range(100):
        assert got[i] == total
        total += i % 7


def test_buckets(spark):
    scores = spark.createDataFrame([(0, 5), (1, 2), (2, 2), (3, None), (4, 9)], "vertex_id long, bucket long")
    queue = BucketQueue.build(scores)
    bucket, rows = queue.pop()
    assert bucket == 2 and {r[0] for r in rows.collect()} == {1, 2}
    queue.move(spark.createDataFrame([(0, 1), (4, None)], "vertex_id long, bucket long"))
    assert queue.pop()[0] == 1 and queue.pop() is None
    assert BucketQueue.build(scores, "dec").next_bucket() == (9, 1)
    first = queue.build(scores)
    plan = first.peek(2)._jdf.queryExecution().toString()
    assert first.ranges == [1, 2, 3] and "PartitionFilters: [isnotnull(range" in plan


def test_subsets(spark):
    a = ops.vertex_subset(spark.range(5).withColumnRenamed("id", "vertex_id"))
    b = ops.vertex_subset(spark.range(3, 8).withColumnRenamed("id", "vertex_id"))
    everything = spark.range(10).withColumnRenamed("id", "vertex_id")
    flags = a.as_flags(everything)
    assert flags.rows.count() == 10 and flags.size() == 5
    assert (a.union(b).size(), a.intersect(b).size(), flags.minus(b).size()) == (8, 2, 3)
    assert ops.each(a, {"x": F.col("vertex_id") * 2}, F.col("vertex_id") > 2).size() == 2


def test_emit_modes_and_plans(spark):
    graph = g.undirected(spark, g.FIG1).stored()
    start = ops.vertex_subset(spark.range(1).withColumnRenamed("id", "vertex_id"))
    combine = {"n": F.count(F.lit(1))}
    trace = []
    out = ops.push_to_hyperedges(graph, start, combine, traversal=Traversal("sparse", trace=trace), emit="dedup")
    assert {r["hyperedge_id"] for r in out.ids().collect()} == {0, 2}
    assert "BroadcastHashJoin" in out.ids()._jdf.queryExecution().toString()
    assert "CartesianProduct" not in out.ids()._jdf.queryExecution().toString()
    state = ops.push_to_hyperedges(graph, start, combine, emit="none")
    assert {tuple(r) for r in state.collect()} == {(0, 1), (2, 1)}
    plan = out.ids()._jdf.queryExecution().toString()
    assert "SelectedBucketsCount: 1 out of" in plan and "PushedFilters: [" in plan and "In(vertex_id, [0])" in plan.replace("EqualTo(vertex_id,0)", "In(vertex_id, [0])")
    assert trace_frame(spark, Traversal(trace=trace)).first()["touched"] == 2
    hybrid = []
    ops.push_to_hyperedges(graph, start, combine, traversal=Traversal(trace=hybrid, threshold=10.0))
    assert hybrid[0]["mode"] == "sparse"
    with pytest.raises(ValueError):
        Traversal("sideways")


def test_files(spark, tmp_path):
    graph = g.undirected(spark, g.FIG1, weights={0: 1, 1: 5, 2: 2})
    want = {(r[0], r[1]) for r in graph.members.collect()}

    def same(other):
        return {(r[0], r[1]) for r in other.members.collect()} == want

    files.write_edge_list(graph, f"{tmp_path}/edges")
    files.write_adjacency(graph, f"{tmp_path}/adjacency")
    files.write_json(graph, f"{tmp_path}/json")
    files.write_parquet(graph, f"{tmp_path}/parquet")
    files.write_tables(graph, "fig")
    for other in (
        files.read_edge_list(spark, f"{tmp_path}/edges"), files.read_adjacency(spark, f"{tmp_path}/adjacency"), files.read_json(spark, f"{tmp_path}/json"),
        files.read_parquet(spark, f"{tmp_path}/parquet"), files.read_tables(spark, "fig"),
    ):
        assert same(other)
    assert {r["weight"] for r in files.read_json(spark, f"{tmp_path}/json").hyperedges.collect()} == {1.0, 5.0, 2.0}
    files.register(spark)
    rows = spark.read.format("adjacency").load(f"{tmp_path}/adjacency")
    assert {(r[0], r[1]) for r in rows.collect()} == want
    joined = spark.table("fig_by_vertex").join(spark.table("fig_vertices"), "vertex_id")
    assert joined.count() == len(want)


def test_layout(spark, sf):
    graph = build.supplied(spark, sf)
    rows = graph.members
    for delta in (False, True):
        again = layout.unpacked(layout.packed(graph, cap=50, delta=delta), delta)
        assert again.count() == rows.count() and again.exceptAll(rows).count() == 0
    split = layout.split_hubs(rows, "hyperedge_id", 50)
    assert split.count() == rows.count()
    assert layout.balance(split, ["hyperedge_id", "shard"]).first()["largest"] < layout.balance(rows, ["hyperedge_id"]).first()["largest"]
    report = layout.partitioning_report(graph, [4]).collect()
    assert {r["strategy"] for r in report} == set(layout.STRATEGIES)
    by_vertex = next(r for r in report if r["strategy"] == "by_vertex")
    assert by_vertex["vertex_copies"] == graph.vertices.count()
    sizes = layout.compression_report(graph)
    assert sizes["sorted"] < sizes["unsorted"]
    spark.udtf.register("expand_members", ExpandMembers)
    packed = layout.packed(graph, delta=True).createOrReplaceTempView("packed") or "packed"
    got = spark.sql(f"SELECT hyperedge_id, m.vertex_id FROM {packed}, LATERAL expand_members(members, true) m")
    assert got.exceptAll(rows).count() == 0 and got.count() == rows.count()


def test_compressed_and_arranged(spark):
    edges = g.random_edges(6, 30, 25)
    graph = g.undirected(spark, edges, range(30))
    want = {tuple(r) for r in search.hyper_levels(graph.stored(), 0).collect()}
    small = layout.compressed(graph, cap=4)
    assert {tuple(r) for r in search.hyper_levels(small, 0).collect()} == want
    assert {tuple(r) for r in search.hyper_levels(layout.arranged(graph, "grid2d", 4), 0).collect()} == want
    long = g.undirected(spark, {0: set(range(0, 3000, 3))}, range(3000))
    assert layout.unpacked(layout.packed(long, delta=True), True).exceptAll(long.members).count() == 0
    holding = layout.has_any(layout.packed(graph), spark.createDataFrame([(5,)], "vertex_id long"))
    assert {r["hyperedge_id"] for r in holding.collect()} == {e for e, m in edges.items() if 5 in m}
    merged = clique.as_bipartite_graph(graph.stored())
    offset = max(r["vertex_id"] for r in graph.vertices.collect()) + 1
    hops = {r["vertex_id"]: r["level"] for r in clique.graph_bfs(merged, 0).collect()}
    assert {("v", i, n // 2) for i, n in hops.items() if i < offset} | {("e", i - offset, (n + 1) // 2) for i, n in hops.items() if i >= offset} == want


def test_rounds_that_run_out_raise(spark):
    path = {i: {i, i + 1} for i in range(6)}
    graph = g.undirected(spark, path).stored()
    one = spark.createDataFrame([(0,)], "source long")
    for run in (
        lambda: search.hypertree(graph, 0, max_rounds=2), lambda: search.count_paths(graph, one, max_rounds=2), lambda: components.components(graph, max_rounds=2),
        lambda: components.components(graph, "star", max_rounds=1), lambda: search.hyperpath_tree(g.directed(spark, {i: ({i}, {i + 1}) for i in range(6)}).stored(), 0, max_rounds=2),
        lambda: clique.graph_bfs(clique.clique_expand(graph), 0, max_rounds=2),
    ):
        with pytest.raises(RuntimeError):
            run()


def test_stream_state_and_joins(spark, sf, tmp_path):
    events = build.table(spark, sf, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    events.repartition(3, "event_id").write.parquet(f"{tmp_path}/in")

    def live():
        return stream.event_stream(spark, f"{tmp_path}/in")

    def replayed(rows, name, mode):
        rows.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start().awaitTermination()
        return spark.table(name)

    want = {r["user_id"]: r["degree"] for r in stream.running_degrees(events).collect()}
    assert {r["user_id"]: r["degree"] for r in replayed(stream.running_degrees(live()), "degrees", "complete").collect()} == want
    told = replayed(stream.user_counters(live()), "counters", "update").groupBy("user_id").agg(F.max("n_events").alias("n"))
    assert {r["user_id"]: r["n"] for r in told.collect()} == want
    near = replayed(stream.clicks_before_purchases(live(), live(), "6 hours", "400 days"), "near", "append")
    batch = stream.clicks_before_purchases(events, events, "6 hours")
    assert batch.count() > 0 and near.exceptAll(batch).count() == 0 and near.count() == batch.count()
    late = replayed(stream.tumbling_groups(live(), late="400 days"), "late", "update").groupBy("start", "event_type").agg(F.max("n_events").alias("n"))
    assert late.agg(F.sum("n")).first()[0] == events.count()


def test_h_index(spark):
    rows = spark.createDataFrame([(1, x) for x in (5, 4, 3, 1)], "k long, x long")
    assert rows.groupBy("k").agg(h_index_udf()("x").alias("h")).first()["h"] == 3


def test_measures(spark, sf):
    stats = measures.hypergraph_stats(build.basket(spark, sf)).first()
    assert tuple(stats) == (200, 1473, 5942, 47, 11, 11722)
    exact = betweenness.betweenness_exact(build.links(spark, sf).stored()).cache()
    estimate = betweenness.betweenness_sampled(build.links(spark, sf).stored(), 20)
    found = measures.rank_accuracy(exact, estimate)
    assert found["spearman"] > 0.5 and 0 <= found["top_k_overlap"] <= 1
    full = betweenness.betweenness_sampled(build.links(spark, sf).stored(), 10_000)
    assert measures.rank_accuracy(exact, full)["mean_abs_error"] < 1e-9


def test_streams_replay(spark, sf, tmp_path):
    events = build.table(spark, sf, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", "props")
    events.orderBy("ts").repartition(3).write.parquet(f"{tmp_path}/in")
    live = stream.event_stream(spark, f"{tmp_path}/in")
    for name, make in {"tumbling": stream.tumbling_groups, "sliding": stream.sliding_groups, "sessions": stream.session_groups}.items():
        query = make(live).writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
        query.awaitTermination()
        assert spark.table(name).drop("total").exceptAll(make(events).drop("total")).count() == 0
        assert spark.table(name).count() == make(events).count()
    once = stream.without_repeats(live.union(stream.event_stream(spark, f"{tmp_path}/in")), "40 days")
    query = once.writeStream.format("memory").queryName("once").trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("once").count() == events.count()


def test_growing_components(spark):
    edges = g.random_edges(11, 20, 16, 3)
    rows = [(2 * v, 2 * e + 1) for e, m in edges.items() for v in m]
    grown = stream.GrowingComponents(spark)
    for at in range(0, len(rows), 9):
        grown.absorb(spark.createDataFrame(rows[at : at + 9], "a long, b long"))
    want = components.contract_stars(spark.createDataFrame(rows, "a long, b long"))
    assert {tuple(r) for r in grown.labels.collect()} == {tuple(r) for r in want.collect()}


def test_metamorphic(spark):
    edges = g.random_edges(9)
    graph = g.undirected(spark, edges, range(9)).stored()
    doubled = g.undirected(spark, edges | {max(edges) + 1: edges[0]}, range(9)).stored()
    from incidence_engine.algorithms.search import shortest_path_counts

    a = {r["vertex_id"]: r for r in shortest_path_counts(graph, 0).collect()}
    b = {r["vertex_id"]: r for r in shortest_path_counts(doubled, 0).collect()}
    assert {v: r["level"] for v, r in a.items()} == {v: r["level"] for v, r in b.items()}
    assert all(b[v]["num_paths"] >= r["num_paths"] for v, r in a.items())
