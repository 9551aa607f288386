import pytest
from pyspark.sql import functions as F

import graphs as g
from incidence_engine.algorithms import betweenness, components, coreness, independent_set, pagerank, search
from incidence_engine.algorithms.shortest_paths import NegativeCycle, shortest_paths
from incidence_engine.baselines import betweenness as pairwise
from incidence_engine.baselines import clique
from incidence_engine.operators.traversal import MODES, Traversal


def as_dict(rows, key, value):
    return {r[key]: r[value] for r in rows.collect()}


def by_kind(rows, value):
    out = {"v": {}, "e": {}}
    for r in rows.collect():
        out[r["kind"]][r["id"]] = r[value]
    return out


def test_worked_example(spark):
    graph = g.undirected(spark, g.FIG1, weights={0: 1, 1: 5, 2: 2}).stored()
    assert graph.size() == 20
    found = by_kind(search.hyper_levels(graph, 0), "level")
    assert found == {"v": {0: 0, 1: 1, 2: 1, 3: 1}, "e": {0: 1, 2: 1, 1: 2}}
    one = {r["vertex_id"]: r for r in betweenness.betweenness_from(graph, 0).collect()}
    assert {v: r["dependency"] for v, r in one.items() if v} == {1: 1.0, 2: 1.0, 3: 1.0}
    assert all(r["contribution"] == 0 for r in one.values())
    assert as_dict(search.shortest_path_counts(graph, 1), "vertex_id", "num_paths")[2] == 2
    assert set(as_dict(coreness.coreness_bucketed(graph), "vertex_id", "coreness").values()) == {2}
    assert coreness.peeling_rounds(graph) == 1
    dist = by_kind(shortest_paths(graph, 0), "distance")
    assert dist == {"v": {0: 0, 1: 1, 2: 1, 3: 2}, "e": {0: 1, 1: 6, 2: 2}}
    ranks = pagerank.pagerank(graph, max_iter=60)
    assert as_dict(ranks, "vertex_id", "rank") == pytest.approx({v: 0.25 for v in range(4)})
    assert as_dict(pagerank.hyperedge_ranks(graph, ranks), "hyperedge_id", "rank") == pytest.approx({0: 0.375, 1: 0.375, 2: 0.25})
    assert as_dict(pagerank.rank_entropy(graph, ranks), "hyperedge_id", "entropy") == pytest.approx({0: 1.5849625, 1: 1.5849625, 2: 1.0})
    assert independent_set.independent_set_greedy(graph) == [0, 1]
    assert clique.graph_independent_set_ids(clique.clique_expand(graph)) == [0]
    assert clique.predicted_pairs(graph) == 7
    assert [r["id"] for r in search.hyperpath_tree(graph, 0).collect()] == [0]


def test_directed_example(spark):
    graph = g.directed(spark, g.DIRECTED).stored()
    reached = by_kind(search.hyperpath_tree(graph, 0), "level")["v"]
    assert set(reached) == {0, 1, 2, 3}
    assert set(by_kind(search.hypertree(graph, 0), "level")["v"]) == {0, 1, 2, 3, 5}
    back = by_kind(search.hypertree(graph.transposed(), 5), "level")["v"]
    assert set(back) == {5, 3, 4, 1, 2, 0}


@pytest.mark.parametrize("seed", range(2))
def test_against_brute_force(spark, seed):
    edges, vertices = g.random_edges(seed), range(9)
    sides, weights = g.both(edges), {e: e % 3 + 1 for e in edges}
    graph = g.undirected(spark, edges, vertices, weights).stored()
    v, e = g.levels(sides, 0)
    for mode in MODES:
        trace = []
        found = by_kind(search.hyper_levels(graph, 0, Traversal(mode, trace=trace)), "level")
        assert found == {"v": v, "e": e} and trace
    for traversal in (Traversal(full_sweep=True), Traversal("dense", salts=3), Traversal("sparse", broadcast_rows=0, salts=3)):
        assert by_kind(search.hyper_levels(graph, 0, traversal), "level") == {"v": v, "e": e}
    assert as_dict(betweenness.betweenness_exact(graph), "vertex_id", "score") == pytest.approx(g.betweenness(sides, vertices))
    assert as_dict(betweenness.betweenness_merged(graph), "vertex_id", "score") == pytest.approx(g.betweenness(sides, vertices))
    core = g.coreness(edges, vertices)
    for result in (
        coreness.coreness_bucketed(graph), coreness.coreness_bucketed(graph, 1_000), coreness.coreness_rescan(graph), coreness.coreness_fixpoint(graph)
    ):
        assert as_dict(result, "vertex_id", "coreness") == core
    label = g.components(edges, vertices)
    for method in ("labels", "star"):
        rows, hyper = components.components(graph, method)
        assert as_dict(rows, "vertex_id", "component") == label
        assert as_dict(hyper, "hyperedge_id", "component") == {k: label[min(m)] for k, m in edges.items()}
    dv, de = g.distances(sides, weights, 0)
    assert by_kind(shortest_paths(graph, 0), "distance") == {"v": dv, "e": de}
    pairs = clique.clique_expand(graph).cache()
    assert as_dict(clique.graph_components(pairs, graph.vertices), "vertex_id", "component") == label
    assert as_dict(clique.graph_bfs(pairs, 0), "vertex_id", "level") == v
    assert as_dict(clique.graph_sssp(pairs, 0), "vertex_id", "distance") == dv


@pytest.mark.parametrize("seed", range(2))
def test_baseline_betweenness(spark, seed):
    edges = g.random_edges(seed + 20, 7, 6)
    graph = g.undirected(spark, edges, range(7)).stored()
    stats = {}
    a = as_dict(betweenness.betweenness_from(graph, 0), "vertex_id", "dependency")
    b = as_dict(pairwise.betweenness_pairwise_expand(graph, 0, stats), "vertex_id", "dependency")
    assert a == pytest.approx(b) and "touched" in stats
    assert as_dict(pairwise.betweenness_by_pairs(graph), "vertex_id", "score") == pytest.approx(g.betweenness(g.both(edges), range(7)))


@pytest.mark.parametrize("seed", range(2))
def test_independent_set(spark, seed):
    graph = g.undirected(spark, g.random_edges(seed + 40), range(9)).stored()
    for options in ({}, {"adaptive": False}, {"absorb": True}, {"choose_free": True}):
        out = independent_set.independent_set(graph, seed=seed, **options).cache()
        assert out.count() == 9 == out.select("vertex_id").distinct().count()
        assert independent_set.check_independent(graph, out).count() == 0
        assert independent_set.check_maximal(graph, out).count() == 0
    printed = independent_set.independent_set(graph, seed=seed, prune="printed")
    assert independent_set.check_independent(graph, printed).count() == 0


def test_independent_set_cases(spark):
    nested = g.undirected(spark, {0: {0, 1}, 1: {0, 1, 2}, 2: {0, 1}}).stored()
    out = independent_set.independent_set(nested, absorb=True)
    chosen = {r["vertex_id"] for r in out.where("in_set").collect()}
    assert not {0, 1} <= chosen
    assert {r["hyperedge_id"] for r in independent_set.absorbed(nested.members).collect()} == {0}
    alone = g.undirected(spark, {0: {3}}, range(4)).stored()
    out = as_dict(independent_set.independent_set(alone), "vertex_id", "in_set")
    assert out == {0: True, 1: True, 2: True, 3: False}
    assert as_dict(coreness.coreness_bucketed(alone), "vertex_id", "coreness") == {0: 0, 1: 0, 2: 0, 3: 1}
    dense = {i: {a, b} for i, (a, b) in enumerate((a, b) for a in range(12) for b in range(a))}
    stats = {}
    out = independent_set.independent_set(g.undirected(spark, dense).stored(), stats=stats)
    assert out.where("in_set").count() == 1 and stats["rounds"] < 60
    assert independent_set.normalised_degree(g.undirected(spark, g.FIG1)) == pytest.approx(2.0)


def test_negative_cycle_and_charge(spark):
    loop = g.directed(spark, {0: ({0}, {1}), 1: ({1}, {0})}, weights={0: 1, 1: -2}).stored()
    with pytest.raises(NegativeCycle):
        shortest_paths(loop, 0)
    path = g.directed(spark, {0: ({0}, {1}), 1: ({1}, {2})}, weights={0: 1, 1: 2}).stored()
    assert by_kind(shortest_paths(path, 0, charge="both"), "distance")["v"] == {0: 0, 1: 2, 2: 6}
    got = shortest_paths(path, 0, with_predecessor=True)
    assert by_kind(got, "predecessor") == {"v": {0: None, 1: 0, 2: 1}, "e": {0: 0, 1: 1}}


def test_pagerank_options(spark):
    graph = g.undirected(spark, g.random_edges(3), range(9)).stored()
    errors = []
    ranks = pagerank.pagerank(graph, max_iter=40, tol=1e-6, dangling="redistribute", errors=errors)
    assert sum(as_dict(ranks, "vertex_id", "rank").values()) == pytest.approx(1.0)
    assert errors[-1][0] < 1e-6 and errors[0][0] > errors[-1][0]
    walk = pagerank.random_walk(graph, 6, source=0, restart=0.2)
    assert 0 < sum(as_dict(walk, "vertex_id", "rank").values()) <= 1.0 + 1e-9


def test_counters(spark):
    edges = g.random_edges(5, 8, 14)
    graph = g.undirected(spark, edges, range(8)).stored()
    size = sum(map(len, edges.values()))
    stats = {}
    pagerank.pagerank(graph, max_iter=3, stats=stats)
    assert (stats["rounds"], stats["touched"]) == (3, 6 * size)
    stats = {}
    coreness.coreness_bucketed(graph, stats=stats)
    assert stats["touched"] == size and stats["rounds"] > 0
    independent_set.independent_set(graph, stats=stats)
    assert stats["touched"] > 0 and stats["rounds"] > 0
    for mode in ("sparse", "dense"):
        trace = []
        betweenness.betweenness_from(graph, 0, Traversal(mode, trace=trace))
        assert {t["mode"] for t in trace} == {mode}
    with pytest.raises(ValueError):
        independent_set.absorbed(graph.members, budget=1)


def test_k_core(spark):
    graph = g.undirected(spark, g.random_edges(5, 8, 14), range(8)).stored()
    edges = g.random_edges(5, 8, 14)
    core = g.coreness(edges, range(8))
    k = max(core.values())
    sub, label = coreness.k_core(graph, k)
    inside = {v for v, c in core.items() if c >= k}
    whole = {e: m for e, m in edges.items() if m <= inside}
    assert {tuple(r) for r in sub.members.collect()} == {(e, v) for e, m in whole.items() for v in m}
    assert as_dict(label, "vertex_id", "component") == g.components(whole, inside)
    degree = sub.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("d"))
    assert degree.where(F.col("d") < k).count() == 0
    assert {r["vertex_id"] for r in label.collect()} == {v for v, c in core.items() if c >= k}


def test_what_expansion_loses(spark, sf):
    from incidence_engine.sources import build

    graph = build.basket(spark, sf).stored()
    pairs = clique.clique_expand(graph)
    as_graph = g_from_pairs = pairs.where("src < dst").withColumn("hyperedge_id", F.monotonically_increasing_id())
    rows = as_graph.select("hyperedge_id", F.explode(F.array("src", "dst")).alias("vertex_id")).withColumn("role", F.lit("both"))
    from incidence_engine.sources.build import from_incidence

    a = as_dict(coreness.coreness_fixpoint(graph), "vertex_id", "coreness")
    b = as_dict(coreness.coreness_fixpoint(from_incidence(rows).stored()), "vertex_id", "coreness")
    assert a != b and g_from_pairs is not None
