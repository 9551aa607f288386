"""Jobs that once ran out of time, disk or budget."""

import pytest

import __spark_entry__
import graphs as g
from incidence_engine.algorithms import betweenness
from incidence_engine.baselines import clique


def as_dict(rows, key, value):
    return {r[key]: r[value] for r in rows.collect()}


def with_copies(edges, vertices, copies=2):
    """Every vertex with ``copies`` twins and every hyperedge twice."""
    step = len(vertices)
    grow = lambda members: {v + i * step for v in members for i in range(copies + 1)}
    out = {e: tuple(grow(side) for side in sides) for e, sides in edges.items()}
    return out | {e + len(edges): sides for e, sides in out.items()}, range(step * (copies + 1))


@pytest.mark.parametrize("seed", range(2))
def test_betweenness_of_copies(spark, seed, monkeypatch):
    edges = g.both(g.random_edges(seed, 7, 6, 3))
    edges, vertices = with_copies(edges, range(7))
    graph = g.undirected(spark, {e: sides[0] for e, sides in edges.items()}, vertices).stored()
    want = g.betweenness(edges, vertices)
    assert as_dict(betweenness._all_sources(graph, in_task=0), "vertex_id", "score") == pytest.approx(want)

    def refused(*_):
        raise AssertionError("a row for every two vertices")

    monkeypatch.setattr(betweenness, "dependencies", refused)
    assert as_dict(betweenness.betweenness_exact(graph), "vertex_id", "score") == pytest.approx(want)
    assert as_dict(betweenness.betweenness_merged(graph), "vertex_id", "score") == pytest.approx(want)
    assert as_dict(betweenness._all_sources(graph, work=3), "vertex_id", "score") == pytest.approx(want)


def test_betweenness_of_directed_copies(spark):
    edges, vertices = with_copies({0: ({0}, {1, 2}), 1: ({1, 2}, {3}), 2: ({3, 4}, {5}), 3: ({5}, {0})}, range(6), 1)
    graph = g.directed(spark, edges, vertices).stored()
    assert as_dict(betweenness.betweenness_exact(graph), "vertex_id", "score") == pytest.approx(g.betweenness(edges, vertices))
    back = {e: sides[::-1] for e, sides in edges.items()}
    assert as_dict(betweenness.betweenness_exact(graph.transposed()), "vertex_id", "score") == pytest.approx(g.betweenness(back, vertices))


def test_components_of_an_expansion_beyond_the_budget(spark, monkeypatch):
    edges, vertices = with_copies(g.both(g.random_edges(1, 9, 5, 3)), range(10), 1)
    edges = {e: sides[0] for e, sides in edges.items()}
    graph = g.undirected(spark, edges, vertices)
    monkeypatch.setattr(clique, "PAIR_BUDGET", 3)
    want = g.components(edges, vertices)
    assert as_dict(clique.expansion_components(graph), "vertex_id", "component") == want
    assert as_dict(clique.expansion_components(graph, 2), "vertex_id", "component") == want


def test_random_hyperedges_are_drawn_among_the_parts(spark, tmp_path):
    import duckdb
    import pyarrow as pa

    keys = [7, 11, 40, 1000, 1003, 5_000_000_000]
    spark.createDataFrame([(k,) for k in keys], "p_partkey long").write.parquet(f"{tmp_path}/part.parquet")
    rows = {tuple(r) for r in __spark_entry__.queries()["build_random"](spark, str(tmp_path)).select("hyperedge_id", "vertex_id").collect()}
    assert {e for e, _ in rows} == set(keys) and {v for _, v in rows} <= set(keys)
    view = duckdb.connect()
    view.register("part", pa.table({"p_partkey": keys}))
    assert rows == set(view.execute(__spark_entry__.oracle_sql()["build_random"]).fetchall())


def memberships(edges, c, m):
    """Rows of one task: members by hyperedge, sizes of classes by hyperedge and by vertex."""
    import pandas as pd

    label = g.components(edges, range(len(m)))
    rows = [(label[v], e, v, True, True, c[e], m[v]) for e, vs in edges.items() for v in vs]
    return pd.DataFrame(rows, columns=["component", "hyperedge_id", "vertex_id", "feeds", "reached", "c", "m"])


def test_leaves_are_not_searched_from():
    n = 4000  # each of the hub's vertices has a hyperedge with one vertex that is nowhere else
    edges = {0: range(n)} | {1 + i: (i, n + i) for i in range(n)}
    out = betweenness.shrunk_components(memberships(edges, [1] * (n + 1), [1] * (2 * n)), False, 0, 1)
    assert out["shares"].isna().all() and out["at"].isna().all()
    assert dict(zip(out["vertex_id"], out["score"])) == {v: 2 * (2 * n - 2) if v < n else 0 for v in range(2 * n)}


@pytest.mark.parametrize("seed", range(20))
def test_shrinking_keeps_betweenness(seed):
    import random

    draw = random.Random(seed)
    n_v, n_e = draw.randint(3, 13), draw.randint(2, 11)
    edges = {e: sorted({draw.randrange(n_v) for _ in range(draw.choice([1, 2, 2, 2, 3, 4]))}) for e in range(n_e)}
    c, m = [draw.randint(1, 2) for _ in range(n_e)], [draw.randint(1, 3) for _ in range(n_v)]
    copies = [range(100 * v, 100 * v + m[v]) for v in range(n_v)]
    whole = {100 * e + i: {x for v in edges[e] for x in copies[v]} for e in range(n_e) for i in range(c[e])}
    want = g.betweenness(g.both(whole), [x for ids in copies for x in ids])
    for work in (10**9, 3):  # in one task, dealt over several
        out = betweenness.shrunk_components(memberships(edges, c, m), False, work, 1)
        dealt, vertices = out[out["shares"].notna()], out[out["shares"].isna()]
        further = dict.fromkeys(dealt["vertex_id"], 0.0)
        for _, part in dealt.groupby("component"):
            for share in range(part["shares"].iloc[0]):
                found = betweenness.component_scores(part.assign(share=share).astype({"hyperedge_id": int, "vertex_id": int}))
                for v, score in zip(found["vertex_id"], found["score"]):
                    further[v] += score
        got = {v: score + further.get(at, 0) for v, at, score in zip(vertices["vertex_id"], vertices["at"], vertices["score"])}
        assert {x: got[v] for v in got for x in copies[v]} == pytest.approx({x: want[x] for v in got for x in copies[v]})


def test_sources_dealt_over_tasks(spark):
    edges = {0: (0, 1, 2), 1: (2, 3), 2: (3, 4, 5), 3: (5, 0), 4: (4, 6), 5: (6, 7, 8), 6: (1, 9, 10)}
    graph = g.undirected(spark, edges, range(11)).stored()
    want = g.betweenness(g.both(edges), range(11))
    assert as_dict(betweenness._all_sources(graph, work=3, fewest=1), "vertex_id", "score") == pytest.approx(want)
