"""Connected components of hypergraphs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.model import Hypergraph
from incidence_engine.operators.traversal import DEFAULT, Traversal, expand
from incidence_engine.scratch import discard, materialise


def components(graph: Hypergraph, method: str = "labels", traversal: Traversal = DEFAULT, max_rounds: int = 10_000) -> tuple:
    """(vertex rows (vertex_id, component), hyperedge rows (hyperedge_id, component)): the smallest vertex id reachable.

    ``labels``: minima travel from vertices to hyperedges and back, only along elements that changed; rounds are about the
    diameter. ``star``: alternating star contraction, rounds are about the logarithm of the size.
    """
    if method == "star":
        return _by_stars(graph, max_rounds)
    if method != "labels":
        raise ValueError("method must be labels or star")
    v = materialise(graph.vertices.select("vertex_id", F.col("vertex_id").alias("component")), "labels")
    e: DataFrame | None = None
    front = v
    for _ in range(max_rounds):
        got = expand(graph.feeds, "vertex_id", "hyperedge_id", front, {"new": F.min("component")}, None, traversal)
        e, changed = _lowered(e, got, "hyperedge_id")
        if changed is None:
            break
        got = expand(graph.reaches, "hyperedge_id", "vertex_id", changed, {"new": F.min("component")}, None, traversal)
        v, front = _lowered(v, got, "vertex_id")
        if front is None:
            break
    else:
        raise RuntimeError(f"labels still change after {max_rounds} rounds")
    return v, e


def _lowered(state: DataFrame | None, got: DataFrame, key: str) -> tuple:
    """(new state, rows that got a smaller label or None)."""
    if state is None:
        new = materialise(got.select(key, F.col("new").alias("component")), "labels")
        return new, None if new.isEmpty() else new
    better = state.join(got, key).where("new < component").select(key, F.col("new").alias("component"))
    changed = materialise(better, "changed")
    if changed.isEmpty():
        discard(changed)
        return state, None
    lower = changed.withColumnRenamed("component", "new")
    rows = state.join(lower, key, "left").select(key, F.coalesce("new", "component").alias("component"))
    # a hyperedge seen for the first time has no state yet
    fresh = got.join(state.select(key), key, "left_anti").select(key, F.col("new").alias("component"))
    return materialise(rows.union(fresh), "labels"), changed


def contract_stars(edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """(node, component) of an edge list (a, b): every node is rewired to its smallest neighbour, large side first, until stars remain."""
    current = materialise(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a > b").distinct(), "edges")
    mark = None
    for _ in range(max_rounds):
        both = current.select(F.col("a").alias("u"), F.col("b").alias("v")).union(current.select("b", "a"))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        moved = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        new = materialise(moved.union(low.select("a", F.col("m").alias("b"))).distinct(), "edges")
        discard(current)
        current = new
        seen = tuple(new.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first())
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError(f"stars have not settled after {max_rounds} rounds")
    roots = current.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    return current.select(F.col("a").alias("node"), F.col("b").alias("component")).union(roots)


def _by_stars(graph: Hypergraph, max_rounds: int) -> tuple:
    # two id spaces in one: vertices even, hyperedges odd; a component is then named by its smallest vertex
    pairs = graph.members.select((2 * F.col("vertex_id")).alias("a"), (2 * F.col("hyperedge_id") + 1).alias("b"))
    found = materialise(contract_stars(pairs, max_rounds), "stars")
    names = found.where("node % 2 = 0").groupBy("component").agg(F.shiftright(F.min("node"), 1).alias("name"))
    named = found.join(names, "component")
    v = named.where("node % 2 = 0").select(F.shiftright("node", 1).alias("vertex_id"), F.col("name").alias("component"))
    alone = graph.vertices.select("vertex_id").join(v, "vertex_id", "left_anti")
    v = v.union(alone.select("vertex_id", "vertex_id"))
    e = named.where("node % 2 <> 0").select(F.shiftright("node", 1).alias("hyperedge_id"), F.col("name").alias("component"))
    return v, e


def component_sizes(vertices: DataFrame) -> DataFrame:
    """(component, n_vertices)."""
    return vertices.groupBy("component").agg(F.count(F.lit(1)).alias("n_vertices"))
