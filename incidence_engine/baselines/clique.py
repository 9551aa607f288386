"""Clique expansion, and graph methods on the expansion.

The expansion has a pair for every two members of a hyperedge; it is guarded by a predicted pair count. It keeps reachability, components and
distances, and loses what depends on hyperedges as such (betweenness, independent sets, coreness, hyperpaths, entropy). Components need no more
than one slice of it at a time, between the smallest ids of twins, so they have no budget.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.algorithms.components import contract_stars
from incidence_engine.algorithms.twins import as_hypergraph, merge_twins
from incidence_engine.model import Hypergraph
from incidence_engine.scratch import discard, materialise

PAIR_BUDGET = 500_000_000


def predicted_pairs(graph: Hypergraph) -> int:
    """Unordered pairs of members over all hyperedges, with multiplicity: from cardinalities alone."""
    sizes = graph.members.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("d"))
    return sizes.agg(F.sum(F.expr("d * (d - 1) div 2"))).first()[0] or 0


def clique_expand(graph: Hypergraph, distinct: bool = True, budget: int = PAIR_BUDGET) -> DataFrame:
    """(src, dst, weight), both directions; with ``distinct`` the least weight of the hyperedges that share the pair."""
    pairs = predicted_pairs(graph)
    if pairs > budget:
        raise ValueError(f"the expansion has {pairs} pairs; the budget is {budget}")
    rows = graph.members.join(graph.hyperedges, "hyperedge_id")
    a = rows.select("hyperedge_id", F.col("vertex_id").alias("src"), "weight")
    b = graph.members.select("hyperedge_id", F.col("vertex_id").alias("dst"))
    both = a.join(b, "hyperedge_id").where("src <> dst").select("src", "dst", "weight")
    return both.groupBy("src", "dst").agg(F.min("weight").alias("weight")) if distinct else both


def graph_bfs(edges: DataFrame, source: int, max_rounds: int = 10_000) -> DataFrame:
    """(vertex_id, level) on an edge list."""
    spark = edges.sparkSession
    front = materialise(spark.createDataFrame([(source, 0)], "vertex_id long, level long"), "level")
    seen = front
    for level in range(1, max_rounds + 1):
        near = edges.join(front.select(F.col("vertex_id").alias("src")), "src").select(F.col("dst").alias("vertex_id")).distinct()
        new = near.join(seen.select("vertex_id"), "vertex_id", "left_anti").withColumn("level", F.lit(level).cast("long"))
        front = materialise(new, "level")
        if front.isEmpty():
            break
        seen = materialise(seen.union(front), "levels")
    else:
        raise RuntimeError(f"levels are not finished after {max_rounds} rounds")
    return seen


def graph_components(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """(vertex_id, component) on an edge list."""
    found = contract_stars(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))
    found = found.withColumnRenamed("node", "vertex_id")
    out = vertices.select("vertex_id").join(found, "vertex_id", "left")
    return out.select("vertex_id", F.coalesce("component", "vertex_id").alias("component"))


def expansion_components(graph: Hypergraph, slice_pairs: int = PAIR_BUDGET // 5) -> DataFrame:
    """(vertex_id, component) like :func:`graph_components` on the whole expansion, of any size.

    Twins are one vertex and equal hyperedges one: their pairs would link the same classes. Pairs are dealt over slices of about ``slice_pairs`` by hyperedge
    and first member; each slice shrinks to its stars, at most a row per vertex, before the next is expanded.
    """
    quotient, classes, _ = merge_twins(graph.undirected())
    core = as_hypergraph(quotient)
    slices = max(1, -(-predicted_pairs(core) // slice_pairs))
    stars = None
    for i in range(slices):
        here = F.pmod(F.xxhash64("hyperedge_id", "vertex_id"), F.lit(slices)) == i
        a = core.members.where(here).select("hyperedge_id", F.col("vertex_id").alias("a"))
        b = core.members.select("hyperedge_id", F.col("vertex_id").alias("b"))
        pairs = a.join(b, "hyperedge_id").where("a > b").select("a", "b").distinct()
        found = materialise(contract_stars(pairs).select(F.col("node").alias("a"), F.col("component").alias("b")), "stars")
        stars = found if stars is None else stars.union(found)
    found = stars if slices == 1 else contract_stars(stars).select(F.col("node").alias("a"), F.col("component").alias("b"))
    named = classes.join(found.select(F.col("a").alias("representative"), F.col("b").alias("component")), "representative", "left")
    named = named.select("vertex_id", F.coalesce("component", "representative").alias("component"))
    out = graph.vertices.select("vertex_id").join(named, "vertex_id", "left")
    return out.select("vertex_id", F.coalesce("component", "vertex_id").alias("component"))


def graph_sssp(edges: DataFrame, source: int, max_rounds: int = 10_000) -> DataFrame:
    """(vertex_id, distance) on an edge list with non-negative weights."""
    spark = edges.sparkSession
    state = front = materialise(spark.createDataFrame([(source, 0.0)], "vertex_id long, distance double"), "distances")
    for _ in range(max_rounds):
        near = edges.join(front.withColumnRenamed("vertex_id", "src"), "src").groupBy(F.col("dst").alias("vertex_id")).agg(
            F.min(F.col("distance") + F.col("weight")).alias("distance")
        )
        old = state.withColumnRenamed("distance", "old")
        better = materialise(near.join(old, "vertex_id", "left").where("old is null or distance < old").drop("old"), "improved")
        if better.isEmpty():
            break
        new = materialise(state.join(better.select("vertex_id"), "vertex_id", "left_anti").unionByName(better), "distances")
        if state is not front:
            discard(state)
        state, front = new, better
    else:
        raise RuntimeError(f"distances still fall after {max_rounds} rounds")
    return state


def graph_independent_set_ids(edges: DataFrame) -> list[int]:
    """Lowest-id-first independent set of a small graph, to show what expansion loses."""
    near: dict[int, set[int]] = {}
    for row in edges.select("src", "dst").collect():
        near.setdefault(row["src"], set()).add(row["dst"])
    out: set[int] = set()
    for v in sorted(near):
        if not near[v] & out:
            out.add(v)
    return sorted(out)


def as_bipartite_graph(graph: Hypergraph) -> DataFrame:
    """(src, dst): one merged id space, hyperedges numbered after the largest vertex; for cross-checks only."""
    offset = (graph.vertices.agg(F.max("vertex_id")).first()[0] or 0) + 1
    to_edge = graph.feeds.select(F.col("vertex_id").alias("src"), (F.col("hyperedge_id") + offset).alias("dst"))
    return to_edge.union(graph.reaches.select(F.col("hyperedge_id") + offset, "vertex_id"))
