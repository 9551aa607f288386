"""Single-source shortest paths by label-correcting relaxation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.model import Hypergraph
from incidence_engine.operators.traversal import DEFAULT, Traversal, expand
from incidence_engine.scratch import discard, materialise


class NegativeCycle(ValueError):
    """Distances have no lower bound."""


def _improved(state: DataFrame | None, got: DataFrame, key: str) -> tuple:
    if state is None:
        new = materialise(got, "distances")
        return new, None if new.isEmpty() else new
    old = state.select(key, F.col("distance").alias("__old"))
    better = materialise(got.join(old, key, "left").where("__old is null or distance < __old").drop("__old"), "improved")
    if better.isEmpty():
        discard(better)
        return state, None
    return materialise(state.join(better.select(key), key, "left_anti").unionByName(better), "distances"), better


def shortest_paths(
    graph: Hypergraph, source: int, charge: str = "enter", unit: bool = False, with_predecessor: bool = False,
    traversal: Traversal = DEFAULT, max_rounds: int | None = None,
) -> DataFrame:
    """(kind, id, distance[, predecessor]) of all elements that ``source`` reaches, kind ``v`` or ``e``.

    A hyperedge's weight is paid on entering it (``charge='both'``: again on leaving). ``unit``: every weight is 1. Only elements
    whose distance fell pass it on. Raises :class:`NegativeCycle` when distances still fall after as many rounds as there are
    vertices, or earlier when the source itself falls below 0.
    """
    if charge not in ("enter", "both"):
        raise ValueError("charge must be enter or both")
    weight = F.lit(1.0) if unit else F.col("weight")
    null = F.lit(None).cast("long").alias("predecessor")
    start = graph.vertices.where(F.col("vertex_id") == source).select("vertex_id", F.lit(0.0).alias("distance"), null)
    v = front = materialise(start, "distances")
    e: DataFrame | None = None
    limit = max(graph.vertices.count() - 1, 1) if max_rounds is None else max_rounds
    for step in range(limit + 1):
        enter = F.col("distance") + weight
        got = expand(graph.feeds, "vertex_id", "hyperedge_id", front.drop("predecessor"),
                     {"distance": F.min(enter), "predecessor": F.min_by("vertex_id", F.struct(enter, "vertex_id"))}, None, traversal)
        e, changed = _improved(e, got, "hyperedge_id")
        if changed is None:
            break
        leave = F.col("distance") + weight if charge == "both" else F.col("distance")
        got = expand(graph.reaches, "hyperedge_id", "vertex_id", changed.drop("predecessor"),
                     {"distance": F.min(leave), "predecessor": F.min_by("hyperedge_id", F.struct(leave, "hyperedge_id"))}, None, traversal)
        v, front = _improved(v, got, "vertex_id")
        if front is None:
            break
        if step == limit or front.where((F.col("vertex_id") == source) & (F.col("distance") < 0)).count():
            raise NegativeCycle(f"distances from vertex {source} keep falling")
    columns = ["distance"] + ["predecessor"] * with_predecessor
    out = v.select(F.lit("v").alias("kind"), F.col("vertex_id").alias("id"), *columns)
    if e is None:
        return out
    return out.union(e.select(F.lit("e"), "hyperedge_id", *columns))
