"""Vertices that are in the same hyperedges in the same roles, and hyperedges of the same members: each class as one element with its size.

Twins can be swapped without changing the hypergraph, so they share their distances, path counts, betweenness and components. Copies make most of an
input's size where texts or pages repeat.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from incidence_engine.model import Hypergraph
from incidence_engine.scratch import materialise


def directed_members(graph: Hypergraph) -> DataFrame:
    """(hyperedge_id, vertex_id, feeds, reached): each membership once, with the directions it has."""
    yes = F.lit(True)
    if not graph.directed:
        return graph.members.select("hyperedge_id", "vertex_id", yes.alias("feeds"), yes.alias("reached"))
    roles = ("out", "in") if graph.flipped else ("in", "out")
    has = [F.max(F.col("role").isin("both", role)).alias(name) for role, name in zip(roles, ("feeds", "reached"))]
    return graph.incidence.groupBy("hyperedge_id", "vertex_id").agg(*has)


def _classes(rows: DataFrame, own: str, other: str, size: Column) -> DataFrame:
    """(own, representative, size of the class): elements with the same set of (other, directions), told apart by its size and 128 bits of hash.

    The hashes are combined by exclusive or, so a hub is aggregated in parts and no list of its members is built.
    """
    marks = [F.bit_xor(F.xxhash64(F.lit(salt), other, "feeds", "reached")).alias(f"__{salt}") for salt in (1, 2)]
    each = materialise(rows.groupBy(own).agg(F.count(F.lit(1)).alias("__n"), *marks, F.first("m").alias("m")), "marks")
    key = ["__n", "__1", "__2"]
    least = each.groupBy(*key).agg(F.min(own).alias("representative"), size.alias("m"))
    return materialise(each.drop("m").join(least, key).select(own, "representative", "m"), "twins")


def merge_twins(graph: Hypergraph, weights: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(memberships, vertex classes, hyperedge classes).

    memberships: (hyperedge_id, vertex_id, feeds, reached, c, m) between the smallest ids of classes, with the sizes of the hyperedge's and the
    vertex's class. Classes: (vertex_id or hyperedge_id, representative, m); a vertex without memberships is in none. ``weights``
    (vertex_id, m): how many vertices each vertex stands for already (default 1).
    """
    rows = directed_members(graph)
    if weights is None:
        rows = rows.withColumn("m", F.lit(1).cast("long"))
    else:
        rows = rows.join(weights.select("vertex_id", F.col("m").cast("long").alias("m")), "vertex_id", "left").na.fill(1, ["m"])
    v = _classes(rows, "vertex_id", "hyperedge_id", F.sum("m"))
    e = _classes(rows, "hyperedge_id", "vertex_id", F.count(F.lit(1)))
    first = lambda classes, own, name: classes.where(F.col(own) == F.col("representative")).select(own, F.col("m").alias(name))
    quotient = rows.drop("m").join(first(v, "vertex_id", "m"), "vertex_id").join(first(e, "hyperedge_id", "c"), "hyperedge_id")
    return materialise(quotient.select("hyperedge_id", "vertex_id", "feeds", "reached", "c", "m"), "quotient"), v, e


def as_hypergraph(quotient: DataFrame) -> Hypergraph:
    """The quotient without directions and sizes."""
    pairs = quotient.select("hyperedge_id", "vertex_id", F.lit("both").alias("role"))
    edges = quotient.select("hyperedge_id").distinct().withColumn("weight", F.lit(1.0))
    return Hypergraph(pairs, quotient.select("vertex_id").distinct(), edges, unit=True)
