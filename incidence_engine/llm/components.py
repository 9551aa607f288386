"""Connected components of an edge list by alternating star contraction.

Each round rewires every node to the smallest node of its neighbourhood, first for larger, then for
smaller neighbours, so that trees flatten in a logarithmic number of rounds whatever their
depth. All state is an edge table in the shared folder; nothing is collected but two counters a round.
Minima are partial aggregates and come back by a join that adaptive execution splits at hubs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.llm.common import drop_written, written


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x")).first()
    return row["n"], row["x"]


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).union(edges.select("b", "a"))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    out = both.where("v > u").join(least, "u")
    return out.select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b")


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.union(least.select("a", F.col("m").alias("b"))).distinct()


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, component) for each node that has an edge; component: its smallest node.

    Edges with a null end or from a node to itself are ignored; direction and repeats do not matter.
    An empty edge list has no nodes.
    """
    start = edges.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b"))
    current = written(start.where("a > b").distinct(), "edges")
    state = _state(current)
    for _ in range(max_rounds):
        if not state[0]:
            break
        nxt = written(_small_star(_large_star(current).distinct()), "edges")
        new = _state(nxt)
        drop_written(current)
        current = nxt
        if new == state:
            break
        state = new
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    leaves = current.select(F.col("a").alias("node"), F.col("b").alias("component"))
    roots = current.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    return leaves.union(roots)
