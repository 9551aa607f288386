"""Statistics of inputs, cost counters and accuracy."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.ids import prefix_sum
from incidence_engine.model import Hypergraph


def hypergraph_stats(graph: Hypergraph) -> DataFrame:
    """One row: n_v, n_e, sum_deg, max_deg_v, max_deg_e, clique_pairs (with multiplicity)."""
    e = graph.members.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("d"))
    e = e.agg(F.sum("d").alias("sum_deg"), F.max("d").alias("max_deg_e"), F.sum(F.expr("d * (d - 1) div 2")).alias("clique_pairs"))
    v = graph.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("d")).agg(F.max("d").alias("max_deg_v"))
    n = graph.vertices.agg(F.count(F.lit(1)).alias("n_v")).crossJoin(graph.hyperedges.agg(F.count(F.lit(1)).alias("n_e")))
    # every side is an aggregate of one row
    return n.crossJoin(e).crossJoin(v).select("n_v", "n_e", "sum_deg", "max_deg_v", "max_deg_e", "clique_pairs")


def expansion_ratio(graph: Hypergraph) -> DataFrame:
    """One row: pairs_with_multiplicity, sum_deg, ratio."""
    s = hypergraph_stats(graph)
    return s.select(F.col("clique_pairs").alias("pairs_with_multiplicity"), "sum_deg", (F.col("clique_pairs") / F.col("sum_deg")).alias("ratio"))


def degree_histogram(graph: Hypergraph) -> DataFrame:
    """(degree, n_vertices)."""
    d = graph.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("degree"))
    return d.groupBy("degree").agg(F.count(F.lit(1)).alias("n_vertices"))


def rank_accuracy(exact: DataFrame, estimate: DataFrame, k: int = 10) -> dict[str, float]:
    """Mean absolute error, rank correlation (ties share their mean rank) and overlap of the k best, of two (vertex_id, score)."""
    both = exact.withColumnRenamed("score", "a").join(estimate.withColumnRenamed("score", "b"), "vertex_id")

    def ranked(rows: DataFrame, column: str) -> DataFrame:
        # ranks of distinct scores from a prefix sum of their counts
        counts = prefix_sum(rows.groupBy(column).agg(F.count(F.lit(1)).alias("n")), [column], "n", "before")
        return rows.join(counts.select(column, (F.col("before") + (F.col("n") + 1) / 2).alias(f"rank_{column}")), column)

    both = ranked(ranked(both, "a"), "b")
    row = both.agg(F.avg(F.abs(F.col("a") - F.col("b"))).alias("mae"), F.corr("rank_a", "rank_b").alias("rho")).first()
    best = [{r[0] for r in both.orderBy(F.desc(c), "vertex_id").limit(k).select("vertex_id").collect()} for c in ("a", "b")]
    return {"mean_abs_error": row["mae"], "spearman": row["rho"], "top_k_overlap": len(best[0] & best[1]) / max(1, len(best[0]))}


def timed(action: Callable[[], DataFrame]) -> tuple[float, int]:
    """(seconds, rows) of running a query to its end."""
    began = time.perf_counter()
    rows = action().count()
    return time.perf_counter() - began, rows


def work(trace: list[dict]) -> int:
    """Memberships read or pushed along, over all half-steps of a trace."""
    return sum(r["touched"] or 0 for r in trace)


def work_efficiency(trace: list[dict], graph: Hypergraph) -> float:
    """Work over the hypergraph's size: about a constant for a work-efficient method."""
    return work(trace) / max(1, graph.size())
