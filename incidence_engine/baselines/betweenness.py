"""Betweenness that expands a hyperedge once per incoming member, the form that is not linear in the hypergraph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.algorithms.betweenness import betweenness_from
from incidence_engine.algorithms.search import Levels
from incidence_engine.model import Hypergraph
from incidence_engine.scratch import materialise


def betweenness_pairwise_expand(graph: Hypergraph, source: int, stats: dict | None = None) -> DataFrame:
    """(vertex_id, level, num_paths, dependency, contribution), by joins of member pairs without the sum at the hyperedge."""
    start = graph.vertices.where(F.col("vertex_id") == source)
    v = Levels(start.select("vertex_id", F.lit(0).cast("long").alias("level"), F.lit(1.0).alias("paths")))
    touched, used = 0, None
    for level in range(1, 10_000):
        opened = graph.feeds.join(v.last.select("vertex_id", "paths"), "vertex_id").select("hyperedge_id", "paths", F.col("vertex_id").alias("from"))
        opened = opened.join(used, "hyperedge_id", "left_anti") if used is not None else opened
        pairs = opened.join(graph.reaches.select("hyperedge_id", "vertex_id"), "hyperedge_id")
        pairs = materialise(pairs.join(v.all().select("vertex_id"), "vertex_id", "left_anti"), "pairs")
        touched += pairs.count()
        seen = opened.select("hyperedge_id").distinct()
        used = materialise(seen if used is None else used.union(seen).distinct(), "used")
        found = pairs.groupBy("vertex_id").agg(F.sum("paths").alias("paths"))
        if not v.add(found.select("vertex_id", F.lit(level).cast("long").alias("level"), "paths")):
            break
    else:
        raise RuntimeError("levels are not finished after 9999 rounds")
    vertices = materialise(v.all(), "paths")
    deepest = vertices.agg(F.max("level")).first()[0] or 0
    current = materialise(vertices.where(F.col("level") == deepest).withColumn("dependency", F.lit(1.0)), "dep")
    parts = [current]
    for level in range(deepest, 0, -1):
        above = vertices.where(F.col("level") == level - 1).select("vertex_id", "paths", "level")
        down = current.select(F.col("vertex_id").alias("to"), (F.col("dependency") / F.col("paths")).alias("g"))
        first = graph.feeds.join(vertices.select("vertex_id", "level"), "vertex_id").groupBy("hyperedge_id").agg(F.min("level").alias("first"))
        pairs = graph.reaches.select("hyperedge_id", F.col("vertex_id").alias("to")).join(down, "to")
        pairs = pairs.join(first.where(F.col("first") == level - 1), "hyperedge_id").join(graph.feeds.select("hyperedge_id", "vertex_id"), "hyperedge_id")
        back = pairs.groupBy("vertex_id").agg(F.sum("g").alias("g"))
        dependency = 1.0 + F.col("paths") * F.coalesce("g", F.lit(0.0))
        current = materialise(above.join(back, "vertex_id", "left").select("vertex_id", "level", "paths", dependency.alias("dependency")), "dep")
        parts.append(current.select("vertex_id", "level", "paths", "dependency"))
    if stats is not None:
        stats["touched"] = touched
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    contribution = F.when(F.col("vertex_id") == source, 0.0).otherwise(F.col("dependency") - 1.0)
    return out.select("vertex_id", "level", F.col("paths").alias("num_paths"), "dependency", contribution.alias("contribution"))


def betweenness_by_pairs(graph: Hypergraph, limit: int = 200) -> DataFrame:
    """(vertex_id, score) from the definition over all pairs s, t: cubic, for at most ``limit`` vertices."""
    n = graph.vertices.count()
    if n > limit:
        raise ValueError(f"{n} vertices; the definition is evaluated for at most {limit}")
    spark = graph.vertices.sparkSession
    out = None
    for row in graph.vertices.collect():
        one = betweenness_from(graph, row["vertex_id"]).select(F.lit(row["vertex_id"]).alias("s"), "vertex_id", "level", "num_paths")
        out = one if out is None else out.union(one)
    if out is None:
        return spark.createDataFrame([], "vertex_id long, score double")
    d = materialise(out, "pairs")
    st = d.select("s", F.col("vertex_id").alias("t"), F.col("level").alias("d_st"), F.col("num_paths").alias("n_st")).where("s <> t")
    sv = d.select("s", F.col("vertex_id").alias("v"), F.col("level").alias("d_sv"), F.col("num_paths").alias("n_sv"))
    vt = d.select(F.col("s").alias("v"), F.col("vertex_id").alias("t"), F.col("level").alias("d_vt"), F.col("num_paths").alias("n_vt"))
    via = st.join(sv, "s").join(vt, ["v", "t"]).where("v <> s and v <> t and d_sv + d_vt = d_st")
    sums = via.groupBy(F.col("v").alias("vertex_id")).agg(F.sum(F.col("n_sv") * F.col("n_vt") / F.col("n_st")).alias("score"))
    return graph.vertices.join(sums, "vertex_id", "left").na.fill(0.0, ["score"])
