"""Coreness: the largest k for which a vertex is in a k-core. Removing a vertex removes its hyperedges whole.

Three ways with one result:

* bucketed: vertices wait in buckets by induced degree; each round pops the smallest and touches only what its hyperedges touch. As hyperedges go
  whole, the members of one that is left are all left too, so the stored memberships are never rewritten: dead hyperedges accept no message.
* rescan: each round filters all remaining vertices; the baseline.
* fixpoint: every vertex starts at its degree and falls to the h-index of the smallest value among the other members of each of its
  hyperedges. Its rounds are far fewer than peeling rounds, which matters where a round is a cluster job.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from incidence_engine.algorithms.components import components
from incidence_engine.model import Hypergraph
from incidence_engine.algorithms.search import Levels
from incidence_engine.operators.buckets import BucketQueue
from incidence_engine.operators.frontier import hyperedge_subset, push_to_hyperedges, push_to_vertices, vertex_subset
from incidence_engine.operators.traversal import DEFAULT, Traversal
from incidence_engine.scratch import Collected, discard, materialise
from incidence_engine.shipping import ship_package


def _degrees(graph: Hypergraph) -> DataFrame:
    degree = graph.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("degree"))
    return graph.vertices.select("vertex_id").join(degree, "vertex_id", "left").na.fill(0, ["degree"])


def peel_rest(frame):
    """Finish peeling on one task. Columns: hyperedge_id, vertex_id (null edge: an isolated vertex), k, round: where peeling stands."""
    import pandas as pd

    k, round_ = int(frame["k"].iloc[0]), int(frame["round"].iloc[0])
    members: dict[int, list[int]] = {}
    holds: dict[int, set[int]] = {int(v): set() for v in frame["vertex_id"]}
    for e, v in zip(frame["hyperedge_id"], frame["vertex_id"]):
        if not pd.isna(e):
            members.setdefault(int(e), []).append(int(v))
            holds[int(v)].add(int(e))
    out = []
    while holds:
        k = max(k, min(map(len, holds.values())))
        gone = [v for v, edges in holds.items() if len(edges) <= k]
        round_ += 1
        out += [(v, k, round_) for v in gone]
        dead = {e for v in gone for e in holds[v]}
        for v in gone:
            del holds[v]
        for e in dead:
            for v in members[e]:
                if v in holds:
                    holds[v].discard(e)
    return pd.DataFrame(out, columns=["vertex_id", "coreness", "peel_round"])


def coreness_bucketed(graph: Hypergraph, residual_rows: int = 0, stats: dict | None = None, traversal: Traversal = DEFAULT) -> DataFrame:
    """(vertex_id, coreness, peel_round).

    ``residual_rows`` above 0: when at most so many memberships and vertices are left, one task finishes them, because the long tail
    of small rounds costs a job each. ``stats`` gets rounds and touched memberships.
    """
    spark = graph.vertices.sparkSession
    graph = graph.undirected()
    queue = BucketQueue.build(_degrees(graph).select("vertex_id", F.col("degree").alias("bucket")))
    done = Collected(spark, "vertex_id long, coreness long, peel_round long")
    dead: Levels | None = None
    k, round_, touched = 0, 0, 0
    left, memberships = queue.rows.count(), graph.members.count()
    sizes = graph.members.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("degree")) if residual_rows or stats is not None else None
    while left:
        if residual_rows and left + memberships - touched <= residual_rows:
            round_ = _finished_in_one_task(graph, queue.rows, dead, k, round_, done)
            break
        k, front = queue.pop()
        left -= queue.popped
        round_ += 1
        done.add(front.select("vertex_id", F.lit(k).cast("long").alias("coreness"), F.lit(round_).cast("long").alias("peel_round")), queue.popped)
        one = {"n": F.count(F.lit(1))}
        found = push_to_hyperedges(graph, vertex_subset(front), one, dead.all() if dead else None, traversal=traversal).rows.select("hyperedge_id")
        if dead is None:
            dead = Levels(found)
            if not dead.rows:
                dead = None
                continue
        elif not dead.add(found):
            continue
        if sizes is not None:
            touched += dead.last.join(sizes, "hyperedge_id").agg(F.sum("degree")).first()[0]
        if not left:
            break
        counts = push_to_vertices(graph, hyperedge_subset(dead.last), one, traversal=traversal).rows
        counts = counts.join(queue.rows.select("vertex_id", "bucket"), "vertex_id")
        queue.move(counts.select("vertex_id", F.greatest(F.col("bucket") - F.col("n"), F.lit(k)).alias("bucket")))
        discard(front)
    if stats is not None:
        stats |= {"rounds": round_, "touched": touched}
    return done.all()


def _finished_in_one_task(graph: Hypergraph, waiting: DataFrame, dead: Levels | None, k: int, round_: int, done: Collected) -> int:
    """Peel what is left in one task; the number of the last round."""
    ship_package(waiting.sparkSession)
    live = graph.members if dead is None else graph.members.join(dead.all().select("hyperedge_id"), "hyperedge_id", "left_anti")
    rest = waiting.select("vertex_id").join(live, "vertex_id", "left")
    rest = rest.select("hyperedge_id", "vertex_id", F.lit(k).alias("k"), F.lit(round_).alias("round"))
    one = rest.withColumn("__one", F.lit(0)).groupBy("__one").applyInPandas(peel_rest, "vertex_id long, coreness long, peel_round long")
    peeled = materialise(one, "peeled")
    done.add(peeled)
    return peeled.agg(F.max("peel_round")).first()[0]


def coreness_rescan(graph: Hypergraph, stats: dict | None = None) -> DataFrame:
    """(vertex_id, coreness): for k = 0, 1, ... drop all vertices of induced degree at most k until none is left."""
    live, left = materialise(graph.members, "live"), materialise(graph.vertices.select("vertex_id"), "left")
    done = Collected(graph.vertices.sparkSession, "vertex_id long, coreness long")
    k = round_ = touched = 0
    while True:
        n = left.count()
        if not n:
            break
        degree = live.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("degree"))
        state = materialise(left.join(degree, "vertex_id", "left").na.fill(0, ["degree"]), "scan")
        touched += n
        front = materialise(state.where(F.col("degree") <= k).select("vertex_id"), "front")
        if front.isEmpty():
            k = max(k + 1, state.agg(F.min("degree")).first()[0])
            continue
        round_ += 1
        done.add(front.select("vertex_id", F.lit(k).cast("long").alias("coreness")))
        dead = live.join(front, "vertex_id", "left_semi").select("hyperedge_id").distinct()
        rest = materialise(live.join(dead, "hyperedge_id", "left_anti"), "live")
        new = materialise(left.join(front, "vertex_id", "left_anti"), "left")
        for old in (live, left, state):
            discard(old)
        live, left = rest, new
    if stats is not None:
        stats |= {"rounds": round_, "touched": touched}
    return done.all()


def coreness_fixpoint(graph: Hypergraph, max_rounds: int = 1000, stats: dict | None = None) -> DataFrame:
    """(vertex_id, coreness) by local values.

    Per round two aggregations: the two smallest values of each hyperedge, and per vertex the counts of equal values, so a vertex with
    any number of memberships is aggregated before it is ranked.
    """
    members = materialise(graph.members, "members")
    values = materialise(_degrees(graph).select("vertex_id", F.col("degree").alias("value")), "values")
    for round_ in range(1, max_rounds + 1):
        met = members.join(values, "vertex_id")
        low = met.groupBy("hyperedge_id").agg(F.min("value").alias("low"))
        rest = met.join(low, "hyperedge_id")
        # the smallest of the others is the low value itself unless the member alone holds it
        pairs = rest.groupBy("hyperedge_id", "low").agg(
            F.count_if(F.col("value") == F.col("low")).alias("times"), F.min(F.when(F.col("value") > F.col("low"), F.col("value"))).alias("next")
        )
        seen = met.join(pairs, "hyperedge_id")
        alone = (F.col("value") == F.col("low")) & (F.col("times") == 1)
        others = F.when(alone, F.coalesce("next", F.col("value"))).otherwise(F.col("low"))
        counted = seen.select("vertex_id", F.least(others, F.col("value")).alias("x")).groupBy("vertex_id", "x").agg(F.count(F.lit(1)).alias("n"))
        above = Window.partitionBy("vertex_id").orderBy(F.desc("x"))
        ranked = counted.withColumn("rank", F.sum("n").over(above))
        index = ranked.groupBy("vertex_id").agg(F.max(F.least("x", "rank")).alias("new"))
        joined = values.join(index, "vertex_id", "left").select("vertex_id", F.coalesce("new", "value").alias("value"), F.col("value").alias("old"))
        new = materialise(joined, "values")
        changed = new.where("value <> old").count()
        discard(values)
        values = new.select("vertex_id", "value")
        if not changed:
            if stats is not None:
                stats["rounds"] = round_
            return values.select("vertex_id", F.col("value").alias("coreness"))
    raise RuntimeError("values did not settle")


def peeling_rounds(graph: Hypergraph) -> int:
    stats: dict = {}
    coreness_bucketed(graph, stats=stats)
    return stats["rounds"]


def k_core(graph: Hypergraph, k: int, found: DataFrame | None = None) -> tuple[Hypergraph, DataFrame]:
    """(sub-hypergraph, (vertex_id, component)): vertices of coreness at least k and the hyperedges wholly inside."""
    found = coreness_fixpoint(graph) if found is None else found
    inside = materialise(found.where(F.col("coreness") >= k).select("vertex_id"), "core")
    broken = graph.members.join(inside, "vertex_id", "left_anti").select("hyperedge_id").distinct()
    rows = graph.incidence.join(broken, "hyperedge_id", "left_anti").select("hyperedge_id", "vertex_id", "role")
    rows = materialise(rows, "core")
    edges = graph.hyperedges.join(rows.select("hyperedge_id").distinct(), "hyperedge_id", "left_semi")
    core = Hypergraph(rows, inside, edges)
    return core, components(core)[0]


def coreness_histogram(found: DataFrame) -> DataFrame:
    """(coreness, n_vertices)."""
    return found.groupBy("coreness").agg(F.count(F.lit(1)).alias("n_vertices"))
