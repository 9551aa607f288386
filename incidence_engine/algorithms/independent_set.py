"""Maximal independent sets: no hyperedge wholly inside, and no vertex can be added.

Rounds of sampling. The state is the membership table of live hyperedges over undecided vertices: chosen vertices leave it, and a
hyperedge that holds a rejected vertex can never be full, so it leaves as a whole.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.model import Hypergraph
from incidence_engine.scratch import discard, materialise
from incidence_engine.sources.build import hash_number


def sampled(round_: int, p: float, seed: int):
    """Whether a vertex is in a round's sample: md5 of seed, round and id, so retries repeat it."""
    return hash_number(F.lit(seed), F.lit(round_), F.col("vertex_id")) / F.lit(2.0**32) < F.lit(p)


def normalised_degree(graph: Hypergraph, largest: int = 12) -> float:
    """Largest j-th root, over subsets x of members and j, of the number of hyperedges of |x| + j members that hold x."""
    sizes = graph.members.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("d"))
    d = sizes.agg(F.max("d")).first()[0] or 0
    if d > largest:
        raise ValueError(f"subsets of {d} members are too many; at most {largest}")
    packed = graph.members.groupBy("hyperedge_id").agg(F.array_sort(F.collect_set("vertex_id")).alias("m"))
    out = 0.0
    for size in range(1, d):
        for own in range(size + 1, d + 1):
            places = [list(c) for c in combinations(range(1, own + 1), size)]
            subset = F.explode(F.array(*[F.array(*[F.element_at("m", i) for i in c]) for c in places]))
            counts = packed.where(F.size("m") == own).select(subset.alias("x")).groupBy("x").agg(F.count(F.lit(1)).alias("n"))
            most = counts.agg(F.max("n")).first()[0]
            if most:
                out = max(out, most ** (1 / (own - size)))
    return out


def absorbed(members: DataFrame, budget: int = 500_000_000) -> DataFrame:
    """Memberships without hyperedges that contain another one (if the smaller is never full, neither is the larger); of equal
    hyperedges the one with the smallest id stays. Pairs of hyperedges meet at common members: more than ``budget`` such meetings are refused."""
    met = members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("d")).agg(F.sum(F.col("d") * F.col("d")).alias("n")).first()["n"] or 0
    if met > budget:
        raise ValueError(f"{met} pairs of hyperedges meet at a member; the budget is {budget}")
    size = members.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("d"))
    sized = members.join(size, "hyperedge_id")
    a = sized.select("vertex_id", F.col("hyperedge_id").alias("small"), F.col("d").alias("d_small"))
    b = sized.select("vertex_id", F.col("hyperedge_id").alias("large"), F.col("d").alias("d_large"))
    shared = a.join(b, "vertex_id").where("small <> large and (d_small < d_large or d_small = d_large and small < large)")
    inside = shared.groupBy("small", "large", "d_small").agg(F.count(F.lit(1)).alias("n")).where("n = d_small")
    return members.join(inside.select(F.col("large").alias("hyperedge_id")).distinct(), "hyperedge_id", "left_anti")


def independent_set(
    graph: Hypergraph, seed: int = 42, probability: float | str = 1 / 3, adaptive: bool = True, absorb: bool = False,
    prune: str = "corrected", choose_free: bool = False, max_rounds: int = 200, stats: dict | None = None,
) -> DataFrame:
    """(vertex_id, in_set boolean, round) for all vertices.

    probability: of the sample, or ``'theory'`` for 1 / (2^(d+1) D) with d the largest hyperedge and D the normalised degree. adaptive:
    halve it after a round that sampled without deciding, double it after an empty sample, and go back after progress, so that
    dense parts do not stall. absorb: first drop hyperedges that contain another. choose_free: vertices without a live hyperedge
    are chosen at once. prune ``printed`` also takes rejected vertices out of their hyperedges and keeps those; the result is then independent
    but may not be maximal.
    """
    if prune not in ("corrected", "printed"):
        raise ValueError("prune must be corrected or printed")
    if probability == "theory":
        d = graph.members.groupBy("hyperedge_id").count().agg(F.max("count")).first()[0] or 1
        probability = 1 / (2 ** (d + 1) * max(normalised_degree(graph), 1.0))
    members = graph.members
    live = materialise(absorbed(members) if absorb else members, "live")
    undecided = materialise(graph.vertices.select("vertex_id"), "undecided")
    decided: list[DataFrame] = []
    p, left, round_, touched = float(probability), undecided.count(), 0, 0
    # hyperedges of one member reject it before the first round
    live, undecided, left = _reject(live, undecided, left, 0, decided, prune)
    while left:
        round_ += 1
        if round_ > max_rounds:
            raise RuntimeError(f"{left} vertices are undecided after {max_rounds} rounds")
        touched += live.count() if stats is not None else 0
        pick = materialise(undecided.where(sampled(round_, p, seed)), "sample")
        n_pick = pick.count()
        size = live.join(pick.withColumn("s", F.lit(1)), "vertex_id", "left").groupBy("hyperedge_id")
        full = size.agg(F.count(F.lit(1)).alias("n"), F.count("s").alias("k")).where("n = k").select("hyperedge_id")
        blocked = live.join(full, "hyperedge_id", "left_semi").select("vertex_id").distinct()
        chosen = pick.join(blocked, "vertex_id", "left_anti")
        if choose_free:
            free = undecided.join(live.select("vertex_id").distinct(), "vertex_id", "left_anti")
            chosen = chosen.union(free).distinct()
        chosen = materialise(chosen, "chosen")
        n_chosen = chosen.count()
        if n_chosen:
            decided.append(chosen.select("vertex_id", F.lit(True).alias("in_set"), F.lit(round_).alias("round")))
            old = live, undecided
            live = materialise(live.join(chosen, "vertex_id", "left_anti").select("hyperedge_id", "vertex_id"), "live")
            undecided = materialise(undecided.join(chosen, "vertex_id", "left_anti"), "undecided")
            for table in old:
                discard(table)
            live, undecided, left = _reject(live, undecided, left - n_chosen, round_, decided, prune)
            p = float(probability)
        elif adaptive:
            p = min(float(probability), 2 * p) if not n_pick else p / 2
    if stats is not None:
        stats |= {"rounds": round_, "touched": touched}
    out = graph.vertices.select("vertex_id", F.lit(None).cast("boolean").alias("in_set"), F.lit(0).alias("round")).limit(0)
    for part in decided:
        out = out.union(part)
    return out


def _reject(live: DataFrame, undecided: DataFrame, left: int, round_: int, decided: list, prune: str) -> tuple:
    """Reject the last member of hyperedges that have one, and drop hyperedges that can no longer be full."""
    single = live.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("n"), F.min("vertex_id").alias("vertex_id"))
    rejected = materialise(single.where("n = 1").select("vertex_id").distinct(), "rejected")
    n = rejected.count()
    if not n:
        return live, undecided, left
    decided.append(rejected.select("vertex_id", F.lit(False).alias("in_set"), F.lit(round_).alias("round")))
    if prune == "corrected":
        dead = live.join(rejected, "vertex_id", "left_semi").select("hyperedge_id").distinct()
        rest = live.join(dead, "hyperedge_id", "left_anti")
    else:
        rest = live.join(rejected, "vertex_id", "left_anti")
    new = materialise(rest.select("hyperedge_id", "vertex_id"), "live"), materialise(
        undecided.join(rejected, "vertex_id", "left_anti"), "undecided"
    )
    discard(live), discard(undecided)
    if prune == "printed":  # shrinking may leave further single members
        return _reject(*new, left - n, round_, decided, prune)
    return *new, left - n


def check_independent(graph: Hypergraph, result: DataFrame) -> DataFrame:
    """(hyperedge_id) of hyperedges wholly inside the set; none for an independent set."""
    marked = graph.members.join(result.select("vertex_id", "in_set"), "vertex_id")
    return marked.groupBy("hyperedge_id").agg(F.bool_and("in_set").alias("full")).where("full").select("hyperedge_id")


def check_maximal(graph: Hypergraph, result: DataFrame) -> DataFrame:
    """(vertex_id) of vertices outside the set that could join it; none for a maximal set."""
    marked = graph.members.join(result.select("vertex_id", "in_set"), "vertex_id")
    out = F.count_if(~F.col("in_set"))
    blocking = marked.groupBy("hyperedge_id").agg(out.alias("n"), F.min(F.when(~F.col("in_set"), F.col("vertex_id"))).alias("vertex_id"))
    held = blocking.where("n = 1").select("vertex_id").distinct()
    return result.where("not in_set").select("vertex_id").join(held, "vertex_id", "left_anti")


def independent_set_greedy(graph: Hypergraph, limit: int = 100_000) -> list[int]:
    """Lowest ids first, on the driver: a reference for small hypergraphs of at most ``limit`` memberships."""
    rows = graph.members.limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError(f"the reference takes at most {limit} memberships")
    edges: dict[int, set[int]] = {}
    for row in rows:
        edges.setdefault(row["hyperedge_id"], set()).add(row["vertex_id"])
    holds: dict[int, list[set[int]]] = {}
    for edge in edges.values():
        for v in edge:
            holds.setdefault(v, []).append(edge)
    out: set[int] = set()
    for v in sorted(r["vertex_id"] for r in graph.vertices.collect()):
        if all(not edge <= out | {v} for edge in holds.get(v, [])):
            out.add(v)
    return sorted(out)
