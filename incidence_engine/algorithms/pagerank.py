"""PageRank on hypergraphs, the entropy of ranks per hyperedge, and random walks."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from incidence_engine.ids import dense_ids
from incidence_engine.model import Hypergraph
from incidence_engine.scratch import discard, materialise
from incidence_engine.sources.build import hash_number


def _half(edges: DataFrame, source: str, target: str, ranks: DataFrame) -> DataFrame:
    """Each source splits its rank equally over its memberships; targets sum what they get.

    Degrees come from the stored table, and bucketed memberships are not exchanged: ranks and partial sums are.
    """
    degree = getattr(edges, "degrees", None)
    if degree is None:
        degree = edges.groupBy(source).agg(F.count(F.lit(1)).alias("degree"))
    share = ranks.join(degree, source).select(source, (F.col("rank") / F.col("degree")).alias("share"))
    return edges.select(source, target).join(share, source).groupBy(target).agg(F.sum("share").alias("rank"))


def hyperedge_ranks(graph: Hypergraph, ranks: DataFrame) -> DataFrame:
    """(hyperedge_id, rank): what the hyperedges get from vertex ranks."""
    return _half(graph.feeds, "vertex_id", "hyperedge_id", ranks)


def pagerank(
    graph: Hypergraph, alpha: float = 0.85, max_iter: int = 20, tol: float | None = None, norm: str = "l1",
    dangling: str = "ignore", checkpoint_every: int = 5, errors: list | None = None, stats: dict | None = None,
) -> DataFrame:
    """(vertex_id, rank), from equal ranks, ``max_iter`` iterations or until the change in ``norm`` is below ``tol``.

    ``dangling='redistribute'`` returns the mass that elements without outgoing memberships hold to all vertices equally; ``ignore`` lets
    it go. ``errors`` collects (l1, linf) of each iteration; with ``tol`` or ``errors`` every iteration is materialised, else every
    ``checkpoint_every`` ones. ``stats`` gets the iterations and the memberships they touch: each one in both directions.
    """
    if norm not in ("l1", "linf"):
        raise ValueError("norm must be l1 or linf")
    n = graph.vertices.count()
    if not n:
        return graph.vertices.select("vertex_id", F.lit(0.0).alias("rank"))
    ids = graph.vertices.select("vertex_id")
    ranks = ids.withColumn("rank", F.lit(1.0 / n))
    watched, held = tol is not None or errors is not None, None
    for step in range(1, max_iter + 1):
        if stats is not None:
            per_round = stats.setdefault("per_round", graph.feeds.count() + graph.reaches.count())
            stats |= {"rounds": step, "touched": step * per_round}
        got = _half(graph.reaches, "hyperedge_id", "vertex_id", hyperedge_ranks(graph, ranks))
        new = ids.join(got.withColumnRenamed("rank", "got"), "vertex_id", "left")
        spread = F.coalesce("got", F.lit(0.0))
        if dangling == "redistribute":
            kept = materialise(got, "ranks")
            lost = 1.0 - (kept.agg(F.sum("rank").alias("s")).first()["s"] or 0.0)
            new = ids.join(kept.withColumnRenamed("rank", "got"), "vertex_id", "left")
            spread = spread + F.lit(lost / n)
        new = new.select("vertex_id", (F.lit((1 - alpha) / n) + F.lit(alpha) * spread).alias("rank"))
        if watched or step % checkpoint_every == 0:
            new = materialise(new, "ranks")
        if watched:
            change = F.abs(F.col("rank") - F.col("old"))
            both = new.join(ranks.withColumnRenamed("rank", "old"), "vertex_id")
            l1, linf = both.agg(F.sum(change), F.max(change)).first()
            if errors is not None:
                errors.append((l1, linf))
            if tol is not None and (l1 if norm == "l1" else linf) < tol:
                return new
        if getattr(new, "scratch_path", None):
            discard(held)
            held = new
        ranks = new
    return ranks


def rank_entropy(graph: Hypergraph, ranks: DataFrame) -> DataFrame:
    """(hyperedge_id, entropy) in bits of the ranks of its incoming members, as shares of their sum.

    With R the sum of ranks and S the sum of r ln r, the entropy is (ln R - S / R) / ln 2: one pass, two partial sums.
    """
    met = graph.feeds.select("hyperedge_id", "vertex_id").join(ranks.where("rank > 0"), "vertex_id")
    sums = met.groupBy("hyperedge_id").agg(F.sum("rank").alias("r"), F.sum(F.col("rank") * F.log("rank")).alias("s"))
    bits = (F.log("r") - F.col("s") / F.col("r")) / F.log(F.lit(2.0))
    return sums.select("hyperedge_id", F.greatest(bits, F.lit(0.0)).alias("entropy"))


def random_walk(graph: Hypergraph, steps: int, source: int | None = None, restart: float = 0.0) -> DataFrame:
    """(vertex_id, rank): where a walker is after ``steps`` steps, from ``source`` or from all vertices equally.

    ``restart``: chance per step to go back to the start.
    """
    n = graph.vertices.count()
    ids = graph.vertices.select("vertex_id")
    begin = F.lit(1.0 / max(n, 1)) if source is None else F.when(F.col("vertex_id") == source, 1.0).otherwise(0.0)
    first = ids.withColumn("rank", begin)
    ranks = first
    for step in range(1, steps + 1):
        got = _half(graph.reaches, "hyperedge_id", "vertex_id", hyperedge_ranks(graph, ranks)).withColumnRenamed("rank", "got")
        moved = ids.join(got, "vertex_id", "left").join(first.withColumnRenamed("rank", "first"), "vertex_id")
        rank = F.lit(1 - restart) * F.coalesce("got", F.lit(0.0)) + F.lit(restart) * F.col("first")
        ranks = moved.select("vertex_id", rank.alias("rank"))
        if step % 5 == 0:
            ranks = materialise(ranks, "walk")
    return ranks


def _choices(edges: DataFrame, source: str, target: str) -> DataFrame:
    """(source, place, target, d): the targets of each source numbered from 0, and how many there are."""
    own = Window.partitionBy(source)
    place = F.row_number().over(own.orderBy(target)) - 1
    return edges.select(source, target, place.cast("long").alias("place"), F.count(F.lit(1)).over(own).alias("d"))


def sampled_walkers(graph: Hypergraph, walkers: int, steps: int, seed: int = 42) -> DataFrame:
    """(walker, vertex_id): where ``walkers`` walkers are after ``steps`` steps, each to a member of a hyperedge, both drawn evenly.

    Walker w starts at the vertex number ``w mod n`` in order of id; draws are md5 hashes of seed, walker, step and side, so a retry walks the same
    way. A walker without a way on stays where it is.
    """
    ids = dense_ids(graph.vertices.select("vertex_id"), "vertex_id", "number")
    n = graph.vertices.count()
    at = graph.vertices.sparkSession.range(walkers).withColumnRenamed("id", "walker").withColumn("number", F.col("walker") % F.lit(max(n, 1)))
    at = materialise(at.join(ids, "number").select("walker", "vertex_id"), "walkers")
    feeds = materialise(_choices(graph.feeds, "vertex_id", "hyperedge_id"), "choices")
    reaches = materialise(_choices(graph.reaches, "hyperedge_id", "vertex_id"), "choices")
    degree_v = feeds.where("place = 0").select("vertex_id", "d")
    degree_e = reaches.where("place = 0").select("hyperedge_id", "d")

    def drawn(step: int, side: str):
        return hash_number(F.lit(seed), F.col("walker"), F.lit(step), F.lit(side)) % F.col("d")

    for step in range(1, steps + 1):
        up = at.join(degree_v, "vertex_id").withColumn("place", drawn(step, "e")).join(feeds.drop("d"), ["vertex_id", "place"])
        down = up.select("walker", "hyperedge_id").join(degree_e, "hyperedge_id").withColumn("place", drawn(step, "v"))
        moved = down.join(reaches.drop("d"), ["hyperedge_id", "place"]).select("walker", F.col("vertex_id").alias("__to"))
        new = at.join(moved, "walker", "left").select("walker", F.coalesce("__to", "vertex_id").alias("vertex_id"))
        at = materialise(new, "walkers")
    return at
