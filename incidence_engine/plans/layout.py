"""Partitioning strategies, hub splitting and compressed adjacency."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from incidence_engine.model import Hypergraph
from incidence_engine.scratch import materialise

STRATEGIES = ("by_vertex", "by_hyperedge", "grid2d", "random")


def partition_key(strategy: str, parts: int) -> Column:
    """The part (int) of a membership under a strategy."""
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    if strategy == "by_vertex":
        return F.pmod(F.xxhash64("vertex_id"), F.lit(parts)).cast("int")
    if strategy == "by_hyperedge":
        return F.pmod(F.xxhash64("hyperedge_id"), F.lit(parts)).cast("int")
    if strategy == "grid2d":
        side = max(1, int(parts**0.5))
        row = F.pmod(F.xxhash64("vertex_id"), F.lit(side))
        return (row * side + F.pmod(F.xxhash64("hyperedge_id", F.lit(1)), F.lit(side))).cast("int")
    return F.pmod(F.xxhash64("vertex_id", "hyperedge_id"), F.lit(parts)).cast("int")


def partitioning_report(graph: Hypergraph, parts: list[int], strategies: tuple[str, ...] = STRATEGIES) -> DataFrame:
    """(strategy, parts, largest, mean, vertex_copies, hyperedge_copies): balance and replication, from one scan per pair."""
    out = None
    for strategy in strategies:
        for n in parts:
            rows = graph.members.withColumn("part", partition_key(strategy, n))
            sizes = rows.groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("vertex_id").alias("v"), F.count_distinct("hyperedge_id").alias("e"))
            one = sizes.agg(
                F.max("n").alias("largest"), (F.sum("n") / F.lit(n)).alias("mean"),
                F.sum("v").alias("vertex_copies"), F.sum("e").alias("hyperedge_copies"),
            ).select(F.lit(strategy).alias("strategy"), F.lit(n).alias("parts"), "*")
            out = one if out is None else out.union(one)
    return out


def split_hubs(rows: DataFrame, key: str, cap: int) -> DataFrame:
    """``rows`` with ``shard``: memberships of a hub dealt over ceil(degree / cap) shards, 0 for all others.

    All combiners are associative: aggregate by (key, shard), then by key.
    """
    degree = rows.groupBy(key).agg(F.count(F.lit(1)).alias("__d")).where(F.col("__d") > cap)
    shards = degree.select(key, F.ceil(F.col("__d") / cap).cast("int").alias("__s"))
    joined = rows.join(shards, key, "left")
    shard = F.when(F.col("__s").isNull(), 0).otherwise(F.pmod(F.xxhash64(*rows.columns), F.col("__s"))).cast("int")
    return joined.withColumn("shard", shard).drop("__s")


def balance(rows: DataFrame, keys: list[str]) -> DataFrame:
    """(groups, largest, median): rows per group of ``keys``, which is what one task has at least."""
    sizes = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    return sizes.agg(F.count(F.lit(1)).alias("groups"), F.max("n").alias("largest"), F.percentile_approx("n", 0.5).alias("median"))


def packed(graph: Hypergraph, cap: int = 100_000, delta: bool = False, key: str = "hyperedge_id") -> DataFrame:
    """(key, shard, members, cardinality): sorted ids of the other side as arrays of at most about ``cap``; larger lists are sharded.

    ``delta``: first differences in place of members, which are small numbers in dense hyperedges.
    """
    other = "vertex_id" if key == "hyperedge_id" else "hyperedge_id"
    rows = split_hubs(graph.members, key, cap).groupBy(key, "shard").agg(F.array_sort(F.collect_list(other)).alias("members"))
    rows = rows.withColumn("cardinality", F.size("members").cast("long"))
    if not delta:
        return rows
    before = F.concat(F.array(F.lit(0).cast("long")), F.col("members"))
    return rows.withColumn("members", F.zip_with("members", F.slice(before, 1, F.size("members")), lambda a, b: a - b))


def unpacked(rows: DataFrame, delta: bool = False, key: str = "hyperedge_id", block: int = 256) -> DataFrame:
    """(hyperedge_id, vertex_id) from :func:`packed`. Differences are summed block by block: by the sum of the blocks before, and inside."""
    other = "vertex_id" if key == "hyperedge_id" else "hyperedge_id"
    if delta:
        zero, add = F.lit(0).cast("long"), lambda s, d: s + d
        numbers = F.sequence(F.lit(0), F.greatest(F.floor((F.size("members") - 1) / block).cast("int"), F.lit(0)))
        rows = rows.select(key, "members", F.posexplode(F.transform(numbers, lambda b: F.slice("members", b * block + 1, block))).alias("block", "own"))
        blocks = F.transform(numbers, lambda b: F.aggregate(F.slice("members", b * block + 1, block), zero, add))
        base = F.aggregate(F.slice(blocks, F.lit(1), F.col("block")), zero, add)
        inside = F.transform("own", lambda d, i: F.aggregate(F.slice("own", F.lit(1), i + 1), F.col("base"), add))
        rows = rows.select(key, "own", base.alias("base")).select(key, inside.alias("members"))
    return rows.select(key, F.explode_outer("members").alias(other)).where(f"{other} is not null").select("hyperedge_id", "vertex_id")


def compressed(graph: Hypergraph, cap: int = 4096) -> Hypergraph:
    """An undirected hypergraph whose memberships lie delta-coded in arrays, once by either side, and are decoded as a step reads them.

    A step from few sources filters the packed rows by key before it decodes them. Weights are 1.
    """
    if graph.directed:
        raise ValueError("compressed adjacency is for undirected hypergraphs")
    out = replace(graph, vertices=materialise(graph.vertices, "vertices"), hyperedges=materialise(graph.hyperedges, "hyperedges"))
    for name, key in (("feeds", "vertex_id"), ("reaches", "hyperedge_id")):
        rows = materialise(packed(graph, cap, True, key).repartition(key).sortWithinPartitions(key), "packed")
        edges = unpacked(rows, True, key).withColumn("weight", F.lit(1.0))
        edges.degrees = materialise(rows.groupBy(key).agg(F.sum("cardinality").alias("degree")), "degrees")
        row = edges.degrees.agg(F.sum("degree").alias("n"), F.max("degree").alias("m")).first()
        edges.facts = (row["n"] or 0, row["m"] or 0)
        out.__dict__[name] = edges
    return out


def arranged(graph: Hypergraph, strategy: str, parts: int) -> Hypergraph:
    """The hypergraph with its memberships dealt by a partitioning strategy, both directions from one copy, as systems without a sorted copy hold it."""
    rows = materialise(graph.members.withColumn("part", partition_key(strategy, parts)).repartition(parts, "part"), "arranged")
    out = replace(graph, vertices=materialise(graph.vertices, "vertices"), hyperedges=materialise(graph.hyperedges, "hyperedges"))
    out.__dict__["feeds"] = rows.select("vertex_id", "hyperedge_id", F.lit(1.0).alias("weight"))
    out.__dict__["reaches"] = rows.select("hyperedge_id", "vertex_id", F.lit(1.0).alias("weight"))
    return out


def compression_report(graph: Hypergraph) -> dict[str, int]:
    """Bytes on disk of the membership table unsorted, sorted by hyperedge, packed and delta-coded."""
    from incidence_engine.scratch import _hadoop

    def written(rows: DataFrame) -> int:
        table = materialise(rows, "size")
        fs, where = _hadoop(table.sparkSession, table.scratch_path)
        return fs.getContentSummary(where).getLength()

    rows = graph.members
    ordered = rows.repartition("hyperedge_id").sortWithinPartitions("hyperedge_id", "vertex_id")
    return {
        "unsorted": written(rows.repartition(F.xxhash64("vertex_id", "hyperedge_id"))),
        "sorted": written(ordered),
        "packed": written(packed(graph).sortWithinPartitions("hyperedge_id")),
        "delta": written(packed(graph, delta=True).sortWithinPartitions("hyperedge_id")),
    }


def has_any(rows: DataFrame, wanted: DataFrame, limit: int = 100_000) -> DataFrame:
    """Rows of :func:`packed` that hold any of ``wanted`` (vertex_id): stops at a row's first hit. At most ``limit`` ids."""
    ids = [r[0] for r in wanted.limit(limit + 1).collect()]
    if len(ids) > limit:
        raise ValueError(f"more than {limit} ids; use a semi join")
    chosen = F.array(*[F.lit(i).cast("long") for i in ids]) if ids else F.array().cast("array<bigint>")
    return rows.where(F.exists("members", lambda m: F.array_contains(chosen, m)))
