"""Relational questions around hypergraphs, each as one declarative plan."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from incidence_engine.model import Hypergraph
from incidence_engine.ids import prefix_sum
from incidence_engine.sources.build import basket, hash_number, supplied, table


def hyperedge_overlap(graph: Hypergraph, least: int = 2) -> DataFrame:
    """(a, b, shared, jaccard): pairs of hyperedges with at least ``least`` common members, an equi-join on members."""
    size = graph.members.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("d"))
    rows = graph.members.join(size, "hyperedge_id")
    x = rows.select("vertex_id", F.col("hyperedge_id").alias("a"), F.col("d").alias("da"))
    y = rows.select("vertex_id", F.col("hyperedge_id").alias("b"), F.col("d").alias("db"))
    both = x.join(y, "vertex_id").where("a < b").groupBy("a", "b", "da", "db").agg(F.count(F.lit(1)).alias("shared"))
    both = both.where(F.col("shared") >= least)
    return both.select("a", "b", "shared", F.round(F.col("shared") / (F.col("da") + F.col("db") - F.col("shared")), 9).alias("jaccard"))


def neighbour_count(graph: Hypergraph) -> DataFrame:
    """(vertex_id, n): distinct other members of a vertex's hyperedges."""
    b = graph.members.withColumnRenamed("vertex_id", "other")
    near = graph.members.join(b, "hyperedge_id").where("vertex_id <> other").select("vertex_id", "other").distinct()
    counts = near.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("n"))
    return graph.vertices.select("vertex_id").join(counts, "vertex_id", "left").na.fill(0, ["n"])


def cardinality_pairs(graph: Hypergraph, gap: int = 1) -> DataFrame:
    """(a, b): hyperedges a < b whose cardinalities differ by at most ``gap``: a band join as an equi-join on neighbouring values."""
    size = graph.members.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("d"))
    near = size.select(F.col("hyperedge_id").alias("a"), F.explode(F.sequence(F.col("d") - gap, F.col("d") + gap)).alias("d"))
    return near.join(size.withColumnRenamed("hyperedge_id", "b"), "d").where("a < b").select("a", "b")


def with_cardinality(graph: Hypergraph, low: int, high: int) -> DataFrame:
    """(hyperedge_id, cardinality) between low and high."""
    size = graph.members.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("cardinality"))
    return size.where(F.col("cardinality").between(low, high))


def member_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(hyperedge_id, vertex_id, p_brand, p_type)."""
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("vertex_id"), "p_brand", "p_type")
    return basket(spark, sf_dir).members.join(part, "vertex_id").select("hyperedge_id", "vertex_id", "p_brand", "p_type")


def large_orders(spark: SparkSession, sf_dir: str, least: int = 9) -> DataFrame:
    return with_cardinality(basket(spark, sf_dir), least, 1 << 30).select("hyperedge_id")


def parts_in_large_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph = basket(spark, sf_dir)
    return graph.members.join(large_orders(spark, sf_dir), "hyperedge_id", "left_semi").select("vertex_id").distinct()


def isolated_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts in no large order."""
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("vertex_id"))
    return part.join(parts_in_large_orders(spark, sf_dir), "vertex_id", "left_anti")


def event_in_window(spark: SparkSession, sf_dir: str, hours: int = 1) -> DataFrame:
    """(event_id, n_near): other events of the user within ``hours`` before, an interval join on hour buckets."""
    events = table(spark, sf_dir, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    width = hours * 3_600_000_000
    slot = F.floor(F.col("t") / width)
    a = events.withColumn("slot", F.explode(F.array(slot - 1, slot)))
    b = events.select(F.col("event_id").alias("other"), "user_id", F.col("t").alias("u"), F.floor(F.col("t") / width).alias("slot"))
    met = a.join(b, ["user_id", "slot"]).where((F.col("u") <= F.col("t")) & (F.col("u") >= F.col("t") - width) & (F.col("event_id") != F.col("other")))
    counts = met.groupBy("event_id").agg(F.count(F.lit(1)).alias("n_near"))
    return events.select("event_id").join(counts, "event_id", "left").na.fill(0, ["n_near"])


def previous_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, previous): for each purchase the user's last click strictly before it, an as-of join by one window."""
    events = table(spark, sf_dir, "events").where("event_type in ('click', 'purchase')")
    order = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    last = F.max(F.when(F.col("event_type") == "click", F.struct("ts", "event_id"))).over(order)
    return events.select("event_id", "event_type", last["event_id"].alias("previous")).where("event_type = 'purchase'").drop("event_type")


def event_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    kinds = ["click", "error", "purchase", "signup", "view"]
    events = table(spark, sf_dir, "events").where(F.col("event_type").isin(kinds))
    out = events.groupBy("user_id").pivot("event_type", kinds).count()
    return out.select("user_id", *[F.coalesce(F.col(k), F.lit(0)).alias(f"n_{k}") for k in kinds])


def event_unpivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = event_pivot(spark, sf_dir)
    return wide.unpivot("user_id", [c for c in wide.columns if c != "user_id"], "kind", "n")


def top_degree(graph: Hypergraph, k: int = 10) -> DataFrame:
    d = graph.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("degree"))
    return d.orderBy(F.desc("degree"), "vertex_id").limit(k)


def top_member_per_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(hyperedge_id, vertex_id): each order's part with the highest degree, ties to the smaller id; an aggregate, not a sort."""
    graph = basket(spark, sf_dir)
    degree = graph.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("d"))
    best = graph.members.join(degree, "vertex_id").groupBy("hyperedge_id").agg(F.min(F.struct((-F.col("d")).alias("d"), "vertex_id")).alias("b"))
    return best.select("hyperedge_id", F.col("b.vertex_id").alias("vertex_id"))


def part_degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("vertex_id"), "p_brand", "p_size")
    d = basket(spark, sf_dir).members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("degree"))
    return part.join(d, "vertex_id", "left").na.fill(0, ["degree"])


def degree_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return part_degrees(spark, sf_dir).rollup("p_brand", "p_size").agg(F.sum("degree").alias("degree"))


def degree_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return part_degrees(spark, sf_dir).cube("p_brand", "p_size").agg(F.sum("degree").alias("degree"))


def degree_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = part_degrees(spark, sf_dir)
    return rows.groupingSets([["p_brand"], ["p_size"], []], "p_brand", "p_size").agg(F.sum("degree").alias("degree"))


def large_and_small(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Parts of large orders, and parts that a single supplier ships."""
    shipped = supplied(spark, sf_dir).members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("n"))
    return parts_in_large_orders(spark, sf_dir), shipped.where("n <= 25").select("vertex_id")


def degree_quantiles(graph: Hypergraph) -> DataFrame:
    """(q, degree): exact quantiles of vertex degrees from their histogram."""
    d = graph.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("degree"))
    q = F.percentile("degree", F.array(F.lit(0.5), F.lit(0.9), F.lit(0.99)))
    return d.agg(q.alias("p")).select(F.posexplode("p").alias("q", "degree")).select(F.col("q").cast("long").alias("q"), "degree")


def event_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, previous, mean): per user the event before, and the mean value of the last three events, in order of time."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    events = table(spark, sf_dir, "events")
    return events.select("event_id", F.lag("event_id").over(order).alias("previous"), F.avg("value").over(order.rowsBetween(-2, 0)).alias("mean"))


def degree_prefix(graph: Hypergraph) -> DataFrame:
    """(vertex_id, running): memberships of all vertices up to and with each one, in order of id, without a window over all rows."""
    d = graph.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("degree"))
    return prefix_sum(d, ["vertex_id"], "degree", "before").select("vertex_id", (F.col("before") + F.col("degree")).alias("running"))


def neighbour_count_approx(graph: Hypergraph, rsd: float = 0.02) -> DataFrame:
    """(vertex_id, n): distinct other members of a vertex's hyperedges by a sketch: what is shuffled per vertex has a fixed size."""
    b = graph.members.withColumnRenamed("vertex_id", "other")
    near = graph.members.join(b, "hyperedge_id").where("vertex_id <> other")
    counts = near.groupBy("vertex_id").agg(F.approx_count_distinct("other", rsd).alias("n"))
    return graph.vertices.select("vertex_id").join(counts, "vertex_id", "left").na.fill(0, ["n"])


def sketch_within(graph: Hypergraph, share: float = 0.15) -> DataFrame:
    """(vertex_id, close): whether the sketched number of neighbours is within ``share`` of the counted one."""
    both = neighbour_count(graph).withColumnRenamed("n", "exact").join(neighbour_count_approx(graph), "vertex_id")
    return both.select("vertex_id", (F.abs(F.col("n") - F.col("exact")) <= share * F.col("exact")).alias("close"))


def hash_sample(rows: DataFrame, key: str, share: float, seed: int = 42) -> DataFrame:
    """The rows whose key's hash falls below ``share``: the same rows on every retry, and all rows of a key or none."""
    return rows.where(hash_number(F.lit(seed), F.col(key)) / F.lit(2.0**32) < share)


def stratified_sample(rows: DataFrame, key: str, stratum: str, shares: dict, seed: int = 42) -> DataFrame:
    """:func:`hash_sample` with a share of its own for each value of ``stratum``; values that are not named have none."""
    share = F.lit(0.0)
    for value, part in shares.items():
        share = F.when(F.col(stratum) == value, F.lit(part)).otherwise(share)
    return rows.where(hash_number(F.lit(seed), F.col(key)) / F.lit(2.0**32) < share)
