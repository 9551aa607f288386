"""Hypergraphs from ordinary tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.ids import dense_ids
from incidence_engine.model import Hypergraph
from incidence_engine.scratch import materialise


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def hash_number(*parts: Column) -> Column:
    """A reproducible non-negative 32-bit number of the parts, joined by colons: the head of their md5."""
    text = F.concat_ws(":", *[p.cast("string") for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def from_incidence(rows: DataFrame, vertices: DataFrame | None = None, weights: DataFrame | None = None) -> Hypergraph:
    """From (hyperedge_id, vertex_id, role); ids of the side tables default to those that occur. Weight defaults to 1."""
    rows = rows.where("hyperedge_id is not null and vertex_id is not null").distinct()
    vertices = rows.select("vertex_id").distinct() if vertices is None else vertices.select("vertex_id").distinct()
    hyperedges = rows.select("hyperedge_id").distinct()
    if weights is None:
        hyperedges = hyperedges.withColumn("weight", F.lit(1.0))
    else:
        hyperedges = hyperedges.join(weights.select("hyperedge_id", F.col("weight").cast("double")), "hyperedge_id", "left")
        hyperedges = hyperedges.withColumn("weight", F.coalesce("weight", F.lit(1.0)))
    return Hypergraph(rows, vertices, hyperedges, unit=weights is None)


def from_pairs(rows: DataFrame, group: str, member: str, vertices: DataFrame | None = None) -> Hypergraph:
    """Undirected, from (group, member) pairs of integer keys."""
    pairs = rows.select(F.col(group).cast("long").alias("hyperedge_id"), F.col(member).cast("long").alias("vertex_id"))
    return from_incidence(pairs.withColumn("role", F.lit("both")), vertices)


def from_directed(rows: DataFrame, group: str, member: str, feeds: Column) -> Hypergraph:
    """Directed: rows where ``feeds`` holds feed the hyperedge, the others are reached by it."""
    role = F.when(feeds, "in").otherwise("out").alias("role")
    return from_incidence(
        rows.select(F.col(group).cast("long").alias("hyperedge_id"), F.col(member).cast("long").alias("vertex_id"), role)
    )


def numbered(rows: DataFrame, group: str, member: str) -> DataFrame:
    """(hyperedge_id, vertex_id) with dense ids in key order in place of the native keys."""
    pairs = materialise(rows.select(F.col(group).alias("__g"), F.col(member).alias("__m")).dropna().distinct(), "pairs")
    e, v = dense_ids(pairs, "__g", "hyperedge_id"), dense_ids(pairs, "__m", "vertex_id")
    return pairs.join(e, "__g").join(v, "__m").select("hyperedge_id", "vertex_id")


def basket(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Orders and the parts in them."""
    return from_pairs(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey")


def supplied(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Suppliers and the parts they ship: few, large hyperedges."""
    return from_pairs(table(spark, sf_dir, "lineitem"), "l_suppkey", "l_partkey")


def bought(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Customers and the parts they bought."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return from_pairs(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")), "o_custkey", "l_partkey")


def order_suppliers(spark: SparkSession, sf_dir: str) -> Hypergraph:
    return from_pairs(table(spark, sf_dir, "lineitem"), "l_orderkey", "l_suppkey")


def segments(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Nation and market segment, and the customers in them: every component is one hyperedge."""
    rows = table(spark, sf_dir, "customer").withColumn("g", F.concat_ws(":", "c_nationkey", "c_mktsegment"))
    return from_pairs(rows.join(dense_ids(rows, "g"), "g"), "id", "c_custkey")


def event_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events")
    state = F.concat_ws(":", "event_type", F.coalesce(F.get_json_object("props", "$.k"), F.lit("-")))
    day = F.concat_ws("@", F.col("user_id").cast("string"), F.to_date("ts").cast("string"))
    return events.select("user_id", "ts", day.alias("day"), state.alias("state"))


def event_days(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """A user's day and the event states in it."""
    return from_incidence(numbered(event_state(spark, sf_dir), "day", "state").withColumn("role", F.lit("both")))


def state_users(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """An event state and the users in it."""
    rows = event_state(spark, sf_dir)
    return from_pairs(rows.join(dense_ids(rows, "state"), "state"), "id", "user_id")


def half_days(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Directed: a user's states before noon feed the day, those from noon on are reached by it."""
    rows = event_state(spark, sf_dir).withColumn("role", F.when(F.hour("ts") < 12, "in").otherwise("out"))
    e, v = dense_ids(rows, "day", "hyperedge_id"), dense_ids(rows, "state", "vertex_id")
    return from_incidence(rows.join(e, "day").join(v, "state").select("hyperedge_id", "vertex_id", "role"))


def token_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    token = F.explode(F.array_distinct(F.split(F.lower("text"), r"[\x20\x09-\x0D]+")))
    return docs.select("doc_id", token.alias("token")).where("token <> ''")


def tokens(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Words and the documents that hold them: skewed on both sides."""
    rows = token_pairs(spark, sf_dir)
    return from_pairs(rows.join(dense_ids(rows, "token"), "token"), "id", "doc_id")


def shared_line_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where("line <> ''")
    lines = lines.select("doc_id", F.md5("line").alias("line")).distinct()
    often = lines.groupBy("line").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("line")
    return lines.join(often, "line")


def shared_lines(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Lines of at least two documents and those documents: many components."""
    rows = materialise(shared_line_pairs(spark, sf_dir), "lines")
    return from_pairs(rows.join(dense_ids(rows, "line"), "line"), "id", "doc_id")


def link_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    links = F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))))
    return pages.select("page_id", links.alias("href"))


def links(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Link targets and the pages that name them."""
    rows = materialise(link_pairs(spark, sf_dir), "links")  # pages are read once
    return from_pairs(rows.join(dense_ids(rows, "href"), "href"), "id", "page_id")


def conversation_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations")
    token = F.explode(F.array_distinct(F.split(F.lower("text"), r"[\x20\x09-\x0D]+")))
    return turns.select("conv_id", token.alias("token")).where("token <> ''").distinct()


def conversations(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Conversations and the words in them."""
    rows = conversation_pairs(spark, sf_dir)
    return from_pairs(rows.join(dense_ids(rows, "token"), "token"), "conv_id", "id")


def labelled(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Embedding labels and the vectors that bear them."""
    return from_pairs(table(spark, sf_dir, "embeddings"), "label", "vec_id")


def rules(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Directed: the parts on an order's lowest line feed it, the others are reached by it."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber")
    first = lines.groupBy("l_orderkey").agg(F.min("l_linenumber").alias("__first"))
    return from_directed(lines.join(first, "l_orderkey"), "l_orderkey", "l_partkey", F.col("l_linenumber") == F.col("__first"))


def parity(spark: SparkSession, sf_dir: str) -> Hypergraph:
    """Directed: parts on odd lines feed the order, parts on even lines are reached by it."""
    lines = table(spark, sf_dir, "lineitem")
    return from_directed(lines, "l_orderkey", "l_partkey", F.col("l_linenumber") % 2 == 1)


def uniform(spark: SparkSession, vertices: int, hyperedges: int, cardinality: int, seed: int = 42) -> Hypergraph:
    """Random: each hyperedge draws ``cardinality`` members with replacement from an md5 hash; repeats collapse."""
    draws = spark.range(hyperedges).select(
        F.col("id").alias("hyperedge_id"), F.explode(F.sequence(F.lit(0), F.lit(cardinality - 1))).alias("k")
    )
    member = hash_number(F.lit(seed), F.col("hyperedge_id"), F.col("k")) % vertices
    rows = draws.select("hyperedge_id", member.alias("vertex_id"), F.lit("both").alias("role"))
    return from_incidence(rows, spark.range(vertices).withColumnRenamed("id", "vertex_id"))


def uniform_parts(spark: SparkSession, sf_dir: str, cardinality: int = 10, seed: int = 42) -> Hypergraph:
    """Random like :func:`uniform`, over the parts: each is a hyperedge that draws ``cardinality`` of them by their place in key order."""
    parts = materialise(table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("vertex_id")).dropna().distinct(), "parts")
    draws = parts.select(F.col("vertex_id").alias("hyperedge_id"), F.explode(F.sequence(F.lit(0), F.lit(cardinality - 1))).alias("k"))
    place = hash_number(F.lit(seed), F.col("hyperedge_id"), F.col("k")) % max(1, parts.count())
    rows = draws.select("hyperedge_id", place.alias("place")).join(dense_ids(parts, "vertex_id", "place"), "place")
    return from_incidence(rows.select("hyperedge_id", "vertex_id", F.lit("both").alias("role")), parts)


def weight_range(graph: Hypergraph) -> int:
    """Largest random weight: the logarithm to base 2 of the larger side, rounded up."""
    return max(1, (max(graph.vertices.count(), graph.hyperedges.count(), 2) - 1).bit_length())


def with_random_weights(graph: Hypergraph, largest: int | None = None) -> Hypergraph:
    """Integer weights 1 to ``largest`` from the md5 of the hyperedge's id."""
    largest = largest or weight_range(graph)
    weights = graph.hyperedges.select("hyperedge_id", (1 + hash_number(F.col("hyperedge_id")) % largest).alias("weight"))
    return from_incidence(graph.incidence, graph.vertices, weights)
