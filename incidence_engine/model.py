"""Hypergraphs as incidence tables."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.scratch import bucketed, materialise


@dataclass(frozen=True)
class Hypergraph:
    """A hypergraph over two separate id spaces.

    incidence: (hyperedge_id long, vertex_id long, role string). Role ``in``: the vertex feeds the hyperedge; ``out``: the hyperedge
    reaches the vertex; ``both``: an undirected membership, which is both. ``vertices`` holds all vertex ids, isolated ones too;
    ``hyperedges`` all hyperedge ids with a weight. ``flipped`` swaps the meaning of the roles without touching data. ``unit``: all weights
    are 1, so memberships get theirs without a join.
    """

    incidence: DataFrame
    vertices: DataFrame
    hyperedges: DataFrame
    flipped: bool = False
    unit: bool = False

    def _weighted(self, rows: DataFrame) -> DataFrame:
        return rows.withColumn("weight", F.lit(1.0)) if self.unit else rows.join(self.hyperedges, "hyperedge_id")

    def _side(self, role: str) -> DataFrame:
        rows = self.incidence.where(F.col("role").isin("both", role)).select("hyperedge_id", "vertex_id")
        return rows.distinct() if self.directed else rows

    @cached_property
    def directed(self) -> bool:
        return self.incidence.where("role <> 'both'").limit(1).count() > 0

    @cached_property
    def feeds(self) -> DataFrame:
        """(vertex_id, hyperedge_id, weight) of memberships that go from vertex to hyperedge."""
        rows = self._weighted(self._side("out" if self.flipped else "in"))
        return rows.select("vertex_id", "hyperedge_id", "weight")

    @cached_property
    def reaches(self) -> DataFrame:
        """(hyperedge_id, vertex_id, weight) of memberships that go from hyperedge to vertex."""
        rows = self._weighted(self._side("in" if self.flipped else "out"))
        return rows.select("hyperedge_id", "vertex_id", "weight")

    def stored(self) -> "Hypergraph":
        """The same hypergraph with both directions written out as tables bucketed and sorted by their source side, and the degrees beside them.

        A join on the source side then needs no exchange of memberships, a step from few sources reads their buckets and row groups only, and no
        method counts degrees again.
        """
        rows = materialise(self.incidence, "incidence")
        out = replace(self, incidence=rows, vertices=materialise(self.vertices, "vertices"), hyperedges=materialise(self.hyperedges, "hyperedges"))
        for name, source in (("feeds", "vertex_id"), ("reaches", "hyperedge_id")):
            edges = bucketed(getattr(out, name), source, name)
            edges.degrees = materialise(edges.groupBy(source).agg(F.count(F.lit(1)).alias("degree")), "degrees")
            row = edges.degrees.agg(F.sum("degree").alias("n"), F.max("degree").alias("m")).first()
            edges.facts = (row["n"] or 0, row["m"] or 0)
            out.__dict__[name] = edges
        return out

    def transposed(self) -> "Hypergraph":
        """Incoming and outgoing swapped for all elements; no data moves."""
        out = replace(self, flipped=not self.flipped)
        for a, b in (("feeds", "reaches"), ("reaches", "feeds")):
            if a in self.__dict__:
                names = ("vertex_id", "hyperedge_id") if b == "feeds" else ("hyperedge_id", "vertex_id")
                out.__dict__[b] = self.__dict__[a].select(*names, "weight")
        return out

    def undirected(self) -> "Hypergraph":
        """The same memberships without roles; the hypergraph itself if it has none."""
        if not self.directed:
            return self
        return replace(self, incidence=self.members.withColumn("role", F.lit("both")), flipped=False)

    @property
    def members(self) -> DataFrame:
        """(hyperedge_id, vertex_id), each membership once whatever its role."""
        rows = self.incidence.select("hyperedge_id", "vertex_id")
        return rows.distinct() if self.directed else rows

    def vertex_degrees(self) -> DataFrame:
        """(vertex_id, deg_feeds, deg_fed) of all vertices."""
        a = self.feeds.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("deg_feeds"))
        b = self.reaches.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("deg_fed"))
        both = self.vertices.select("vertex_id").join(a, "vertex_id", "left").join(b, "vertex_id", "left")
        return both.na.fill(0, ["deg_feeds", "deg_fed"])

    def hyperedge_degrees(self) -> DataFrame:
        """(hyperedge_id, deg_in, deg_out) of all hyperedges."""
        a = self.feeds.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("deg_in"))
        b = self.reaches.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("deg_out"))
        both = self.hyperedges.select("hyperedge_id").join(a, "hyperedge_id", "left").join(b, "hyperedge_id", "left")
        return both.na.fill(0, ["deg_in", "deg_out"])

    def size(self) -> int:
        """Vertices plus, over all hyperedges, incoming and outgoing members."""
        return self.vertices.count() + self.feeds.count() + self.reaches.count()

    def validate(self) -> None:
        """Raise if ids are null, memberships repeat, roles are unknown or an id lacks its side table."""
        i = self.incidence
        problems = {
            "null ids": i.where("hyperedge_id is null or vertex_id is null or role is null"),
            "unknown roles": i.where("role not in ('both', 'in', 'out')"),
            "repeated memberships": i.groupBy("hyperedge_id", "vertex_id", "role").count().where("count > 1"),
            "vertices without a row": i.join(self.vertices, "vertex_id", "left_anti"),
            "hyperedges without a row": i.join(self.hyperedges, "hyperedge_id", "left_anti"),
            "repeated vertices": self.vertices.groupBy("vertex_id").count().where("count > 1"),
            "repeated hyperedges": self.hyperedges.groupBy("hyperedge_id").count().where("count > 1"),
        }
        found = [name for name, rows in problems.items() if rows.limit(1).count()]
        if found:
            raise ValueError("not a hypergraph: " + ", ".join(found))
