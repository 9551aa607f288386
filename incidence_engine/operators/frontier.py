"""Subsets of either side and the operators on them.

A function with side effects on shared arrays becomes three expressions: a message per membership, a commutative
combiner per target, and a rule for which targets accept. All are Columns, so they stay in generated code.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from incidence_engine.model import Hypergraph
from incidence_engine.operators.traversal import DEFAULT, Traversal, expand


@dataclass(frozen=True)
class Subset:
    """A set of ids of one side with state columns. ``form``: ``ids`` holds members only, ``flags`` all elements with ``member``."""

    rows: DataFrame
    key: str
    form: str = "ids"

    def ids(self) -> DataFrame:
        return self.rows.where("member").drop("member") if self.form == "flags" else self.rows

    def as_ids(self) -> "Subset":
        return replace(self, rows=self.ids(), form="ids")

    def as_flags(self, everything: DataFrame) -> "Subset":
        """The same subset as a flag on each row of ``everything``."""
        marked = self.ids().select(self.key).withColumn("__on", F.lit(True))
        rows = everything.select(self.key).join(marked, self.key, "left")
        return replace(self, rows=rows.select(self.key, F.coalesce("__on", F.lit(False)).alias("member")), form="flags")

    def union(self, other: "Subset") -> "Subset":
        return replace(self, rows=self.ids().select(self.key).union(other.ids().select(self.key)).distinct(), form="ids")

    def intersect(self, other: "Subset") -> "Subset":
        return replace(self, rows=self.ids().join(other.ids().select(self.key), self.key, "left_semi"), form="ids")

    def minus(self, other: "Subset") -> "Subset":
        return replace(self, rows=self.ids().join(other.ids().select(self.key), self.key, "left_anti"), form="ids")

    def size(self) -> int:
        return self.ids().count()


def vertex_subset(rows: DataFrame, form: str = "ids") -> Subset:
    return Subset(rows, "vertex_id", form)


def hyperedge_subset(rows: DataFrame, form: str = "ids") -> Subset:
    return Subset(rows, "hyperedge_id", form)


def each(subset: Subset, update: dict[str, Column] | None = None, keep: Column | None = None) -> Subset:
    """Apply ``update`` to every member and keep those for which ``keep`` holds: narrow, no shuffle."""
    rows = subset.ids()
    rows = rows.withColumns(update) if update else rows
    return Subset(rows.where(keep) if keep is not None else rows, subset.key)


each_vertex = each
each_hyperedge = each


def _finish(rows: DataFrame, key: str, keep: Column | None, emit: str) -> Subset | DataFrame:
    """``emit``: unique (group-by output needs no further pass), dedup (drop repeats all the same), none (no subset is built: the
    combined values of all targets are handed back as they are, to become their state)."""
    if emit == "none":
        return rows
    rows = rows.where(keep) if keep is not None else rows
    return Subset(rows.dropDuplicates([key]) if emit == "dedup" else rows, key)


def push_to_hyperedges(
    graph: Hypergraph, subset: Subset, combine: dict[str, Column], visited: DataFrame | None = None,
    keep: Column | None = None, emit: str = "unique", traversal: Traversal = DEFAULT,
) -> Subset | DataFrame:
    """From vertices to the hyperedges they feed. Messages may use the subset's columns and ``weight``."""
    rows = expand(graph.feeds, "vertex_id", "hyperedge_id", subset.ids(), combine, visited, traversal)
    return _finish(rows, "hyperedge_id", keep, emit)


def push_to_vertices(
    graph: Hypergraph, subset: Subset, combine: dict[str, Column], visited: DataFrame | None = None,
    keep: Column | None = None, emit: str = "unique", traversal: Traversal = DEFAULT,
) -> Subset | DataFrame:
    """From hyperedges to the vertices they reach."""
    rows = expand(graph.reaches, "hyperedge_id", "vertex_id", subset.ids(), combine, visited, traversal)
    return _finish(rows, "vertex_id", keep, emit)


def prune_members(graph: Hypergraph, subset: Subset, drop: DataFrame) -> Hypergraph:
    """A hypergraph in which the hyperedges of ``subset`` have lost the members in ``drop`` (vertex_id)."""
    gone = graph.incidence.join(subset.ids().select("hyperedge_id"), "hyperedge_id", "left_semi")
    gone = gone.join(drop.select("vertex_id"), "vertex_id", "left_semi").select("hyperedge_id", "vertex_id")
    return Hypergraph(
        graph.incidence.join(gone, ["hyperedge_id", "vertex_id"], "left_anti"), graph.vertices, graph.hyperedges, graph.flipped
    )


def count_into_vertices(graph: Hypergraph, subset: Subset, value: Column | None = None, traversal: Traversal = DEFAULT) -> DataFrame:
    """(vertex_id, value) for vertices that hyperedges of ``subset`` reach; ``value`` is made of ``n``, their number.

    Rows whose value is null are dropped.
    """
    rows = expand(graph.reaches, "hyperedge_id", "vertex_id", subset.ids().select("hyperedge_id"), {"n": F.count(F.lit(1))}, None, traversal)
    rows = rows.select("vertex_id", (F.col("n") if value is None else value).alias("value"))
    return rows.where("value is not null")
