"""Level-by-level searches: levels, hypertrees, hyperpaths and path counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.model import Hypergraph
from incidence_engine.operators.traversal import DEFAULT, Traversal, expand
from incidence_engine.scratch import discard, materialise

COMPACT_EVERY = 8


class Levels:
    """Tables of successive rounds with the same columns, read as one; folded together now and then."""

    def __init__(self, first: DataFrame):
        self.parts = [materialise(first, "level")]
        self.rows = self.parts[0].count()

    @property
    def last(self) -> DataFrame:
        return self.parts[-1]

    def all(self) -> DataFrame:
        out = self.parts[0]
        for part in self.parts[1:]:
            out = out.unionByName(part)
        return out

    def add(self, rows: DataFrame) -> bool:
        """Write the rows of a round; False if there are none."""
        part = materialise(rows, "level")
        n = part.count()
        if not n:
            discard(part)
            return False
        self.rows = n
        if len(self.parts) > COMPACT_EVERY:
            folded = materialise(self.all(), "levels")
            for old in self.parts:
                discard(old)
            self.parts = [folded]
        self.parts.append(part)
        return True


def out_of_rounds(what: str, rounds: int) -> RuntimeError:
    """What a search raises that is not finished after its last round."""
    return RuntimeError(f"{what} is not finished after {rounds} rounds")


def _source(graph: Hypergraph, source: int) -> DataFrame:
    return graph.vertices.where(F.col("vertex_id") == source).select("vertex_id").distinct()


def hypertree(graph: Hypergraph, source: int, traversal: Traversal = DEFAULT, max_rounds: int = 10_000) -> DataFrame:
    """(kind, id, level, predecessor): all elements that ``source`` reaches, kind ``v`` or ``e``.

    level: hops from the source for a vertex, and one more than its first member's for a hyperedge. predecessor: the smallest
    id on the level before, of the other side; null for the source. An unknown source reaches nothing.
    """
    null = F.lit(None).cast("long")
    v = Levels(_source(graph, source).select("vertex_id", F.lit(0).cast("long").alias("level"), null.alias("predecessor")))
    e: Levels | None = None
    for level in range(1, max_rounds + 1):
        front = v.last.select("vertex_id")
        seen = e.all() if e else None
        found = expand(graph.feeds, "vertex_id", "hyperedge_id", front, {"predecessor": F.min("vertex_id")}, seen, traversal, rows=v.rows)
        found = found.select("hyperedge_id", F.lit(level).cast("long").alias("level"), "predecessor")
        if e is None:
            e = Levels(found)
            if not e.rows:
                break
        elif not e.add(found):
            break
        front = e.last.select("hyperedge_id")
        found = expand(
            graph.reaches, "hyperedge_id", "vertex_id", front, {"predecessor": F.min("hyperedge_id")}, v.all(), traversal, rows=e.rows
        )
        if not v.add(found.select("vertex_id", F.lit(level).cast("long").alias("level"), "predecessor")):
            break
    else:
        raise out_of_rounds("the hypertree", max_rounds)
    out = v.all().select(F.lit("v").alias("kind"), F.col("vertex_id").alias("id"), "level", "predecessor")
    if e is None:
        return out
    return out.union(e.all().select(F.lit("e"), "hyperedge_id", "level", "predecessor"))


def hyper_levels(graph: Hypergraph, source: int, traversal: Traversal = DEFAULT) -> DataFrame:
    """(kind, id, level) of all elements that ``source`` reaches."""
    return hypertree(graph, source, traversal).select("kind", "id", "level")


def hyperpath_tree(graph: Hypergraph, source: int, traversal: Traversal = DEFAULT, max_rounds: int = 10_000) -> DataFrame:
    """(kind, id, level, predecessor) where a hyperedge is reached only after all its incoming vertices were.

    Its level is one more than that of its last incoming vertex, its predecessor the smallest such vertex. A hyperedge without
    incoming vertices never fires.
    """
    null = F.lit(None).cast("long")
    v = Levels(_source(graph, source).select("vertex_id", F.lit(0).cast("long").alias("level"), null.alias("predecessor")))
    e: Levels | None = None
    waiting = materialise(
        graph.feeds.groupBy("hyperedge_id").agg(F.count(F.lit(1)).alias("missing")), "waiting"
    )
    for level in range(1, max_rounds + 1):
        met = expand(
            graph.feeds, "vertex_id", "hyperedge_id", v.last.select("vertex_id"),
            {"n": F.count(F.lit(1)), "predecessor": F.min("vertex_id")}, None, traversal, rows=v.rows,
        )
        counted = materialise(
            waiting.join(met, "hyperedge_id", "left").select(
                "hyperedge_id", (F.col("missing") - F.coalesce("n", F.lit(0))).alias("missing"), "predecessor"
            ),
            "waiting",
        )
        discard(waiting)
        found = counted.where("missing = 0").select("hyperedge_id", F.lit(level).cast("long").alias("level"), "predecessor")
        waiting = counted.where("missing > 0").select("hyperedge_id", "missing")
        if e is None:
            e = Levels(found)
            if not e.rows:
                break
        elif not e.add(found):
            break
        front = e.last.select("hyperedge_id")
        found = expand(
            graph.reaches, "hyperedge_id", "vertex_id", front, {"predecessor": F.min("hyperedge_id")}, v.all(), traversal, rows=e.rows
        )
        if not v.add(found.select("vertex_id", F.lit(level).cast("long").alias("level"), "predecessor")):
            break
    else:
        raise out_of_rounds("the hyperpath tree", max_rounds)
    out = v.all().select(F.lit("v").alias("kind"), F.col("vertex_id").alias("id"), "level", "predecessor")
    if e is None:
        return out
    return out.union(e.all().select(F.lit("e"), "hyperedge_id", "level", "predecessor"))


def count_paths(graph: Hypergraph, sources: DataFrame, traversal: Traversal = DEFAULT, max_rounds: int = 10_000) -> tuple:
    """Forward phase from many sources at once: (vertex rows, hyperedge rows) with source, level and paths.

    ``sources``: (source long). Each hyperedge gathers the paths of its members on the level before once and hands the sum on once.
    Path counts are doubles, exact below 2**53.
    """
    key_v, key_e = ["source", "vertex_id"], ["source", "hyperedge_id"]
    first = sources.select("source", F.col("source").alias("vertex_id")).join(graph.vertices.select("vertex_id"), "vertex_id", "left_semi")
    v = Levels(first.select(*key_v, F.lit(0).cast("long").alias("level"), F.lit(1.0).alias("paths")))
    e: Levels | None = None
    for level in range(1, max_rounds + 1):
        stamp = F.lit(level).cast("long").alias("level")
        front = v.last.select("source", "vertex_id", "paths")
        sums, seen = {"paths": F.sum("paths")}, e.all() if e else None
        found = expand(graph.feeds, "vertex_id", "hyperedge_id", front, sums, seen, traversal, rows=v.rows, also=("source",))
        found = found.select(*key_e, stamp, "paths")
        if e is None:
            e = Levels(found)
            if not e.rows:
                break
        elif not e.add(found):
            break
        front = e.last.select("source", "hyperedge_id", "paths")
        found = expand(graph.reaches, "hyperedge_id", "vertex_id", front, sums, v.all(), traversal, rows=e.rows, also=("source",))
        if not v.add(found.select(*key_v, stamp, "paths")):
            break
    else:
        raise out_of_rounds("counting paths", max_rounds)
    return v.all(), e.all()


def shortest_path_counts(graph: Hypergraph, source: int, traversal: Traversal = DEFAULT) -> DataFrame:
    """(vertex_id, level, num_paths) of the vertices that ``source`` reaches."""
    one = graph.vertices.sparkSession.createDataFrame([(source,)], "source long")
    vertices, _ = count_paths(graph, one, traversal)
    return vertices.select("vertex_id", "level", F.col("paths").alias("num_paths"))
