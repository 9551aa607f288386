"""How one half-step reads the incidence table.

* sparse: only memberships of the frontier go on. A frontier of at most ``listed`` rows becomes a list in the scan's filter, so that only the buckets and
  row groups that hold its ids are read; it is broadcast up to ``broadcast_rows`` rows (counted first), and joined by shuffle beyond.
* dense: memberships of targets that still accept are kept first, then joined with the frontier.
* dense_push: every membership is read and tested for a flag on its source.
* hybrid: dense when the frontier's rows plus its degrees (from the stored degree table) exceed ``threshold`` of all memberships, else sparse.

``salts`` above 1 balances by memberships where a hub on the source side would meet its frontier row in one task: memberships are dealt over so
many salts and the frontier row is sent to each; partial sums meet in the aggregation.

The result is the same in every mode; only work differs. ``trace`` collects one record per half-step.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MODES = ("hybrid", "sparse", "dense", "dense_push")


@dataclass(frozen=True)
class Traversal:
    mode: str = "hybrid"
    threshold: float = 1 / 20
    broadcast_rows: int = 1_000_000
    listed: int = 200
    full_sweep: bool = False
    salts: int = 1
    trace: list | None = field(default=None, compare=False)

    def __post_init__(self):
        if self.mode not in MODES:
            raise ValueError(f"mode must be one of {MODES}")

    def choose(self, rows: int, degree: int, memberships: int) -> str:
        if self.full_sweep:
            return "dense_push"
        if self.mode != "hybrid":
            return self.mode
        return "dense" if rows + degree > self.threshold * memberships else "sparse"


DEFAULT = Traversal()


def _facts(edges: DataFrame, source: str) -> tuple[int, int]:
    """Memberships and the largest degree of a source, counted once for a table."""
    known = getattr(edges, "facts", None)
    if known is None:
        degrees = edges.groupBy(source).agg(F.count(F.lit(1)).alias("d"))
        row = degrees.agg(F.sum("d").alias("n"), F.max("d").alias("m")).first()
        known = edges.facts = (row["n"] or 0, row["m"] or 0)
    return known


def frontier_degree(edges: DataFrame, source: str, frontier: DataFrame, broadcast: bool) -> int:
    """Memberships of the frontier, from the stored degrees if the table has them."""
    ids = frontier.select(source)
    degrees = getattr(edges, "degrees", None)
    if degrees is None:
        return edges.join(F.broadcast(ids) if broadcast else ids, source, "left_semi").count()
    return degrees.join(F.broadcast(ids) if broadcast else ids, source).agg(F.sum("degree").alias("n")).first()["n"] or 0


def expand(
    edges: DataFrame,
    source: str,
    target: str,
    frontier: DataFrame,
    combine: dict[str, Column],
    visited: DataFrame | None = None,
    traversal: Traversal = DEFAULT,
    memberships: int | None = None,
    rows: int | None = None,
    also: tuple[str, ...] = (),
) -> DataFrame:
    """(also..., target, combined...) for the targets that memberships of ``frontier`` reach.

    ``frontier``: (source, message columns); ``combine``: name to commutative aggregate over message columns and
    ``weight``; ``visited``: targets that accept nothing; ``rows``: the frontier's size, if known. ``also``: columns of the frontier and of
    ``visited`` that tell several searches apart. Aggregation is partial in each task before the shuffle, so a
    target with any number of memberships costs one row per task.
    """
    began = time.perf_counter()
    degree = 0
    mode = "dense_push" if traversal.full_sweep else traversal.mode
    if rows is None and (mode in ("hybrid", "sparse") or traversal.trace is not None):
        rows = frontier.count()
    if mode == "hybrid" or traversal.trace is not None:
        memberships, largest = _facts(edges, source) if memberships is None else (memberships, None)
        bar = traversal.threshold * memberships
        sure = rows > bar or (largest is not None and rows * (1 + largest) <= bar)
        if traversal.trace is not None or not sure:
            degree = frontier_degree(edges, source, frontier, rows <= traversal.broadcast_rows)
        mode = traversal.choose(rows, degree, memberships)
    touched, on = degree, [source]
    place = [*also, target]
    if traversal.salts > 1 and not (mode == "sparse" and rows <= traversal.broadcast_rows):
        on = [source, "__salt"]
        edges = edges.withColumn("__salt", F.pmod(F.xxhash64(target), F.lit(traversal.salts)).cast("int"))
        frontier = frontier.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(traversal.salts - 1))))
    if mode == "sparse":
        if rows <= traversal.listed:
            # at most ``listed`` ids: a filter that prunes buckets and row groups of the scan
            ids = sorted({r[0] for r in frontier.select(source).limit(traversal.listed).collect()})
            edges = edges.where(F.col(source).isin(ids)) if ids else edges.limit(0)
        side = F.broadcast(frontier) if rows <= traversal.broadcast_rows else frontier
        met = edges.join(side, on)
    elif mode == "dense":
        open_ = edges if visited is None or also else edges.join(visited.select(target), target, "left_anti")
        met = open_.join(frontier, on)
        touched = memberships
    else:
        flagged = edges.join(frontier.withColumn("__on", F.lit(True)), on, "left")
        met = flagged.where("__on")
        touched = memberships
    if visited is not None and (also or mode != "dense"):
        met = met.join(visited.select(*place), place, "left_anti")
    out = met.groupBy(*place).agg(*[column.alias(name) for name, column in combine.items()])
    if traversal.trace is not None:
        traversal.trace.append(
            {"side": target, "mode": mode, "frontier": rows, "frontier_degree": degree, "touched": touched or 0,
             "seconds": time.perf_counter() - began}
        )
    return out


def trace_frame(spark, traversal: Traversal, run: str = "run") -> DataFrame:
    """The records of a traversal's trace as a table."""
    rows = [
        (run, i, r["side"], r["mode"], r["frontier"], r["frontier_degree"], r["touched"], r["seconds"])
        for i, r in enumerate(traversal.trace or [])
    ]
    return spark.createDataFrame(
        rows, "run string, step int, side string, mode string, frontier long, frontier_degree long, touched long, seconds double"
    )
