"""Betweenness from one, some or all sources in work linear in the hypergraph per source.

Level convention: a vertex's level is its hops from the source, a hyperedge's is one more than its first member's. A vertex of
level l hands its dependency back to hyperedges of level l, and a hyperedge of level l to its incoming vertices of level l - 1, so no
list of frontiers is needed and a last level of hyperedges that found no vertex does no harm.

All sources at once would make a row for every two vertices and level. They run on classes of twins instead. A task makes a component smaller as far as
betweenness allows (:mod:`shrinking`), and the sources that are left are dealt over tasks that hold the rest as arrays; only sums leave a task. A component too
large for that goes through the tables, which has no such bound.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.algorithms.components import components
from incidence_engine.algorithms.search import count_paths
from incidence_engine.algorithms.twins import as_hypergraph, merge_twins
from incidence_engine.model import Hypergraph
from incidence_engine.operators.traversal import DEFAULT, Traversal
from incidence_engine.scratch import materialise
from incidence_engine.shipping import ship_package
from incidence_engine.sources.build import hash_number

SOURCE_V, SOURCE_E = ["source", "vertex_id"], ["source", "hyperedge_id"]
IN_TASK = 4_000_000  # memberships of a component that a task may hold
TASK_WORK = 20_000_000  # sources times memberships of a task
FEWEST = 256  # sources of a task, where a component is dealt over several
PACK = 20_000  # memberships of small components that share a task


def dependencies(graph: Hypergraph, sources: DataFrame, multiplicity: DataFrame | None = None, traversal: Traversal = DEFAULT) -> DataFrame:
    """(source, vertex_id, level, num_paths, dependency, contribution) for every source in ``sources``.

    dependency counts the vertex itself as a target; contribution does not, and is 0 for the source. ``multiplicity``
    (vertex_id, m): how many vertices of the original hypergraph each vertex stands for (default 1).
    """
    vertices, hyperedges = count_paths(graph, sources, traversal)
    own = F.lit(1.0)
    if multiplicity is not None:
        vertices = vertices.join(multiplicity.select("vertex_id", F.col("m").cast("double").alias("own")), "vertex_id", "left")
        own = F.coalesce("own", F.lit(1.0))
    vertices = materialise(vertices.withColumn("own", own) if multiplicity is None else vertices.withColumn("own", own), "paths")
    if hyperedges is not None:
        hyperedges = materialise(hyperedges, "paths")
    deepest = vertices.agg(F.max("level").alias("d")).first()["d"] or 0
    # (source, vertex_id, paths, dependency) of the level at hand
    current = materialise(
        vertices.where(F.col("level") == deepest).select(*SOURCE_V, "paths", "own", "level", F.col("own").alias("dependency")), "dep"
    )
    parts = [current]
    for level in range(deepest, 0, -1):
        here = hyperedges.where(F.col("level") == level).select(*SOURCE_E)
        given = graph.reaches.join(current.select(*SOURCE_V, (F.col("dependency") / F.col("paths")).alias("g")), "vertex_id")
        gathered = given.join(here, SOURCE_E, "left_semi").groupBy(*SOURCE_E).agg(F.sum("g").alias("g"))
        above = vertices.where(F.col("level") == level - 1)
        back = graph.feeds.join(gathered, "hyperedge_id").join(above.select(*SOURCE_V), SOURCE_V, "left_semi")
        back = back.groupBy(*SOURCE_V).agg(F.sum("g").alias("g"))
        dependency = F.col("own") + F.col("paths") * F.coalesce("g", F.lit(0.0))
        current = materialise(
            above.join(back, SOURCE_V, "left").select(*SOURCE_V, "paths", "own", "level", dependency.alias("dependency")), "dep"
        )
        parts.append(current)
    out = parts[0]
    for part in parts[1:]:
        out = out.union(part)
    contribution = F.when(F.col("source") == F.col("vertex_id"), 0.0).otherwise(F.col("dependency") - F.col("own"))
    return out.select(*SOURCE_V, "level", F.col("paths").alias("num_paths"), "dependency", contribution.alias("contribution"))


def betweenness_from(graph: Hypergraph, source: int, traversal: Traversal = DEFAULT) -> DataFrame:
    """(vertex_id, level, num_paths, dependency, contribution) for the vertices that ``source`` reaches."""
    one = graph.vertices.sparkSession.createDataFrame([(source,)], "source long")
    return dependencies(graph, one, None, traversal).drop("source")


def _scores(graph: Hypergraph, found: DataFrame, factor) -> DataFrame:
    sums = found.groupBy("vertex_id").agg(F.sum("contribution").alias("score"))
    out = graph.vertices.select("vertex_id").join(sums, "vertex_id", "left")
    return out.select("vertex_id", (F.coalesce("score", F.lit(0.0)) * factor).alias("score"))


def _sums(values, own, other, need, active, rows: int):
    """(numbers, sums): for each number in ``own`` that is needed, the sum of ``values`` of its active others. ``own`` is sorted; ``rows`` are added at a time."""
    import numpy as np

    keep = need[own] & active[other]
    own, other = own[keep], other[keep]
    first = np.flatnonzero(np.diff(own, prepend=-1))
    out = np.empty((len(first), values.shape[1]))
    cuts = np.append(np.unique(np.searchsorted(first, np.arange(0, len(own), rows))), len(first))
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        if lo < hi:
            end = first[hi] if hi < len(first) else len(own)
            out[lo:hi] = np.add.reduceat(values[other[first[lo] : end]], first[lo:hi] - first[lo], axis=0)
    return own[first], out


def class_scores(edge, vertex, feeds, reached, c, m, w_e, w_v, sources, cells: int = 4_000_000):
    """Sum over ``sources``, each as often as its weight says, of what one vertex of each class contributes.

    Memberships as arrays: numbers of hyperedge and vertex, both from 0, and their directions. By hyperedge and by vertex number: ``c`` and ``m``, the sizes of
    their classes, ``w_e`` and ``w_v``, the targets there. Sources are vertex numbers, or the number of vertices plus a hyperedge's. The other vertices of a
    source's class are targets as well; they lie on no shortest path from it.
    """
    import numpy as np

    n_e, n_v = len(c), len(m)

    def runs(keep, own, other):
        order = np.flatnonzero(keep)
        order = order[np.argsort(own[order], kind="stable")]
        return own[order], other[order]

    fed, feeding = runs(feeds, edge, vertex), runs(feeds, vertex, edge)  # by hyperedge, by vertex
    reach, reached_by = runs(reached, edge, vertex), runs(reached, vertex, edge)
    c, w_e = c.astype(float)[:, None], w_e.astype(float)[:, None]
    weight = np.concatenate([w_v, w_e[:, 0]])
    score = np.zeros(n_v)
    width = int(max(1, min(64, cells // (n_e + n_v))))
    rows = max(64, 131_072 // width)  # what is added at a time stays in a core's cache
    for s in range(0, len(sources), width):
        own = sources[s : s + width]
        column = np.arange(len(own))
        from_v, from_e = own < n_v, own >= n_v
        times, targets = np.repeat(m.astype(float)[:, None], len(own), axis=1), np.repeat(w_v.astype(float)[:, None], len(own), axis=1)
        times[own[from_v], column[from_v]] -= 1
        targets[own[from_v], column[from_v]] -= 1
        at_e, at_v = np.zeros((n_e, len(own)), np.int32), np.zeros((n_v, len(own)), np.int32)
        paths_e, paths_v = np.ones(at_e.shape), np.ones(at_v.shape)
        sent_e, sent_v = np.zeros(at_e.shape), np.zeros(at_v.shape)
        active_e, active_v = np.zeros(n_e, bool), np.zeros(n_v, bool)
        sent_v[own[from_v], column[from_v]] = 1
        active_v[own[from_v]] = True
        start = own[from_e] - n_v, column[from_e]
        at_e[start] = 1
        level, found_e, found_v = 0, [], []  # numbers that have a source at each level
        while True:
            level += 1
            at, found = _sums(sent_v, *fed, (at_e == 0).any(axis=1), active_v, rows)
            new = (found > 0) & (at_e[at] == 0)
            at_e[at] += np.where(new, level, 0).astype(np.int32)
            paths_e[at] = np.where(new, found, paths_e[at])
            sent_e[:], active_e[:] = 0, False
            sent_e[at] = np.where(new, c[at] * found, 0)
            active_e[at[new.any(axis=1)]] = True
            if level == 1:
                sent_e[start], active_e[start[0]] = 1, True
            if not active_e.any():
                break
            found_e.append(active_e.copy())
            at, found = _sums(sent_e, *reached_by, (at_v == 0).any(axis=1), active_e, rows)
            new = (found > 0) & (at_v[at] == 0)
            at_v[at] += np.where(new, level, 0).astype(np.int32)
            paths_v[at] = np.where(new, found, paths_v[at])
            sent_v[:], active_v[:] = 0, False
            sent_v[at] = np.where(new, times[at] * found, 0)
            active_v[at[new.any(axis=1)]] = True
            found_v.append(active_v.copy())
            if not active_v.any():
                break
        dependency = np.zeros(at_v.shape)  # without the vertex itself
        given, gathered = np.zeros(at_v.shape), np.zeros(at_e.shape)
        for here in range(len(found_e), 0, -1):
            v, e = np.flatnonzero(found_v[here - 1]), np.flatnonzero(found_e[here - 1])
            given[v] = np.where(at_v[v] == here, (targets[v] + times[v] * dependency[v]) / paths_v[v], 0)
            if here == 1:
                break
            gathered[e] = w_e[e] / paths_e[e]
            at, back = _sums(given, *reach, found_e[here - 1], found_v[here - 1], rows)
            gathered[at] += c[at] * back
            gathered[e] *= at_e[e] == here
            at, back = _sums(gathered, *feeding, found_v[here - 2], found_e[here - 1], rows)
            dependency[at] += np.where(at_v[at] == here - 1, paths_v[at] * back, 0)
        score += dependency @ weight[own]
    return score


def _sources(edge, vertex, w_e, n_v: int):
    """Numbers of the elements that paths begin at, for :func:`class_scores`; neighbours stand together, so that a batch has few active elements in a step."""
    import numpy as np

    largest = np.zeros(n_v, np.int64)
    size = np.bincount(edge, minlength=len(w_e))
    order = np.argsort(size[edge], kind="stable")
    largest[vertex[order]] = edge[order]
    from_e = np.flatnonzero(w_e > 0)
    order = np.argsort(np.concatenate([largest, from_e]), kind="stable")
    return np.concatenate([np.arange(n_v), n_v + from_e])[order]


def _numbered(frame):
    """(hyperedge ids, their numbers in each row, vertex ids, their numbers)."""
    import numpy as np

    return *np.unique(frame["hyperedge_id"], return_inverse=True), *np.unique(frame["vertex_id"], return_inverse=True)


def _by_number(numbers, values, n: int):
    import numpy as np

    out = np.zeros(n)
    out[numbers] = values
    return out


SHRUNK = "component long, hyperedge_id long, vertex_id long, feeds boolean, reached boolean, c double, m double, w_e double, w_v double, shares int, at long, score double"


def shrunk_components(frame, directed: bool, work: int, fewest: int):
    """Some whole components made smaller. Columns: component, hyperedge_id, vertex_id, feeds, reached, c, m.

    Rows with ``shares``: memberships that are left of components whose sources are dealt. Rows without: each vertex, its ``score`` so far and ``at``, the vertex
    among those memberships whose score is to be added. Components of little work are done here.
    """
    import numpy as np
    import pandas as pd

    from incidence_engine.algorithms.shrinking import shrink

    frame = frame.reset_index(drop=True)
    edges, edge, vertices, vertex = _numbered(frame)
    names, numbers = np.unique(frame["component"], return_inverse=True)
    component = np.zeros(len(vertices), np.int64)
    component[vertex] = numbers
    c, m = _by_number(edge, frame["c"], len(edges)), _by_number(vertex, frame["m"], len(vertices))
    feeds, reached = frame["feeds"].to_numpy(bool), frame["reached"].to_numpy(bool)
    if directed:
        left = {"edge": edge, "vertex": vertex, "c": c, "m": m, "w_e": np.zeros(len(c)), "w_v": m, "score": np.zeros(len(m)), "at": np.arange(len(m))}
    else:
        left = shrink(edge, vertex, c, m, component)
        feeds = reached = np.ones(len(left["edge"]), bool)
    edge, vertex, at = left["edge"], left["vertex"], left["at"]
    order = np.argsort(component[vertex], kind="stable")
    parts, further, dealt = [], np.zeros(len(vertices)), np.zeros(len(vertices), bool)
    for rows in np.split(order, np.flatnonzero(np.diff(component[vertex][order])) + 1) if len(order) else []:
        (own_e, e), (own_v, v) = (np.unique(x[rows], return_inverse=True) for x in (edge, vertex))
        sizes = left["c"][own_e], left["m"][own_v], left["w_e"][own_e], left["w_v"][own_v]
        sources = _sources(e, v, sizes[2], len(own_v))
        if len(sources) * len(rows) <= work:
            further[own_v] = class_scores(e, v, feeds[rows], reached[rows], *sizes, sources)
            continue
        dealt[own_v] = True
        shares = max(1, min(-(-len(sources) * len(rows) // work), len(sources) // fewest))
        parts.append(pd.DataFrame({"component": names[component[own_v[0]]], "hyperedge_id": edges[own_e][e], "vertex_id": vertices[own_v][v], "feeds": feeds[rows], "reached": reached[rows],
                                   "c": sizes[0][e], "m": sizes[1][v], "w_e": sizes[2][e], "w_v": sizes[3][v], "shares": shares}))
    score = left["score"] + np.where(at < 0, 0, further[at])
    where = pd.array(vertices[at], dtype="Int64")
    where[(at < 0) | ~dealt[at]] = pd.NA
    parts.append(pd.DataFrame({"vertex_id": vertices, "at": where, "score": score}))
    columns = [x.split()[0] for x in SHRUNK.split(", ")]
    whole = {x: "Int64" for x in ("component", "hyperedge_id", "vertex_id", "shares", "at")} | {x: "boolean" for x in ("feeds", "reached")}
    return pd.concat([part.reindex(columns=columns).astype(whole) for part in parts], ignore_index=True)


def component_scores(frame):
    """(vertex_id, score) from the sources of one share of a component. Columns: hyperedge_id, vertex_id, feeds, reached, c, m, w_e, w_v, share, shares."""
    import pandas as pd

    frame = frame.sort_values(["hyperedge_id", "vertex_id"], ignore_index=True)  # every share sees the sources in the same order
    edges, edge, vertices, vertex = _numbered(frame)
    sizes = [_by_number(at, frame[x], n) for x, at, n in (("c", edge, len(edges)), ("m", vertex, len(vertices)), ("w_e", edge, len(edges)), ("w_v", vertex, len(vertices)))]
    sources = _sources(edge, vertex, sizes[2], len(vertices))
    share, shares = int(frame["share"].iloc[0]), int(frame["shares"].iloc[0])
    sources = sources[len(sources) * share // shares : len(sources) * (share + 1) // shares]
    return pd.DataFrame({"vertex_id": vertices, "score": class_scores(edge, vertex, frame["feeds"].to_numpy(bool), frame["reached"].to_numpy(bool), *sizes, sources)})


def _all_sources(graph: Hypergraph, weights: DataFrame | None = None, in_task: int = IN_TASK, work: int = TASK_WORK, fewest: int = FEWEST) -> DataFrame:
    """(vertex_id, score) over all ordered pairs. ``weights`` (vertex_id, m): how many vertices each vertex stands for (default 1)."""
    spark = graph.vertices.sparkSession
    ship_package(spark)
    quotient, classes, _ = merge_twins(graph, weights)
    named = components(as_hypergraph(quotient), "star")[0]
    rows = materialise(quotient.join(named, "vertex_id"), "named")
    sizes = rows.groupBy("component").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("vertex_id").alias("n_v"), F.countDistinct("hyperedge_id").alias("n_e"))
    # within one hyperedge no shortest path has a vertex between its ends
    sizes = materialise(sizes.where("n_e > 1"), "sizes")
    # small components share a group
    small = sizes.where(F.col("n") <= PACK).agg(F.sum("n")).first()[0] or 0
    group = F.when(F.col("n") <= PACK, -1 - F.pmod(F.xxhash64("component"), F.lit(1 + small // PACK))).otherwise(F.col("component"))
    packed = rows.join(sizes.where(F.col("n") <= in_task).select("component", group.alias("group")), "component")
    directed = graph.directed
    shrunk = packed.groupBy("group").applyInPandas(lambda frame: shrunk_components(frame, directed, work, fewest), SHRUNK)
    shrunk = materialise(shrunk, "shrunk")
    left = shrunk.where("shares is not null").select("component", "hyperedge_id", "vertex_id", "feeds", "reached", "c", "m", "w_e", "w_v", "shares")
    # a number of partitions that is given is kept, so that small tables of much work are not put into one task
    shares = left.select("component", "shares").distinct().agg(F.sum("shares")).first()[0] or 0
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * shares)
    dealt = left.withColumn("share", F.explode(F.sequence(F.lit(0), F.col("shares") - 1))).repartition(min(tasks, 2000), "component", "share")
    scored = dealt.groupBy("component", "share").applyInPandas(component_scores, "vertex_id long, score double")
    scored = materialise(scored.groupBy("vertex_id").agg(F.sum("score").alias("further")), "scores")
    scored = shrunk.where("shares is null").select("vertex_id", "at", "score").join(scored.withColumnRenamed("vertex_id", "at"), "at", "left")
    scored = scored.select(F.col("vertex_id").alias("representative"), (F.col("score") + F.coalesce("further", F.lit(0.0))).alias("score"))
    sums = classes.join(scored, "representative").select("vertex_id", "score")
    large = sizes.where(F.col("n") > in_task).select("component")
    if not large.isEmpty():
        inside = classes.join(rows.join(large, "component").select(F.col("vertex_id").alias("representative")).distinct(), "representative")
        inside = materialise(inside.select(F.col("vertex_id").alias("source")), "sources")
        found = dependencies(graph, inside, weights)
        if weights is not None:
            times = weights.select(F.col("vertex_id").alias("source"), F.col("m").alias("times"))
            found = found.join(times, "source", "left").withColumn("contribution", F.col("contribution") * F.coalesce("times", F.lit(1)))
        sums = sums.union(found.groupBy("vertex_id").agg(F.sum("contribution").alias("score")))
    out = graph.vertices.select("vertex_id").join(sums, "vertex_id", "left")
    return out.select("vertex_id", F.coalesce("score", F.lit(0.0)).alias("score"))


def betweenness_exact(graph: Hypergraph) -> DataFrame:
    """(vertex_id, score) over all ordered pairs; work grows with the classes of vertices times memberships, component by component."""
    return _all_sources(graph)


def sample_sources(graph: Hypergraph, n: int, seed: int = 42) -> DataFrame:
    """(source): the ``n`` vertices with the smallest hash of seed and id."""
    order = hash_number(F.lit(seed), F.col("vertex_id"))
    return graph.vertices.orderBy(order, "vertex_id").limit(n).select(F.col("vertex_id").alias("source"))


def betweenness_sampled(graph: Hypergraph, n: int, seed: int = 42, scale: bool = True) -> DataFrame:
    """(vertex_id, score) from ``n`` sampled sources, scaled to all of them. The sources share every scan."""
    sources = materialise(sample_sources(graph, n, seed), "sources")
    factor = graph.vertices.count() / max(1, sources.count()) if scale else 1.0
    return _scores(graph, dependencies(graph, sources), F.lit(float(factor)))


def private_vertices(graph: Hypergraph) -> DataFrame:
    """(vertex_id, representative, m): vertices of one hyperedge only, and the smallest such vertex of that hyperedge."""
    degree = graph.members.groupBy("vertex_id").agg(F.count(F.lit(1)).alias("d"), F.min("hyperedge_id").alias("hyperedge_id"))
    alone = degree.where("d = 1")
    groups = alone.groupBy("hyperedge_id").agg(F.min("vertex_id").alias("representative"), F.count(F.lit(1)).alias("m"))
    return alone.join(groups, "hyperedge_id").select("vertex_id", "representative", "m")


def merge_private_vertices(graph: Hypergraph) -> tuple[Hypergraph, DataFrame]:
    """(quotient, classes): private vertices of a hyperedge merged into their smallest, for undirected hypergraphs."""
    if graph.directed:
        raise ValueError("merging private vertices is for undirected hypergraphs")
    classes = materialise(private_vertices(graph), "private")
    gone = classes.where("vertex_id <> representative").select("vertex_id")
    rows = graph.incidence.join(gone, "vertex_id", "left_anti").select("hyperedge_id", "vertex_id", "role")
    return Hypergraph(rows, graph.vertices.join(gone, "vertex_id", "left_anti"), graph.hyperedges), classes


def betweenness_merged(graph: Hypergraph) -> DataFrame:
    """(vertex_id, score) like :func:`betweenness_exact`, through the quotient by private vertices.

    Each vertex counts as often as it stands for others, as a source and as a target. A merged vertex lies on no shortest path
    between others, so its score and those of the vertices it stands for are 0.
    """
    quotient, classes = merge_private_vertices(graph)
    m = classes.where("vertex_id = representative").select("vertex_id", "m")
    found = _all_sources(quotient.stored(), m)
    out = graph.vertices.select("vertex_id").join(found.join(classes.select("vertex_id"), "vertex_id", "left_anti"), "vertex_id", "left")
    return out.select("vertex_id", F.coalesce("score", F.lit(0.0)).alias("score"))


def betweenness_weighted(*_, **__):
    """Weighted betweenness can be defined but is not among the methods built here."""
    raise NotImplementedError("betweenness is defined here for unweighted hypergraphs only")
