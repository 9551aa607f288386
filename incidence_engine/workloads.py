"""The published experiments, re-expressed on the given tables.

``python -m incidence_engine.workloads NAME [FOLDER]`` prints one JSON line per measurement. Times here and published times are not comparable; ratios,
rounds and work are.
"""

from __future__ import annotations

import json
import sys
import time
from collections.abc import Callable, Iterator

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from incidence_engine import measures
from incidence_engine.algorithms import betweenness, components, coreness, independent_set, pagerank, search
from incidence_engine.algorithms.shortest_paths import shortest_paths
from incidence_engine.baselines import clique
from incidence_engine.model import Hypergraph
from incidence_engine.operators.traversal import MODES, Traversal
from incidence_engine.plans import layout
from incidence_engine.scratch import materialise
from incidence_engine.sources import build

INPUTS: dict[str, Callable] = {
    "basket": build.basket, "bought": build.bought, "supplied": build.supplied, "event_days": build.event_days, "tokens": build.tokens, "links": build.links,
}
THRESHOLDS = [1 / 320, 1 / 80, 1 / 20, 1 / 5, 1.0]


def _first(graph: Hypergraph) -> int:
    return graph.members.agg(F.min("vertex_id")).first()[0]


def methods(graph: Hypergraph) -> dict[str, Callable]:
    """The eight timed methods: one source, one iteration, where the published grid has it so."""
    weighted = build.with_random_weights(graph).stored()
    source = _first(graph)
    return {
        "hypertree": lambda: search.hypertree(graph, source),
        "betweenness": lambda: betweenness.betweenness_from(graph, source),
        "components": lambda: components.components(graph)[0],
        "pagerank": lambda: pagerank.pagerank(graph, max_iter=1),
        "shortest_paths": lambda: shortest_paths(weighted, source),
        "independent_set": lambda: independent_set.independent_set(graph, choose_free=True),
        "coreness_bucketed": lambda: coreness.coreness_bucketed(graph),
        "coreness_rescan": lambda: coreness.coreness_rescan(graph),
    }


def grid(spark: SparkSession, folder: str) -> Iterator[dict]:
    """Every method on every input."""
    for name in ("basket", "bought", "supplied", "event_days"):
        graph = INPUTS[name](spark, folder).stored()
        for method, run in methods(graph).items():
            seconds, rows = measures.timed(run)
            yield {"workload": "grid", "input": name, "method": method, "seconds": seconds, "rows": rows}


def random_sizes(spark: SparkSession, folder: str) -> Iterator[dict]:
    """Uniform random inputs: hyperedge count at fixed cardinality, and cardinality at fixed count."""
    n = build.table(spark, folder, "part").count()
    for factor, cardinality in ((1, 10), (2, 10), (5, 10), (10, 10), (1, 20), (1, 50), (1, 100)):
        graph = build.uniform(spark, n, n * factor, cardinality).stored()
        runs = {"hypertree": lambda: search.hypertree(graph, 0), "pagerank": lambda: pagerank.pagerank(graph, max_iter=1), "coreness": lambda: coreness.coreness_fixpoint(graph)}
        for method, run in runs.items():
            seconds, _ = measures.timed(run)
            yield {"workload": "random_sizes", "hyperedges": n * factor, "cardinality": cardinality, "method": method, "seconds": seconds}


def traversals(spark: SparkSession, folder: str) -> Iterator[dict]:
    """Modes, thresholds and whole sweeps, with the memberships each touches."""
    for name in ("bought", "event_days"):
        graph = INPUTS[name](spark, folder).stored()
        source = _first(graph)
        settings = [(m, Traversal(m, trace=[])) for m in MODES] + [("full_sweep", Traversal(full_sweep=True, trace=[]))]
        settings += [(f"hybrid {t:.4g}", Traversal(threshold=t, trace=[])) for t in THRESHOLDS]
        for label, traversal in settings:
            seconds, rows = measures.timed(lambda t=traversal: search.hypertree(graph, source, t))
            work = measures.work(traversal.trace)
            yield {"workload": "traversals", "input": name, "mode": label, "seconds": seconds, "rows": rows, "touched": work,
                   "per_size": measures.work_efficiency(traversal.trace, graph)}


def peeling(spark: SparkSession, folder: str) -> Iterator[dict]:
    """Coreness three ways: rounds, touched elements, seconds."""
    graph = build.basket(spark, folder).stored()
    runs = {
        "bucketed": lambda s: coreness.coreness_bucketed(graph, stats=s), "bucketed with finisher": lambda s: coreness.coreness_bucketed(graph, 200_000, s),
        "rescan": lambda s: coreness.coreness_rescan(graph, stats=s), "fixpoint": lambda s: coreness.coreness_fixpoint(graph, stats=s),
    }
    for method, run in runs.items():
        stats: dict = {}
        seconds, _ = measures.timed(lambda r=run, s=stats: r(s))
        yield {"workload": "peeling", "method": method, "seconds": seconds, **stats}


def expansion(spark: SparkSession, folder: str) -> Iterator[dict]:
    """Space and time of the clique expansion against the incidence table."""
    for name in ("basket", "supplied"):
        graph = build.with_random_weights(INPUTS[name](spark, folder)).stored()
        ratio = measures.expansion_ratio(graph).first()
        yield {"workload": "expansion", "input": name, "pairs": ratio[0], "memberships": ratio[1], "ratio": ratio[2]}
        began = time.perf_counter()
        pairs = materialise(clique.clique_expand(graph), "pairs")
        yield {"workload": "expansion", "input": name, "method": "expand", "seconds": time.perf_counter() - began, "distinct_pairs": pairs.count() // 2}
        source = _first(graph)
        runs = {
            "levels": (lambda: search.hyper_levels(graph, source), lambda: clique.graph_bfs(pairs, source)),
            "components": (lambda: components.components(graph)[0], lambda: clique.graph_components(pairs, graph.vertices)),
            "shortest_paths": (lambda: shortest_paths(graph, source), lambda: clique.graph_sssp(pairs, source)),
        }
        for method, (ours, other) in runs.items():
            a, b = measures.timed(ours)[0], measures.timed(other)[0]
            yield {"workload": "expansion", "input": name, "method": method, "seconds": a, "seconds_on_expansion": b, "slow_down": b / a}


def partitions(spark: SparkSession, folder: str) -> Iterator[dict]:
    """Balance and copies of each partitioning strategy."""
    for row in layout.partitioning_report(build.bought(spark, folder), [4, 8, 16]).collect():
        yield {"workload": "partitions", **row.asDict()}


def directed(spark: SparkSession, folder: str) -> Iterator[dict]:
    """Hyperpaths, which undirected inputs leave empty."""
    for name, make in {"rules": build.rules, "parity": build.parity, "half_days": build.half_days}.items():
        graph = make(spark, folder).stored()
        rows = search.hyperpath_tree(graph, 0)
        found = rows.where("kind = 'v'").agg(F.max("level").alias("depth"), F.count(F.lit(1)).alias("n")).first()
        every = search.hyper_levels(graph, 0).where("kind = 'v'").agg(F.max("level"), F.count(F.lit(1))).first()
        yield {"workload": "directed", "input": name, "depth": found["depth"], "reached": found["n"], "any_rule_depth": every[0], "any_rule_reached": every[1]}


def threads(spark: SparkSession, folder: str) -> Iterator[dict]:
    """One method in the session at hand; run it under local[1], local[2], local[4] and compare."""
    graph = build.uniform(spark, 20_000, 20_000, 10).stored()
    seconds, _ = measures.timed(lambda: pagerank.pagerank(graph, max_iter=5))
    yield {"workload": "threads", "master": spark.sparkContext.master, "seconds": seconds}


def sampling(spark: SparkSession, folder: str) -> Iterator[dict]:
    """Accuracy of sampled betweenness against all sources."""
    graph = build.links(spark, folder).stored()
    exact = materialise(betweenness.betweenness_exact(graph), "exact")
    for n in (4, 16, 64):
        yield {"workload": "sampling", "sources": n, **measures.rank_accuracy(exact, betweenness.betweenness_sampled(graph, n))}


WORKLOADS = {f.__name__: f for f in (grid, random_sizes, traversals, peeling, expansion, partitions, directed, threads, sampling)}


def main(arguments: list[str]) -> None:
    names = [arguments[0]] if arguments and arguments[0] != "all" else list(WORKLOADS)
    folder = arguments[1] if len(arguments) > 1 else "/root/testdata/sf0.01"
    spark = SparkSession.builder.config("spark.sql.shuffle.partitions", "8").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in names:
        for row in WORKLOADS[name](spark, folder):
            print(json.dumps({k: round(v, 4) if isinstance(v, float) else v for k, v in row.items()}), flush=True)


if __name__ == "__main__":
    main(sys.argv[1:])
