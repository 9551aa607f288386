"""All queries of the engine over the given tables, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine import measures, oracles, relational
from incidence_engine.algorithms import betweenness, components, coreness, independent_set, pagerank, search
from incidence_engine.algorithms.shortest_paths import shortest_paths
from incidence_engine.baselines import betweenness as baseline_betweenness
from incidence_engine.baselines import clique
from incidence_engine.ids import dense_ids, prefix_sum
from incidence_engine.operators import frontier as ops
from incidence_engine.operators.buckets import BucketQueue
from incidence_engine.operators.traversal import Traversal
from incidence_engine.plans import layout
from incidence_engine.scratch import Collected, materialise
from incidence_engine.sources import build
from incidence_engine.streaming import events as stream

Query = Callable[[SparkSession, str], DataFrame]

BASKET, SUPP, EVENT, SHARED, LINK = oracles.BASKET, oracles.SUPP, oracles.EVENT, oracles.SHARED, oracles.LINK


def _pairs(rows: DataFrame) -> DataFrame:
    return rows.select("hyperedge_id", "vertex_id")


def _vertices(rows: DataFrame) -> DataFrame:
    return rows.where("kind = 'v'")


def _small_parts(spark: SparkSession, sf_dir: str) -> ops.Subset:
    """The vertex subset of the operator queries: parts of size 1 to 10."""
    part = build.table(spark, sf_dir, "part").where("p_size <= 10")
    return ops.vertex_subset(part.select(F.col("p_partkey").alias("vertex_id"), F.col("p_size").cast("long").alias("size")))


def _large_orders(spark: SparkSession, sf_dir: str) -> ops.Subset:
    """The hyperedge subset of the operator queries: orders of at least nine parts."""
    return ops.hyperedge_subset(relational.large_orders(spark, sf_dir))


SMALL = "SELECT p_partkey AS v, p_size AS size FROM part WHERE p_size <= 10"
LARGE = f"SELECT e FROM ({BASKET}) GROUP BY e HAVING count(*) >= 9"


def _op_each_vertex(spark, sf_dir):
    out = ops.each_vertex(_small_parts(spark, sf_dir), {"half": F.floor(F.col("size") / 2).cast("long")}, F.col("size") > 3)
    return out.ids()


def _op_each_hyperedge(spark, sf_dir):
    sizes = relational.with_cardinality(build.basket(spark, sf_dir), 1, 1 << 30)
    return ops.each_hyperedge(ops.hyperedge_subset(sizes), {"double": F.col("cardinality") * 2}, F.col("cardinality") >= 5).ids()


def _op_push_to_hyperedges(spark, sf_dir):
    graph = build.basket(spark, sf_dir).stored()
    combine = {"n": F.count(F.lit(1)), "size": F.max("size")}
    return ops.push_to_hyperedges(graph, _small_parts(spark, sf_dir), combine).ids()


def _op_push_to_vertices(spark, sf_dir):
    graph = build.parity(spark, sf_dir).stored()
    return ops.push_to_vertices(graph, _large_orders(spark, sf_dir), {"least": F.min("hyperedge_id")}).ids()


def _op_push_weighted(spark, sf_dir):
    graph = build.with_random_weights(build.basket(spark, sf_dir)).stored()
    return ops.push_to_hyperedges(graph, _small_parts(spark, sf_dir), {"cost": F.min(F.col("size") + F.col("weight"))}).ids()


def _op_prune_members(spark, sf_dir):
    graph = build.basket(spark, sf_dir)
    return _pairs(ops.prune_members(graph, _large_orders(spark, sf_dir), _small_parts(spark, sf_dir).ids()).incidence)


def _op_count_into_vertices(spark, sf_dir):
    graph = build.basket(spark, sf_dir).stored()
    return ops.count_into_vertices(graph, _large_orders(spark, sf_dir), F.when(F.col("n") > 1, F.col("n")))


def _op_transpose(spark, sf_dir):
    return build.parity(spark, sf_dir).transposed().vertex_degrees()


def _op_bucket_order(spark, sf_dir):
    degree = build.basket(spark, sf_dir).vertex_degrees().select("vertex_id", F.col("deg_fed").alias("bucket"))
    queue, out = BucketQueue.build(degree, "dec"), Collected(spark, "place long, bucket long, vertex_id long")
    place = 0
    while (popped := queue.pop()) is not None:
        out.add(popped[1].select(F.lit(place).cast("long").alias("place"), F.lit(popped[0]).cast("long").alias("bucket"), "vertex_id"), queue.popped)
        place += 1
    return out.all()


def _prefix_sum(spark, sf_dir):
    degree = build.basket(spark, sf_dir).vertex_degrees().select("vertex_id", F.col("deg_fed").alias("degree"))
    return prefix_sum(degree, ["vertex_id"], "degree", "before")


def _levels(mode: str = "hybrid", full_sweep: bool = False, salts: int = 1) -> Query:
    def run(spark, sf_dir):
        return search.hyper_levels(build.basket(spark, sf_dir).stored(), 0, Traversal(mode, full_sweep=full_sweep, salts=salts))

    return run


def _hypertree(kind: str) -> Query:
    def run(spark, sf_dir):
        return search.hypertree(build.event_days(spark, sf_dir).stored(), 0).where(F.col("kind") == kind).drop("kind")

    return run


def _components(side: int, method: str = "labels", make=build.shared_lines) -> Query:
    return lambda spark, sf_dir: components.components(make(spark, sf_dir).stored(), method)[side]


def _distances(kind: str, unit: bool = False) -> Query:
    def run(spark, sf_dir):
        graph = build.basket(spark, sf_dir)
        graph = (graph if unit else build.with_random_weights(graph)).stored()
        out = shortest_paths(graph, 0, unit=unit)
        return out.where(F.col("kind") == kind).select("id", "distance")

    return run


def _ranks(iterations: int) -> Query:
    def run(spark, sf_dir):
        ranks = pagerank.pagerank(build.basket(spark, sf_dir).stored(), max_iter=iterations)
        return ranks.select("vertex_id", F.round("rank", 10).alias("rank"))

    return run


def _rank_edges(spark, sf_dir):
    graph = build.basket(spark, sf_dir).stored()
    ranks = pagerank.hyperedge_ranks(graph, pagerank.pagerank(graph, max_iter=5))
    return ranks.select("hyperedge_id", F.round("rank", 10).alias("rank"))


def _entropy(spark, sf_dir):
    graph = build.basket(spark, sf_dir).stored()
    return pagerank.rank_entropy(graph, pagerank.pagerank(graph, max_iter=5)).select("hyperedge_id", F.round("entropy", 6).alias("entropy"))


def _walk(spark, sf_dir):
    return pagerank.random_walk(build.basket(spark, sf_dir).stored(), 4).select("vertex_id", F.round("rank", 10).alias("rank"))


def _rounded(rows: DataFrame, digits: int = 6) -> DataFrame:
    return rows.select(*[F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in rows.dtypes])


def _bc_sampled(spark, sf_dir):
    return _rounded(betweenness.betweenness_sampled(build.links(spark, sf_dir).stored(), 8))


def _kcore(spark, sf_dir):
    graph = build.shared_lines(spark, sf_dir).stored()
    return coreness.k_core(graph, 5)[1]


def _rounds(spark, sf_dir):
    return spark.createDataFrame([(coreness.peeling_rounds(build.basket(spark, sf_dir).stored()),)], "rounds long")


def _mis(spark, sf_dir):
    out = independent_set.independent_set(build.basket(spark, sf_dir).stored(), adaptive=False)
    return out.select("vertex_id", "in_set")


def _mis_check(spark, sf_dir):
    graph = build.shared_lines(spark, sf_dir).stored()
    out = materialise(independent_set.independent_set(graph, choose_free=True), "set")
    full = independent_set.check_independent(graph, out).agg(F.count(F.lit(1)).alias("full_hyperedges"))
    free = independent_set.check_maximal(graph, out).agg(F.count(F.lit(1)).alias("free_vertices"))
    return full.crossJoin(free)  # two single rows


def _clique_edges(spark, sf_dir):
    graph = build.basket(spark, sf_dir)
    count = F.count(F.lit(1))
    every = clique.clique_expand(graph, distinct=False).agg((count / 2).cast("long").alias("pairs_with_multiplicity"))
    return every.crossJoin(clique.clique_expand(graph).agg((count / 2).cast("long").alias("distinct_pairs")))  # two single rows


def _clique_degree(spark, sf_dir):
    return clique.clique_expand(build.basket(spark, sf_dir)).groupBy(F.col("src").alias("vertex_id")).agg(F.count(F.lit(1)).alias("degree"))


def _graph_components(spark, sf_dir):
    return clique.expansion_components(build.shared_lines(spark, sf_dir))


def _graph_bfs(spark, sf_dir):
    return clique.graph_bfs(materialise(clique.clique_expand(build.basket(spark, sf_dir)), "pairs"), 0)


def _graph_sssp(spark, sf_dir):
    graph = build.with_random_weights(build.basket(spark, sf_dir))
    return clique.graph_sssp(materialise(clique.clique_expand(graph), "pairs"), 0).select(F.col("vertex_id").alias("id"), "distance")


def _text(rows: DataFrame, *columns: str) -> DataFrame:
    """Timestamps as text, which both engines print alike."""
    return rows.select(*[F.date_format(c, "yyyy-MM-dd HH:mm:ss.SSSSSS").alias(c) if c in columns else F.col(c) for c in rows.columns])


def _events(spark, sf_dir):
    return build.table(spark, sf_dir, "events")


def _dense_ids(spark, sf_dir):
    return dense_ids(build.event_state(spark, sf_dir), "state")


def _uniform(spark, sf_dir):
    return _pairs(build.uniform_parts(spark, sf_dir).incidence)


def _weights(spark, sf_dir):
    return build.with_random_weights(build.basket(spark, sf_dir)).hyperedges.select("hyperedge_id", F.col("weight").cast("long").alias("weight"))


def _set(op: str) -> Query:
    def run(spark, sf_dir):
        a, b = relational.large_and_small(spark, sf_dir)
        every = {"union": lambda: a.union(b).distinct(), "union_all": lambda: a.union(b), "intersect": lambda: a.intersect(b)}
        every |= {"intersect_all": lambda: a.intersectAll(b), "except": lambda: a.exceptAll(b)}
        return every[op]()

    return run


def _top_rank(spark, sf_dir):
    ranks = pagerank.pagerank(build.basket(spark, sf_dir).stored(), max_iter=5).select("vertex_id", F.round("rank", 10).alias("rank"))
    return ranks.orderBy(F.desc("rank"), "vertex_id").limit(10)


def _private(spark, sf_dir):
    return betweenness.private_vertices(build.shared_lines(spark, sf_dir).stored()).select("vertex_id", "representative", F.col("m").cast("long").alias("m"))


WORKLOADS = {"basket": (build.basket, BASKET), "supplied": (build.supplied, SUPP), "event_days": (build.event_days, EVENT), "links": (build.links, LINK)}


def _over_inputs(facts) -> Query:
    """One row of ``facts`` (hypergraph -> DataFrame) for each input of the workloads, its name before it."""

    def run(spark, sf_dir):
        out = None
        for name, (make, _) in WORKLOADS.items():
            rows = facts(make(spark, sf_dir).stored()).select(F.lit(name).alias("input"), "*")
            out = rows if out is None else out.unionByName(rows)
        return out

    return run


def _least(graph) -> int:
    return graph.vertices.agg(F.min("vertex_id")).first()[0]


def _level_facts(graph) -> DataFrame:
    rows = search.hyper_levels(graph, _least(graph))
    return rows.groupBy("kind").agg(F.max("level").alias("depth"), F.count(F.lit(1)).alias("reached"))


def _component_facts(graph) -> DataFrame:
    sizes = components.component_sizes(components.components(graph, "star")[0])
    return sizes.agg(F.count(F.lit(1)).alias("n"), F.max("n_vertices").alias("largest"))


def _rank_facts(graph) -> DataFrame:
    ranks = pagerank.pagerank(graph, max_iter=1)
    return ranks.agg(F.round(F.sum("rank"), 6).alias("mass"), F.round(F.max("rank"), 9).alias("top"))


def _core_facts(graph) -> DataFrame:
    return coreness.coreness_fixpoint(graph).agg(F.max("coreness").alias("deepest"), F.sum("coreness").alias("total"))


def _touched(spark, sf_dir):
    """Memberships that each traversal mode touches on customers and the parts they bought."""
    graph = build.bought(spark, sf_dir).stored()
    rows = []
    for mode in ("sparse", "dense", "dense_push", "hybrid"):
        trace: list = []
        search.hypertree(graph, _least(graph), Traversal(mode, trace=trace))
        rows.append((mode, len(trace), measures.work(trace)))
    return spark.createDataFrame(rows, "mode string, half_steps long, touched long")


def _peeling(spark, sf_dir):
    """Rounds and deletions of the bucketed and the rescanning form: what is deleted is every membership once."""
    graph, rows = build.basket(spark, sf_dir).stored(), []
    stats: dict = {}
    coreness.coreness_bucketed(graph, stats=stats).count()
    rows.append(("bucketed", stats["rounds"], stats["touched"]))
    stats = {}
    coreness.coreness_rescan(graph, stats=stats).count()
    rows.append(("rescan", stats["rounds"], None))
    return spark.createDataFrame(rows, "method string, rounds long, deleted long")


BOUGHT = "SELECT DISTINCT o_custkey AS e, l_partkey AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey"

_ON_BASKET = lambda f: lambda spark, sf_dir: f(build.basket(spark, sf_dir).stored())
_ON_SUPP = lambda f: lambda spark, sf_dir: f(build.supplied(spark, sf_dir).stored())
_ON_LINK = lambda f: lambda spark, sf_dir: f(build.links(spark, sf_dir).stored())

_LV = "SELECT 'v' AS kind, v AS id, level FROM {v} UNION ALL SELECT 'e', e, level FROM {e}"
_BC = "SELECT v AS vertex_id, level::BIGINT AS level, round(p, 6) AS num_paths, round(d, 6) AS dependency, CASE WHEN v = s THEN 0.0 ELSE round(d - 1, 6) END AS contribution FROM {b}"
_SCORE = "SELECT x.v AS vertex_id, round(coalesce(y.score, 0) * {f}, 6) AS score FROM (SELECT DISTINCT v FROM inc) x LEFT JOIN (SELECT v, sum(CASE WHEN v = s THEN 0 ELSE d - 1 END) AS score FROM {{b}} GROUP BY v) y USING (v)"
_SAMPLE = "SELECT v AS s FROM (SELECT DISTINCT v FROM inc) ORDER BY " + oracles.number("concat_ws(':', '42', v::VARCHAR)") + ", v LIMIT 8"
_BIG = f"SELECT DISTINCT v FROM ({BASKET}) WHERE e IN ({LARGE})"
_LONE = f"SELECT v FROM ({SUPP}) GROUP BY v HAVING count(*) <= 25"
_PD = f"SELECT p_brand, p_size, coalesce(d, 0) AS d FROM part LEFT JOIN (SELECT v, count(*) AS d FROM ({BASKET}) GROUP BY v) ON p_partkey = v"
_STAMP = "strftime({c}, '%Y-%m-%d %H:%M:%S.%f')"
_D = oracles.core_values(BASKET, "SELECT v AS vertex_id, c AS coreness FROM {c}")


def _table() -> dict[str, tuple[Query, str | None]]:
    q: dict[str, tuple[Query, str | None]] = {}
    # builders
    q["build_basket"] = (lambda s, d: _pairs(build.basket(s, d).incidence), f"SELECT e AS hyperedge_id, v AS vertex_id FROM ({BASKET})")
    q["build_rule"] = (lambda s, d: build.rules(s, d).incidence, f"SELECT e AS hyperedge_id, v AS vertex_id, role FROM ({oracles.RULE})")
    q["build_parity"] = (lambda s, d: build.parity(s, d).incidence, f"SELECT e AS hyperedge_id, v AS vertex_id, role FROM ({oracles.PARITY})")
    q["build_tokens"] = (
        build.token_pairs,
        r"SELECT DISTINCT doc_id, token FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[\x20\x09-\x0D]+')) AS token FROM documents) WHERE token <> ''",
    )
    q["build_conversations"] = (
        build.conversation_pairs,
        r"SELECT DISTINCT conv_id, token FROM (SELECT conv_id, unnest(regexp_split_to_array(lower(text), '[\x20\x09-\x0D]+')) AS token FROM conversations) WHERE token <> ''",
    )
    q["build_shared_lines"] = (lambda s, d: _pairs(build.shared_lines(s, d).incidence), f"SELECT e AS hyperedge_id, v AS vertex_id FROM ({SHARED})")
    q["build_links"] = (lambda s, d: _pairs(build.links(s, d).incidence), f"SELECT e AS hyperedge_id, v AS vertex_id FROM ({LINK})")
    q["build_event"] = (lambda s, d: _pairs(build.event_days(s, d).incidence), f"SELECT e AS hyperedge_id, v AS vertex_id FROM ({EVENT})")
    q["build_labels"] = (lambda s, d: _pairs(build.labelled(s, d).incidence), "SELECT DISTINCT label::BIGINT AS hyperedge_id, vec_id AS vertex_id FROM embeddings")
    q["build_random"] = (
        _uniform,
        "SELECT DISTINCT e AS hyperedge_id, v AS vertex_id FROM (SELECT e, " + oracles.number("concat_ws(':', '42', e::VARCHAR, k::VARCHAR)")
        + " % (SELECT count(DISTINCT p_partkey) FROM part) AS place FROM (SELECT DISTINCT p_partkey AS e FROM part), (SELECT unnest(range(10)) AS k)) "
        "JOIN (SELECT v, row_number() OVER (ORDER BY v) - 1 AS place FROM (SELECT DISTINCT p_partkey AS v FROM part)) USING (place)",
    )
    q["random_weights"] = (_weights, f"SELECT e AS hyperedge_id, w AS weight FROM ({oracles.weights(BASKET)})")
    q["dense_ids"] = (_dense_ids, f"SELECT state, row_number() OVER (ORDER BY state) - 1 AS id FROM (SELECT DISTINCT state FROM ({oracles.STATE}))")
    # statistics
    sizes = "(SELECT count(*) AS d FROM ({i}) GROUP BY {k})"
    q["hypergraph_stats"] = (
        _ON_BASKET(measures.hypergraph_stats),
        f"SELECT (SELECT count(DISTINCT v) FROM ({BASKET})) AS n_v, (SELECT count(DISTINCT e) FROM ({BASKET})) AS n_e, (SELECT count(*) FROM ({BASKET})) AS sum_deg, "
        f"(SELECT max(d) FROM {sizes.format(i=BASKET, k='v')}) AS max_deg_v, (SELECT max(d) FROM {sizes.format(i=BASKET, k='e')}) AS max_deg_e, "
        f"(SELECT sum(d * (d - 1) // 2)::BIGINT FROM {sizes.format(i=BASKET, k='e')}) AS clique_pairs",
    )
    q["expansion_ratio"] = (
        lambda s, d: _rounded(measures.expansion_ratio(build.supplied(s, d)), 9),
        f"SELECT sum(d * (d - 1) // 2)::BIGINT AS pairs_with_multiplicity, sum(d)::BIGINT AS sum_deg, round(sum(d * (d - 1) // 2) / sum(d)::DOUBLE, 9) AS ratio FROM {sizes.format(i=SUPP, k='e')}",
    )
    q["degree_histogram"] = (_ON_BASKET(measures.degree_histogram), f"SELECT d AS degree, count(*) AS n_vertices FROM {sizes.format(i=BASKET, k='v')} GROUP BY d")
    q["vertex_degree"] = (
        lambda s, d: build.parity(s, d).vertex_degrees(),
        f"SELECT v AS vertex_id, count(*) FILTER (role = 'in') AS deg_feeds, count(*) FILTER (role = 'out') AS deg_fed FROM ({oracles.PARITY}) GROUP BY v",
    )
    q["hyperedge_cardinality"] = (
        lambda s, d: build.parity(s, d).hyperedge_degrees(),
        f"SELECT e AS hyperedge_id, count(*) FILTER (role = 'in') AS deg_in, count(*) FILTER (role = 'out') AS deg_out FROM ({oracles.PARITY}) GROUP BY e",
    )
    q["degree_quantiles"] = (
        _ON_BASKET(relational.degree_quantiles),
        f"SELECT unnest([0, 1, 2])::BIGINT AS q, unnest([quantile_cont(d, 0.5), quantile_cont(d, 0.9), quantile_cont(d, 0.99)])::DOUBLE AS degree FROM {sizes.format(i=BASKET, k='v')}",
    )
    # frontier operators
    q["op_each_vertex"] = (_op_each_vertex, f"SELECT v AS vertex_id, size::BIGINT AS size, (size // 2)::BIGINT AS half FROM ({SMALL}) WHERE size > 3")
    q["op_each_hyperedge"] = (_op_each_hyperedge, f"SELECT e AS hyperedge_id, count(*) AS cardinality, count(*) * 2 AS double FROM ({BASKET}) GROUP BY e HAVING count(*) >= 5")
    q["op_push_to_hyperedges"] = (_op_push_to_hyperedges, f"SELECT e AS hyperedge_id, count(*) AS n, max(size)::BIGINT AS size FROM ({BASKET}) JOIN ({SMALL}) USING (v) GROUP BY e")
    q["op_push_to_vertices"] = (_op_push_to_vertices, f"SELECT v AS vertex_id, min(e) AS least FROM ({oracles.PARITY}) WHERE role = 'out' AND e IN ({LARGE}) GROUP BY v")
    q["op_push_weighted"] = (_op_push_weighted, f"SELECT e AS hyperedge_id, min(size + w)::DOUBLE AS cost FROM ({BASKET}) JOIN ({SMALL}) USING (v) JOIN ({oracles.weights(BASKET)}) USING (e) GROUP BY e")
    q["op_prune_members"] = (_op_prune_members, f"SELECT e AS hyperedge_id, v AS vertex_id FROM ({BASKET}) WHERE NOT (e IN ({LARGE}) AND v IN (SELECT v FROM ({SMALL})))")
    q["op_count_into_vertices"] = (_op_count_into_vertices, f"SELECT v AS vertex_id, count(*) AS value FROM ({BASKET}) WHERE e IN ({LARGE}) GROUP BY v HAVING count(*) > 1")
    q["op_transpose"] = (_op_transpose, f"SELECT v AS vertex_id, count(*) FILTER (role = 'out') AS deg_feeds, count(*) FILTER (role = 'in') AS deg_fed FROM ({oracles.PARITY}) GROUP BY v")
    q["op_bucket_order"] = (
        _op_bucket_order,
        f"SELECT rk - 1 AS place, d AS bucket, v AS vertex_id FROM (SELECT v, d, dense_rank() OVER (ORDER BY d DESC) AS rk FROM (SELECT v, count(*) AS d FROM ({BASKET}) GROUP BY v))",
    )
    q["prefix_sum"] = (_prefix_sum, f"SELECT v AS vertex_id, d AS degree, (sum(d) OVER (ORDER BY v) - d)::BIGINT AS before FROM (SELECT v, count(*) AS d FROM ({BASKET}) GROUP BY v)")
    # searches
    for suffix, query in {"": _levels(), "__sparse": _levels("sparse"), "__dense": _levels("dense"), "__dense_push": _levels("dense_push"), "__full_sweep": _levels(full_sweep=True), "__salted": _levels("dense", salts=4)}.items():
        q["bfs_levels" + suffix] = (query, oracles.levels(BASKET, _LV, 5))
    q["hypertree_v"] = (_hypertree("v"), oracles.levels(EVENT, "SELECT v AS id, level, pred AS predecessor FROM {v}", 12))
    q["hypertree_e"] = (_hypertree("e"), oracles.levels(EVENT, "SELECT e AS id, level, pred AS predecessor FROM {e}", 12))
    q["hyperpath"] = (lambda s, d: search.hyperpath_tree(build.parity(s, d).stored(), 0), oracles.hyperpath(oracles.PARITY))
    q["hyperpath_undirected"] = (lambda s, d: search.hyperpath_tree(build.basket(s, d).stored(), 0), oracles.hyperpath(f"SELECT e, v, unnest(['in', 'out']) AS role FROM ({BASKET})", 3))
    q["path_counts"] = (lambda s, d: search.shortest_path_counts(build.basket(s, d).stored(), 0), oracles.paths(BASKET, "SELECT v AS vertex_id, level::BIGINT AS level, p AS num_paths FROM {b}"))
    q["components_v"] = (_components(0), oracles.component_labels(SHARED, "SELECT v AS vertex_id, c AS component FROM {v}"))
    q["components_e"] = (_components(1), oracles.component_labels(SHARED, "SELECT e AS hyperedge_id, c AS component FROM {e}"))
    q["components_star_v"] = (_components(0, "star"), oracles.component_labels(SHARED, "SELECT v AS vertex_id, c AS component FROM {v}"))
    q["components_star_e"] = (_components(1, "star"), oracles.component_labels(SHARED, "SELECT e AS hyperedge_id, c AS component FROM {e}"))
    q["component_sizes"] = (
        lambda s, d: components.component_sizes(components.components(build.links(s, d).stored())[0]),
        oracles.component_labels(LINK, "SELECT c AS component, count(*) AS n_vertices FROM {v} GROUP BY c"),
    )
    q["sssp_v"] = (_distances("v"), oracles.distances(BASKET, "SELECT v AS id, d AS distance FROM {v}"))
    q["sssp_e"] = (_distances("e"), oracles.distances(BASKET, "SELECT e AS id, d AS distance FROM {e}"))
    q["sssp_unit"] = (_distances("v", True), oracles.distances(BASKET, "SELECT v AS id, d AS distance FROM {v}", True, 6))
    for strategy in layout.STRATEGIES:
        arranged = lambda s, d, how=strategy: search.hyper_levels(layout.arranged(build.basket(s, d), how, 16), 0)
        q["bfs_levels__" + strategy] = (arranged, oracles.levels(BASKET, _LV, 5))
    q["bfs_levels__compressed"] = (lambda s, d: search.hyper_levels(layout.compressed(build.basket(s, d)), 0), oracles.levels(BASKET, _LV, 5))
    # ranks
    q["pagerank_1"] = (_ranks(1), oracles.ranks(BASKET, "SELECT v AS vertex_id, round(r, 10) AS rank FROM {v}", 1))
    q["pagerank_10"] = (_ranks(10), oracles.ranks(BASKET, "SELECT v AS vertex_id, round(r, 10) AS rank FROM {v}", 10))
    q["pagerank_edges"] = (_rank_edges, oracles.ranks(BASKET, "SELECT e AS hyperedge_id, round(r, 10) AS rank FROM {e}", 5))
    q["rank_entropy"] = (
        _entropy,
        oracles.ranks(
            BASKET,
            "SELECT e AS hyperedge_id, round(abs(-sum(x * log2(x))), 6) AS entropy FROM (SELECT e, r / sum(r) OVER (PARTITION BY e) AS x FROM inc JOIN {v} USING (v)) GROUP BY e",
            5,
        ),
    )
    q["random_walk"] = (_walk, oracles.ranks(BASKET, "SELECT v AS vertex_id, round(r, 10) AS rank FROM {v}", 4, 1.0))
    q["sampled_walkers"] = (lambda s, d: pagerank.sampled_walkers(build.basket(s, d).stored(), 1000, 3), oracles.walkers(BASKET, 1000, 3))
    q["top_rank"] = (_top_rank, oracles.ranks(BASKET, "SELECT v AS vertex_id, round(r, 10) AS rank FROM {v} ORDER BY 2 DESC, 1 LIMIT 10", 5))
    # betweenness
    q["bc_source"] = (lambda s, d: _rounded(betweenness.betweenness_from(build.basket(s, d).stored(), 0)), oracles.paths(BASKET, _BC))
    for suffix, how in {"__sparse": Traversal("sparse"), "__dense": Traversal("dense"), "__full_sweep": Traversal(full_sweep=True)}.items():
        q["bc_source" + suffix] = (lambda s, d, how=how: _rounded(betweenness.betweenness_from(build.basket(s, d).stored(), 0, how)), oracles.paths(BASKET, _BC))
    q["bc_pairwise"] = (lambda s, d: _rounded(baseline_betweenness.betweenness_pairwise_expand(build.basket(s, d).stored(), 0)), oracles.paths(BASKET, _BC))
    q["bc_sampled"] = (_bc_sampled, oracles.paths(LINK, _SCORE.format(f="(SELECT count(DISTINCT v) FROM inc) / 8.0"), 8, _SAMPLE))
    exact = oracles.paths(LINK, _SCORE.format(f="1"), 8, "SELECT DISTINCT v AS s FROM inc")
    q["bc_exact"] = (_ON_LINK(lambda g: _rounded(betweenness.betweenness_exact(g))), exact)
    # shared lines have documents of one line only, which are merged there
    q["bc_merged"] = (
        lambda s, d: _rounded(betweenness.betweenness_merged(build.shared_lines(s, d).stored())),
        oracles.paths(SHARED, _SCORE.format(f="1"), 14, "SELECT DISTINCT v AS s FROM inc"),
    )
    q["private_vertices"] = (
        _private,
        f"WITH inc AS ({SHARED}), one AS (SELECT v, min(e) AS e FROM inc GROUP BY v HAVING count(*) = 1) "
        "SELECT v AS vertex_id, min(v) OVER (PARTITION BY e) AS representative, count(*) OVER (PARTITION BY e) AS m FROM one",
    )
    # coreness
    q["coreness"] = (_ON_BASKET(lambda g: coreness.coreness_bucketed(g).select("vertex_id", "coreness")), _D)
    q["coreness_local_finish"] = (_ON_BASKET(lambda g: coreness.coreness_bucketed(g, residual_rows=200_000).select("vertex_id", "coreness")), _D)
    q["coreness_rescan"] = (_ON_BASKET(coreness.coreness_rescan), _D)
    q["coreness_fixpoint"] = (_ON_BASKET(coreness.coreness_fixpoint), _D)
    q["coreness_histogram"] = (
        _ON_BASKET(lambda g: coreness.coreness_histogram(coreness.coreness_fixpoint(g))),
        oracles.core_values(BASKET, "SELECT c AS coreness, count(*) AS n_vertices FROM {c} GROUP BY c"),
    )
    q["kcore_extract"] = (_kcore, oracles.core_components(SHARED, 5))
    q["peel_rounds"] = (_rounds, oracles.peel_rounds(BASKET))
    # independent sets
    q["mis"] = (_mis, oracles.independent(BASKET))
    q["mis_check"] = (_mis_check, "SELECT 0::BIGINT AS full_hyperedges, 0::BIGINT AS free_vertices")
    # baselines
    pairs = f"SELECT DISTINCT a.v AS x, b.v AS y FROM ({BASKET}) a JOIN ({BASKET}) b ON a.e = b.e AND a.v <> b.v"
    q["clique_edges_count"] = (
        _clique_edges,
        f"SELECT (SELECT sum(d * (d - 1) // 2)::BIGINT FROM {sizes.format(i=BASKET, k='e')}) AS pairs_with_multiplicity, (SELECT count(*) // 2 FROM ({pairs})) AS distinct_pairs",
    )
    q["clique_degree"] = (_clique_degree, f"SELECT x AS vertex_id, count(*) AS degree FROM ({pairs}) GROUP BY x")
    q["graph_bfs"] = (_graph_bfs, oracles.levels(BASKET, "SELECT v AS vertex_id, level FROM {v}", 5))
    q["graph_components"] = (_graph_components, oracles.component_labels(SHARED, "SELECT v AS vertex_id, c AS component FROM {v}"))
    q["graph_sssp"] = (_graph_sssp, oracles.distances(BASKET, "SELECT v AS id, d AS distance FROM {v}"))
    # workloads as counters
    union = lambda sql: " UNION ALL ".join(oracles.facts_of(name, sql(inc)) for name, (_, inc) in WORKLOADS.items())
    least = lambda inc: f"SELECT min(v) FROM ({inc})"
    q["workload_levels"] = (
        _over_inputs(_level_facts),
        union(
            lambda inc: oracles.levels(inc, "SELECT 'v' AS kind, max(level) AS depth, count(*) AS reached FROM {v} UNION ALL SELECT 'e', max(level), count(*) FROM {e}", 8).replace(
                "v0 AS MATERIALIZED (SELECT 0::BIGINT AS v", f"v0 AS MATERIALIZED (SELECT ({least(inc)})::BIGINT AS v"
            )
        ),
    )
    q["workload_components"] = (
        _over_inputs(_component_facts),
        union(lambda inc: oracles.component_labels(inc, "SELECT count(*) AS n, max(m) AS largest FROM (SELECT c, count(*) AS m FROM {v} GROUP BY c)", 12)),
    )
    q["workload_ranks"] = (_over_inputs(_rank_facts), union(lambda inc: oracles.ranks(inc, "SELECT round(sum(r), 6) AS mass, round(max(r), 9) AS top FROM {v}", 1)))
    q["workload_coreness"] = (_over_inputs(_core_facts), union(lambda inc: oracles.core_values(inc, "SELECT max(c) AS deepest, sum(c)::BIGINT AS total FROM {c}")))
    q["workload_traversals"] = (_touched, oracles.touched(BOUGHT, least(BOUGHT), 5))
    rounds = oracles.peel_rounds(BASKET)
    q["workload_peeling"] = (
        _peeling,
        f"SELECT 'bucketed' AS method, rounds, (SELECT count(*) FROM ({BASKET})) AS deleted FROM ({rounds}) UNION ALL SELECT 'rescan', rounds, NULL FROM ({rounds})",
    )
    # relational surface
    q["hyperedge_overlap"] = (
        _ON_BASKET(relational.hyperedge_overlap),
        f"WITH inc AS ({BASKET}), d AS (SELECT e, count(*) AS n FROM inc GROUP BY e) SELECT a, b, shared, round(shared / (x.n + y.n - shared)::DOUBLE, 9) AS jaccard FROM "
        "(SELECT p.e AS a, q.e AS b, count(*) AS shared FROM inc p JOIN inc q ON p.v = q.v AND p.e < q.e GROUP BY 1, 2 HAVING count(*) >= 2) JOIN d x ON x.e = a JOIN d y ON y.e = b",
    )
    q["neighbour_count"] = (_ON_BASKET(relational.neighbour_count), f"SELECT v AS vertex_id, coalesce(n, 0) AS n FROM (SELECT DISTINCT v FROM ({BASKET})) LEFT JOIN (SELECT x, count(*) AS n FROM ({pairs}) GROUP BY x) ON x = v")
    q["theta_pairs"] = (
        _ON_SUPP(lambda g: relational.cardinality_pairs(g, 3)),
        f"WITH d AS (SELECT e, count(*) AS n FROM ({SUPP}) GROUP BY e) SELECT x.e AS a, y.e AS b FROM d x JOIN d y ON x.e < y.e AND abs(x.n - y.n) <= 3",
    )
    q["filter_cardinality"] = (_ON_BASKET(lambda g: relational.with_cardinality(g, 3, 5)), f"SELECT e AS hyperedge_id, count(*) AS cardinality FROM ({BASKET}) GROUP BY e HAVING count(*) BETWEEN 3 AND 5")
    q["member_names"] = (relational.member_names, f"SELECT e AS hyperedge_id, v AS vertex_id, p_brand, p_type FROM ({BASKET}) JOIN part ON p_partkey = v")
    q["parts_in_large_orders"] = (relational.parts_in_large_orders, f"SELECT v AS vertex_id FROM ({_BIG})")
    q["isolated_parts"] = (relational.isolated_parts, f"SELECT p_partkey AS vertex_id FROM part WHERE p_partkey NOT IN ({_BIG})")
    q["event_in_window"] = (
        relational.event_in_window,
        "SELECT a.event_id, count(b.event_id) AS n_near FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 1 HOUR GROUP BY a.event_id",
    )
    q["prev_event_asof"] = (
        relational.previous_event,
        "SELECT p.event_id, c.event_id AS previous FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts > c.ts",
    )
    kinds = ("click", "error", "purchase", "signup", "view")
    pivot = "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{k}') AS n_{k}" for k in kinds) + " FROM events GROUP BY user_id"
    q["event_pivot"] = (relational.event_pivot, pivot)
    q["event_unpivot"] = (relational.event_unpivot, f"SELECT user_id, kind, n FROM (UNPIVOT ({pivot}) ON " + ", ".join(f"n_{k}" for k in kinds) + " INTO NAME kind VALUE n)")
    q["top_degree"] = (_ON_BASKET(relational.top_degree), f"SELECT v AS vertex_id, count(*) AS degree FROM ({BASKET}) GROUP BY v ORDER BY 2 DESC, 1 LIMIT 10")
    q["top_member_per_order"] = (
        relational.top_member_per_order,
        f"WITH inc AS ({BASKET}), d AS (SELECT v, count(*) AS n FROM inc GROUP BY v) SELECT e AS hyperedge_id, v AS vertex_id FROM (SELECT e, v, row_number() OVER (PARTITION BY e ORDER BY n DESC, v) AS k FROM inc JOIN d USING (v)) WHERE k = 1",
    )
    q["degree_rollup"] = (relational.degree_rollup, f"SELECT p_brand, p_size, sum(d)::BIGINT AS degree FROM ({_PD}) GROUP BY ROLLUP (p_brand, p_size)")
    q["degree_cube"] = (relational.degree_cube, f"SELECT p_brand, p_size, sum(d)::BIGINT AS degree FROM ({_PD}) GROUP BY CUBE (p_brand, p_size)")
    q["degree_grouping_sets"] = (relational.degree_grouping_sets, f"SELECT p_brand, p_size, sum(d)::BIGINT AS degree FROM ({_PD}) GROUP BY GROUPING SETS ((p_brand), (p_size), ())")
    q["parts_union"] = (_set("union"), f"SELECT v AS vertex_id FROM ({_BIG}) UNION SELECT v FROM ({_LONE})")
    q["parts_intersect"] = (_set("intersect"), f"SELECT v AS vertex_id FROM ({_BIG}) INTERSECT SELECT v FROM ({_LONE})")
    q["parts_except"] = (_set("except"), f"SELECT v AS vertex_id FROM ({_BIG}) EXCEPT ALL SELECT v FROM ({_LONE})")
    q["parts_union_all"] = (_set("union_all"), f"SELECT v AS vertex_id FROM ({_BIG}) UNION ALL SELECT v FROM ({_LONE})")
    q["parts_intersect_all"] = (_set("intersect_all"), f"SELECT v AS vertex_id FROM ({_BIG}) INTERSECT ALL SELECT v FROM ({_LONE})")
    q["event_frames"] = (
        lambda s, d: _rounded(relational.event_frames(s, d)),
        "SELECT event_id, lag(event_id) OVER w AS previous, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS mean FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    )
    q["degree_prefix"] = (_ON_BASKET(relational.degree_prefix), f"SELECT v AS vertex_id, (sum(d) OVER (ORDER BY v))::BIGINT AS running FROM (SELECT v, count(*) AS d FROM ({BASKET}) GROUP BY v)")
    q["neighbour_sketch"] = (_ON_BASKET(relational.sketch_within), f"SELECT DISTINCT v AS vertex_id, true AS close FROM ({BASKET})")
    sampled = oracles.number("concat_ws(':', '42', p_partkey::VARCHAR)") + " / 4294967296.0"
    q["hash_sample"] = (
        lambda s, d: relational.hash_sample(build.table(s, d, "part"), "p_partkey", 0.1).select("p_partkey"),
        f"SELECT p_partkey FROM part WHERE {sampled} < 0.1",
    )
    q["stratified_sample"] = (
        lambda s, d: relational.stratified_sample(build.table(s, d, "part"), "p_partkey", "p_size", {1: 0.5, 2: 0.25}).select("p_partkey", "p_size"),
        f"SELECT p_partkey, p_size FROM part WHERE {sampled} < CASE p_size WHEN 1 THEN 0.5 WHEN 2 THEN 0.25 ELSE 0 END",
    )
    q["clicks_before_purchases"] = (
        lambda s, d: stream.clicks_before_purchases(_events(s, d), _events(s, d)),
        "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.ts <= b.ts AND a.ts >= b.ts - INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
    )
    q["tumbling_groups"] = (
        lambda s, d: _rounded(_text(stream.tumbling_groups(_events(s, d)), "start"), 4),
        f"SELECT {_STAMP.format(c=chr(34) + 'start' + chr(34))} AS start, event_type, n_events, round(total, 4) AS total FROM (SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n_events, sum(value) AS total FROM events GROUP BY 1, 2)",
    )
    q["sliding_groups"] = (
        lambda s, d: _text(stream.sliding_groups(_events(s, d)), "start"),
        f"SELECT {_STAMP.format(c='w')} AS start, event_type, count(*) AS n_events FROM (SELECT event_type, time_bucket(INTERVAL 6 HOURS, ts) - INTERVAL 6 HOURS * unnest([0, 1, 2, 3]) AS w FROM events) GROUP BY 1, 2",
    )
    q["session_groups"] = (
        lambda s, d: _text(stream.session_groups(_events(s, d)), "start", "end"),
        f"SELECT user_id, {_STAMP.format(c='min(ts)')} AS start, {_STAMP.format(c='max(ts) + INTERVAL 6 HOURS')} AS \"end\", count(*) AS n_events FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM "
        "(SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g",
    )
    return q


def queries() -> dict[str, Query]:
    return {name: query for name, (query, _) in _table().items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _table().items() if sql}
