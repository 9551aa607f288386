"""Small hypergraphs and brute force on them."""

import random
from collections import deque
from itertools import product

from incidence_engine.sources.build import from_incidence

FIG1 = {0: {0, 1, 2}, 1: {1, 2, 3}, 2: {0, 3}}
DIRECTED = {0: ({0}, {1, 2}), 1: ({1, 2}, {3}), 2: ({3, 4}, {5})}


def undirected(spark, edges, vertices=None, weights=None):
    rows = [(e, v, "both") for e, members in edges.items() for v in members]
    frame = spark.createDataFrame(rows, "hyperedge_id long, vertex_id long, role string")
    side = spark.createDataFrame([(v,) for v in vertices], "vertex_id long") if vertices is not None else None
    w = spark.createDataFrame([(e, float(x)) for e, x in weights.items()], "hyperedge_id long, weight double") if weights else None
    return from_incidence(frame, side, w)


def directed(spark, edges, vertices=None, weights=None):
    rows = [(e, v, role) for e, sides in edges.items() for role, side in zip(("in", "out"), sides) for v in side]
    frame = spark.createDataFrame(rows, "hyperedge_id long, vertex_id long, role string")
    side = spark.createDataFrame([(v,) for v in vertices], "vertex_id long") if vertices is not None else None
    w = spark.createDataFrame([(e, float(x)) for e, x in weights.items()], "hyperedge_id long, weight double") if weights else None
    return from_incidence(frame, side, w)


def random_edges(seed, vertices=9, hyperedges=8, largest=4):
    draw = random.Random(seed)
    return {e: set(draw.sample(range(vertices), draw.randint(1, largest))) for e in range(hyperedges)}


def both(edges):
    return {e: (m, m) for e, m in edges.items()}


def levels(edges, source):
    """Levels of vertices and hyperedges for {e: (in, out)}."""
    v, e, queue = {source: 0}, {}, deque([source])
    while queue:
        x = queue.popleft()
        for k, (feeds, reached) in edges.items():
            if x in feeds and k not in e:
                e[k] = v[x] + 1
                for y in reached:
                    if y not in v:
                        v[y] = v[x] + 1
                        queue.append(y)
    return v, e


def path_counts(edges, source):
    v, _ = levels(edges, source)
    count = {source: 1}
    for y in sorted(v, key=v.get):
        if y != source:
            count[y] = sum(count[x] for feeds, reached in edges.values() if y in reached for x in feeds if v.get(x, -9) == v[y] - 1)
    return v, count


def betweenness(edges, vertices):
    facts = {s: path_counts(edges, s) for s in vertices}
    score = dict.fromkeys(vertices, 0.0)
    for s, t, m in product(vertices, repeat=3):
        if len({s, t, m}) == 3 and t in facts[s][0] and m in facts[s][0] and t in facts[m][0]:
            if facts[s][0][m] + facts[m][0][t] == facts[s][0][t]:
                score[m] += facts[s][1][m] * facts[m][1][t] / facts[s][1][t]
    return score


def coreness(edges, vertices):
    live, left, out, k = {e: set(m) for e, m in edges.items()}, set(vertices), {}, 0
    while left:
        gone = {v for v in left if sum(v in m for m in live.values()) <= k}
        if not gone:
            k += 1
            continue
        out |= dict.fromkeys(gone, k)
        left -= gone
        live = {e: m for e, m in live.items() if not m & gone}
    return out


def components(edges, vertices):
    label = {v: v for v in vertices}
    changed = True
    while changed:
        changed = False
        for m in edges.values():
            low = min(label[v] for v in m)
            for v in m:
                if label[v] != low:
                    label[v], changed = low, True
    return label


def distances(edges, weights, source):
    v, e = {source: 0.0}, {}
    for _ in range(len(edges) * 4 + 4):
        for k, (feeds, reached) in edges.items():
            known = [v[x] for x in feeds if x in v]
            if known:
                e[k] = min(known) + weights[k]
                for y in reached:
                    v[y] = min(v.get(y, float("inf")), e[k])
    return v, e
