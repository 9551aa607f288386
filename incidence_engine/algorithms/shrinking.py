"""Undirected hypergraphs made smaller without changing betweenness: twins merged and leaves cut, in turns, as each makes more of the other.

Every class has a multiplicity, which counts paths through it, and a weight, which counts the vertices whose paths begin or end there: its own ones and
those of the leaves cut from it. What pairs of vertices add that the smaller hypergraph no longer sees is added when a class is merged or cut:

* twin vertices: nothing, since a shortest path between two of them has no vertex inside;
* twin hyperedges: paths between the weights of two of them have one of their common members inside, each as often;
* a hyperedge left with one class of members: paths between its weight and all others outside that class have one vertex of the class inside;
* a vertex in one hyperedge: nothing, since it lies inside no shortest path that is not counted yet.
"""

from __future__ import annotations

import numpy as np


def _twins(own, other, n_own: int, n_other: int):
    """Smallest element of each element's class; elements without memberships are their own. Sets are told apart by their size and 128 bits of hash."""
    salt = np.random.default_rng(42).integers(0, 2**64, size=(2, n_other), dtype=np.uint64)
    least = np.arange(n_own)
    order = np.argsort(own, kind="stable")
    first = np.flatnonzero(np.diff(own[order], prepend=-1))
    if not len(first):
        return least
    present = own[order][first]
    a, b = (np.bitwise_xor.reduceat(s[other[order]], first) for s in salt)
    n = np.diff(np.append(first, len(own)))
    by = np.lexsort((present, n, b, a))
    begins = np.ones(len(by), bool)
    begins[1:] = (np.diff(a[by]) != 0) | (np.diff(b[by]) != 0) | (np.diff(n[by]) != 0)
    least[present[by]] = present[by][begins][np.cumsum(begins) - 1]
    return least


def shrink(edge, vertex, c, m, component) -> dict:
    """Memberships as numbers of hyperedge and vertex, both from 0; ``c`` and ``m``: multiplicities by hyperedge and by vertex; ``component`` by vertex, from 0.

    Returns what is left: ``edge`` and ``vertex`` of the memberships in the same numbers, ``c``, ``m``, ``w_e`` and ``w_v``; and for each vertex its ``score``
    so far and ``at``, the vertex whose further score is its own as well, or -1.
    """
    c, m = c.astype(float), m.astype(float)
    w_e, w_v, score = np.zeros(len(c)), m.copy(), np.zeros(len(m))
    total = np.bincount(component, m)[component]
    merged = []

    def merge_vertices(edge, vertex):
        least = _twins(vertex, edge, len(m), len(c))
        gone = np.flatnonzero(least != np.arange(len(m)))
        into = least[gone]
        np.add.at(m, into, m[gone])
        np.add.at(w_v, into, w_v[gone])
        score[gone] -= score[into]  # what the class has by now is not theirs
        merged.append((gone, into))
        keep = least[vertex] == vertex
        return edge[keep], vertex[keep]

    def merge_hyperedges(edge, vertex):
        least = _twins(edge, vertex, len(c), len(m))
        sums, squares = np.bincount(least, w_e, len(c)), np.bincount(least, w_e**2, len(c))
        between = np.where(np.bincount(least, minlength=len(c)) > 1, sums**2 - squares, 0)
        c[:], w_e[:] = np.bincount(least, c, len(c)), sums
        keep = least[edge] == edge
        edge, vertex = edge[keep], vertex[keep]
        np.add.at(score, vertex, between[edge] / np.maximum(np.bincount(edge, m[vertex], len(c)), 1)[edge])
        return edge, vertex

    while len(edge):
        size = len(edge)
        edge, vertex = merge_hyperedges(*merge_vertices(edge, vertex))
        leaf = np.bincount(edge, minlength=len(c))[edge] == 1
        e, v = edge[leaf], vertex[leaf]  # one for a vertex, as two would be twins
        score[v] += 2 * w_e[e] * (total[v] - w_e[e] - w_v[v]) / m[v]
        w_v[v] += w_e[e]
        edge, vertex = merge_vertices(edge[~leaf], vertex[~leaf])
        leaf = np.bincount(vertex, minlength=len(m))[vertex] == 1
        w_e[edge[leaf]] += w_v[vertex[leaf]]  # one for a hyperedge
        edge, vertex = edge[~leaf], vertex[~leaf]
        if size - len(edge) <= size // 100:
            break
    at = np.full(len(m), -1)
    at[vertex] = vertex
    for gone, into in reversed(merged):
        score[gone] += score[into]
        at[gone] = at[into]
    return {"edge": edge, "vertex": vertex, "c": c, "m": m, "w_e": w_e, "w_v": w_v, "score": score, "at": at}
