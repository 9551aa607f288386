"""Embedding near-duplicates by spherical-cap filters from random product codes.

A filter is a direction; a vector belongs to it when their inner product reaches a threshold (its
spherical cap). Directions are product codes: each of ``BLOCKS`` blocks of coordinates (after a random
rotation) has its own small code of unit vectors, and a filter takes one word of each, so that
size**BLOCKS directions need no storage and a vector is list-decoded to all filters it exceeds by merging
sorted block scores. Close vectors share filters with high probability; those that share one
are compared exactly, in double precision, filter by filter, as matrix products.

* Equal vectors are one row with a multiplicity: copies are counted, never paired.
* A pair that shares several filters counts at the smallest of them only, which each side can tell
  from the filter lists the rows carry: no pair list is written or deduplicated.
* A filter with more than ``block`` members is cut into chunks that are compared chunk by chunk in
  separate tasks: nothing is capped, and no task holds more than two chunks.
* What leaves a comparison is one row per member (its links and its group's root), not the pairs.

The number of filters grows with the number of vectors so that a filter's expected membership stays
the same.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import groupby
from statistics import NormalDist

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.llm.common import table, written
from incidence_engine.llm.components import connected_components
from incidence_engine.shipping import ship_package

BLOCKS = 4
_codes: dict = {}


def _code(dim: int, size: int, seed: int):
    """(rotation, code): an orthonormal matrix and BLOCKS x size x width unit block words."""
    import numpy as np

    key = (dim, size, seed)
    if key not in _codes:
        draw = np.random.default_rng([seed, dim, size])
        width = -(-dim // BLOCKS)
        rotation = np.zeros((dim, width * BLOCKS))
        rotation[:, :dim] = np.linalg.qr(draw.standard_normal((dim, dim)))[0]
        words = draw.standard_normal((BLOCKS, size, width))
        _codes.clear()
        _codes[key] = rotation, words / np.linalg.norm(words, axis=2, keepdims=True)
    return _codes[key]


def decode(unit, size: int, threshold: float, least: int, seed: int) -> list:
    """For each row of ``unit``: the ascending ids of all filters whose inner product reaches ``threshold``.

    A row with fewer than ``least`` such filters gets a lower threshold of its own.
    """
    import numpy as np

    rotation, words = _code(unit.shape[1], size, seed)
    turned = unit @ rotation
    width = words.shape[2]
    scores = [turned[:, b * width : (b + 1) * width] @ words[b].T for b in range(BLOCKS)]
    left = (scores[0][:, :, None] + scores[1][:, None, :]).reshape(len(unit), -1)
    right = (scores[2][:, :, None] + scores[3][:, None, :]).reshape(len(unit), -1)
    order = np.argsort(right, axis=1)
    right = np.take_along_axis(right, order, axis=1)
    need = threshold * math.sqrt(BLOCKS)
    out, cells = [], right.shape[1]
    for row in range(len(unit)):
        bar = need
        while True:
            heads = np.flatnonzero(left[row] >= bar - right[row, -1])
            first = np.searchsorted(right[row], bar - left[row, heads])
            counts = cells - first
            total = int(counts.sum())
            if total >= min(least, cells * cells):
                break
            bar -= 0.05 * abs(need) + 1e-3
        at = np.arange(total) - np.repeat(np.cumsum(counts) - counts, counts) + np.repeat(first, counts)
        out.append(np.sort(np.repeat(heads, counts) * cells + order[row, at]))
    return out


def _unit(rows):
    import numpy as np

    scaled = rows / np.abs(rows).max(axis=1, keepdims=True)
    return scaled / np.linalg.norm(scaled, axis=1, keepdims=True)


def filter_plan(vectors: int, dim: int, lists: float, members: float) -> tuple[int, float]:
    """(code size, threshold) for about ``lists`` filters a vector and ``members`` vectors a filter."""
    share = min(0.05, members / max(vectors, 1))
    size = max(2, math.ceil((lists / share) ** (1 / BLOCKS)))
    return size, NormalDist().inv_cdf(1 - share) / math.sqrt(dim)


def _compare(rows: dict, f: int, lo: int, hi: int, cosine: float) -> tuple:
    """Links that filter ``f`` owns and the component root of each member, for one chunk pair."""
    import numpy as np

    vectors, nodes, copies, chunk, lists = rows["vec"], rows["node"], rows["copies"], rows["chunk"], rows["filters"]
    g = len(nodes)
    links = np.zeros(g, dtype=np.int64)
    near = vectors @ vectors.T >= cosine
    np.fill_diagonal(near, False)
    if lo != hi:
        near &= chunk[:, None] != chunk[None, :]
    if not near.any():
        return links, nodes
    # pairs that share a smaller filter are counted there: membership in those filters, as products
    owner = np.repeat(np.arange(g), [len(x) for x in lists])
    ids = np.concatenate(lists)
    owner, ids = owner[ids < f], ids[ids < f]
    _, column, times = np.unique(ids, return_inverse=True, return_counts=True)
    shared = times[column] > 1
    owner, column = owner[shared], column[shared]
    order = np.argsort(-times)
    rank = np.empty_like(order)
    rank[order] = np.arange(len(order))
    column = rank[column]
    fresh = near.copy()
    for low in range(0, int((times > 1).sum()), 256):
        here = (column >= low) & (column < low + 256)
        member = np.zeros((g, 256), dtype=np.float32)
        member[owner[here], column[here] - low] = 1
        fresh &= member @ member.T == 0
        if not fresh.any():
            break
    links = fresh @ copies
    root = nodes.copy()
    far = np.iinfo(np.int64).max
    while True:
        best = np.minimum(root, np.where(near, root[None, :], far).min(axis=1))
        if (best == root).all():
            return links, root
        root = best


def near_vectors(
    vectors: DataFrame,
    key: str = "vec_id",
    vector: str = "embedding",
    cosine: float = 0.95,
    lists: float = 16.0,
    members: float = 12.0,
    least: int = 8,
    block: int = 2000,
    seed: int = 7,
) -> DataFrame:
    """(key, n_links, component_id, kept), one row per row of ``vectors``.

    Null, zero and non-finite vectors, those with null components and rows without a key link with
    nothing; such a row is its own component. Vectors of different lengths do not link. Rows that repeat a vector link
    with each other. Other columns are ignored.
    """
    spark = vectors.sparkSession
    ship_package(spark)
    kind = vectors.schema[key].dataType.simpleString()
    # components keep their precision: single ones travel as such, all others as doubles
    single = vectors.schema[vector].dataType.simpleString() == "array<float>"
    code = "<f4" if single else "<f8"
    source = vectors.select(F.col(key), F.col(vector).cast("array<float>" if single else "array<double>").alias("__v"))
    sound = F.forall("__v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    usable = F.coalesce(F.col(key).isNotNull() & sound & F.exists("__v", lambda x: x != 0), F.lit(False))
    distinct = source.where(usable).groupBy("__v").agg(F.min(key).alias("least"), F.count(F.lit(1)).alias("copies"))
    reps = written(distinct.withColumn("node", F.monotonically_increasing_id()), "vectors")
    shape = reps.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("__v")).alias("dim")).first()
    size, threshold = filter_plan(shape["n"], shape["dim"] or 1, lists, members)

    def listed(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        names = ["dim", "filter", "node", "copies", "vec", "filters"]
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                sizes = np.array([len(x) for x in part.column(0)])
                for dim in np.unique(sizes).tolist():
                    rows = np.flatnonzero(sizes == dim)
                    raw = np.array([part.column(0)[r].as_py() for r in rows.tolist()], dtype=np.float64)
                    found = decode(_unit(raw), size, threshold, least, seed)
                    times = [len(x) for x in found]
                    flat = np.repeat(rows, times)
                    bodies = [row.tobytes() for row in raw.astype(code)]
                    own = [x.astype(np.int64).tobytes() for x in found]
                    yield pa.RecordBatch.from_arrays(
                        [
                            pa.array(np.full(len(flat), dim, dtype=np.int32)),
                            pa.array(np.concatenate(found).astype(np.int64)),
                            part.column(2).take(pa.array(flat)),
                            part.column(1).take(pa.array(flat)),
                            pa.array([b for b, t in zip(bodies, times) for _ in range(t)], type=pa.binary()),
                            pa.array([b for b, t in zip(own, times) for _ in range(t)], type=pa.binary()),
                        ],
                        names=names,
                    )

    def compared(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        def rows() -> Iterator:
            for batch in batches:
                cols = [c.to_pylist() for c in batch.columns]
                yield from zip(*cols)

        nodes, links, roots = [], [], []

        def flush() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate(x).astype(np.int64)) for x in (nodes, links, roots)], names=["node", "links", "root"]
            )
            for x in (nodes, links, roots):
                x.clear()
            return out

        for (dim, f, lo, hi), members_of in groupby(rows(), key=lambda r: r[:4]):
            got = list(members_of)
            if len(got) < 2:
                continue
            part = {
                "node": np.array([r[4] for r in got], dtype=np.int64),
                "copies": np.array([r[5] for r in got], dtype=np.int64),
                "vec": _unit(np.array([np.frombuffer(r[6], dtype=code) for r in got], dtype=np.float64)),
                "filters": [np.frombuffer(r[7], dtype=np.int64) for r in got],
                "chunk": np.array([r[8] for r in got]),
            }
            counted, root = _compare(part, f, lo, hi, cosine)
            keep = (counted > 0) | (root != part["node"])
            if keep.any():
                nodes.append(part["node"][keep]), links.append(counted[keep]), roots.append(root[keep])
                if sum(map(len, nodes)) > 50_000:
                    yield flush()
        if nodes:
            yield flush()

    # decoded once; sizes of filters decide whether one must be cut into chunks
    members_of = written(
        reps.select("__v", "copies", "node").mapInArrow(
            listed, "dim int, filter long, node long, copies long, vec binary, filters binary"
        ),
        "filters",
    )
    sizes = members_of.groupBy("dim", "filter").agg(F.count(F.lit(1)).alias("n")).where(f"n > {block}")
    cut = members_of.join(sizes, ["dim", "filter"], "left")
    chunks = F.ceil(F.coalesce(F.col("n"), F.lit(1)) / block).cast("int")
    cut = cut.withColumn("chunks", chunks).withColumn("chunk", F.pmod(F.xxhash64("node"), F.col("chunks")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("other")
    dealt = cut.select("dim", "filter", "node", "copies", "vec", "filters", "chunk", other)
    order = ["dim", "filter", "lo", "hi"]
    dealt = dealt.select(
        "dim", "filter", F.least("chunk", "other").alias("lo"), F.greatest("chunk", "other").alias("hi"),
        "node", "copies", "vec", "filters", "chunk",
    )
    found = written(
        dealt.repartition(*order).sortWithinPartitions(*order, "node").mapInArrow(compared, "node long, links long, root long"),
        "links",
    )
    counts = found.groupBy("node").agg(F.sum("links").alias("links"))
    groups = connected_components(found.where("node <> root").select(F.col("node").alias("a"), F.col("root").alias("b")))
    groups = groups.select("node", F.col("component").alias("root"))
    labelled = reps.select("node", "least", "copies", "__v").join(groups, "node", "left").join(counts, "node", "left")
    labelled = labelled.withColumn("root", F.coalesce("root", "node"))
    names = labelled.groupBy("root").agg(F.min("least").alias("component_id"))
    labels = labelled.join(names, "root").select(
        F.col("__v").alias("__w"), "component_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links")
    )
    marked = source.withColumn("__u", F.when(usable, F.col("__v")))
    out = marked.join(labels, F.col("__u") == F.col("__w"), "left")
    component = F.coalesce("component_id", F.col(key))
    return out.select(
        F.col(key).cast(kind).alias(key),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
        component.alias("component_id"),
        F.coalesce(F.col(key) == component, F.lit(False)).alias("kept"),
    )


def near_duplicate_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op7: every embedding with its links at cosine 0.95 or more and its component."""
    return near_vectors(table(spark, sf_dir, "embeddings"))
