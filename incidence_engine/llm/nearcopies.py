"""Near copies at a word-shingle similarity, by wide SimHash fingerprints and multi-index hashing.

A 64-bit fingerprint tells near copies from others only at very small distances. Here a text gets ``WORDS`` 64-bit words from the hashes of its
distinct five-word shingles; the share of differing bits falls with the similarity (about 0.15 at a Jaccard similarity of 0.8, 0.25 at 0.5).
Fingerprints name candidates only, with a margin of four standard deviations; what links two texts is the similarity of their
sets of shingles, counted exactly.

Multi-index hashing: the fingerprint's first bits are cut into segments, each with a table. A small Hamming ball around every segment is
looked up: all subsets of a few of the segment's bits, those whose votes were closest, because those are the bits that an edit flips. What meets in a table
is compared over all bits, table cell by table cell, as matrices; a cell with more than ``block`` rows is cut into chunks that are compared in
pairs by separate tasks. A comparison hands on one row per member (the root of its group), never the pairs, so a group of any number of
near copies costs rows in proportion to it. Copies are one row from the start.

Verification: the texts of a group of candidates meet, cut into chunks by rows and by shingles as above, and are linked within a chunk where
they are similar enough; a text is compared only with candidates that no link joins to it yet.

Segments get longer with the number of fingerprints, so that a cell's expected size stays near the same. The number of weak bits follows from
the share of pairs at the similarity that have to meet, ``RECALL``, found by drawing votes for each plan.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import accumulate

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.llm.common import drop_written, small_side, text_or_empty, written
from incidence_engine.llm.components import connected_components
from incidence_engine.shipping import ship_package

WORDS = 4
SHINGLE = 5
SIMILARITY = 0.8
DEVIATIONS = 4
RECALL = 0.995
SHINGLES = 1_000_000  # in a chunk that is verified
_SPREAD = 0x9E3779B97F4A7C15


def farthest(similarity: float) -> int:
    """Differing bits up to which two fingerprints are candidates for ``similarity``: the expected number and ``DEVIATIONS`` standard deviations."""
    from math import acos, pi, sqrt

    bits = 64 * WORDS
    share = acos(min(1.0, 2 * similarity / (1 + similarity))) / pi
    return round(bits * share + DEVIATIONS * sqrt(bits * share * (1 - share)))


def meeting_share(tables: int, bits: int, weak: int, similarity: float = SIMILARITY, shingles: int = 200, pairs: int = 1500) -> float:
    """Share of pairs of texts at ``similarity`` that meet in a cell, by drawing the votes of random shingles."""
    import numpy as np

    draw = np.random.default_rng(1)
    own = round(shingles * (1 - similarity) / (1 + similarity))
    shape = (pairs, tables, bits)
    shared = draw.binomial(shingles - own, 0.5, shape)
    margins = [2 * (shared + draw.binomial(own, 0.5, shape)) - shingles for _ in range(2)]
    apart = (margins[0] > 0) != (margins[1] > 0)
    for margin in margins:
        np.put_along_axis(apart, np.argsort(np.abs(margin), axis=2, kind="stable")[:, :, :weak], False, axis=2)
    return float((~apart.any(axis=2)).any(axis=1).mean())


@lru_cache(maxsize=None)
def ball(tables: int, bits: int) -> int:
    """The fewest weak bits with which ``RECALL`` of the pairs at ``SIMILARITY`` meet."""
    return next(weak for weak in range(3, bits + 1) if meeting_share(tables, bits, weak) >= RECALL)


def table_plan(fingerprints: int) -> tuple[int, int, int]:
    """(tables, bits per table, weak bits per table)."""
    bits = min(24, max(16, (max(fingerprints, 1) - 1).bit_length() - 2))
    tables = min(64 * WORDS // bits, bits // 2)
    return tables, bits, ball(tables, bits)


def shingle_hashes(text: str, seed: int = 42):
    """Sorted 64-bit hashes of a text's distinct shingles, or None for a text without words."""
    import numpy as np
    from xxhash import xxh64_digest

    parts = text.encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return None
    body = b" ".join(parts)
    if len(parts) <= SHINGLE:
        digests = xxh64_digest(body, seed)
    else:
        after = list(accumulate(map(len, parts), lambda end, size: end + 1 + size))
        starts = [0, *(end + 1 for end in after)]
        digests = b"".join([xxh64_digest(body[s:e], seed) for s, e in zip(starts, after[SHINGLE - 1 :])])
    return np.unique(np.frombuffer(digests, ">u8").astype(np.uint64))


def wide_fingerprint(text: str, seed: int = 42):
    """(WORDS unsigned 64-bit integers, closeness of the vote of each bit, shingles), or None for a text without words."""
    import numpy as np

    first = shingle_hashes(text, seed)
    if first is None:
        return None
    votes, n = np.empty(64 * WORDS, dtype=np.int64), len(first)
    kind = np.uint8 if n < 256 else np.uint16 if n < 65536 else np.int64
    for w in range(WORDS):
        h = first
        if w:  # a bijective mixer gives further independent hashes
            h = first + np.uint64(_SPREAD * w % (1 << 64))
            h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
            h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
            h = h ^ (h >> np.uint64(31))
        bits = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        votes[64 * w : 64 * w + 64] = bits.sum(axis=0, dtype=kind)
    margin = 2 * votes - n
    return np.packbits(margin > 0, bitorder="little").view(np.uint64), np.abs(margin), n


def _fingerprints(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(key, w0.., closeness binary, shingles long, text_key long): closeness has a byte per bit of the fingerprint, its rank by how close its vote was."""
    kind = docs.schema[key].dataType.simpleString()
    names = [f"w{i}" for i in range(WORDS)]

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            words = np.zeros((batch.num_rows, WORDS), dtype=np.uint64)
            close, sizes = [], np.zeros(batch.num_rows, dtype=np.int64)
            for row, body in enumerate(batch.column(1)):
                found = wide_fingerprint(body.as_py())
                if found is None:
                    close.append(bytes(64 * WORDS))
                    continue
                words[row], sizes[row] = found[0], found[2]
                close.append(np.argsort(np.argsort(found[1], kind="stable"), kind="stable").astype(np.uint8).tobytes())
            signed = words.view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *[pa.array(np.ascontiguousarray(signed[:, i])) for i in range(WORDS)], pa.array(close, type=pa.binary()),
                 pa.array(sizes), batch.column(2)],
                names=[key, *names, "closeness", "shingles", "text_key"],
            )

    schema = f"`{key}` {kind}, " + ", ".join(f"{n} long" for n in names) + ", closeness binary, shingles long, text_key long"
    return docs.select(F.col(key), text_or_empty(text).alias("__text"), F.xxhash64(text_or_empty(text)).alias("__key")).mapInArrow(run, schema)


def _entries(reps: DataFrame, tables: int, bits: int, most_weak: int) -> DataFrame:
    """(cell, node, w0..): each fingerprint in the cells of its segments' balls."""
    names = [f"w{i}" for i in range(WORDS)]

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            words = np.stack([batch.column(1 + i).to_numpy() for i in range(WORDS)], axis=1)
            flat = np.unpackbits(np.ascontiguousarray(words).view(np.uint8), axis=1, bitorder="little")[:, : tables * bits]
            rank = np.frombuffer(b"".join(batch.column(1 + WORDS).to_pylist()), dtype=np.uint8).reshape(n, -1)[:, : tables * bits]
            flat, rank = flat.reshape(n, tables, bits), rank.reshape(n, tables, bits)
            value = (flat.astype(np.int64) << np.arange(bits)).sum(axis=2)
            weak = np.int64(1) << np.argsort(rank, axis=2, kind="stable")[:, :, :most_weak]
            masks = np.stack([sum(weak[:, :, b] * (m >> b & 1) for b in range(most_weak)) + 0 * value for m in range(1 << most_weak)], axis=2)
            cell = (value[:, :, None] ^ masks) + (np.arange(tables, dtype=np.int64) << 32)[None, :, None]
            times = tables << most_weak
            where = np.repeat(np.arange(n), times)
            yield pa.RecordBatch.from_arrays(
                [pa.array(cell.ravel()), pa.array(batch.column(0).to_numpy()[where]), *[pa.array(words[where, i]) for i in range(WORDS)]],
                names=["cell", "node", *names],
            )

    schema = "cell long, node long, " + ", ".join(f"{n} long" for n in names)
    return reps.select("node", *names, "closeness").mapInArrow(run, schema)


def group_roots(node, words, distance: int):
    """The smallest node of each row's group, rows being linked at up to ``distance`` differing bits."""
    import numpy as np

    apart = np.zeros((len(node), len(node)), dtype=np.uint16)
    for w in range(words.shape[1]):
        apart += np.bitwise_count(words[:, w, None] ^ words[None, :, w])
    near = apart <= distance
    if near.sum() == len(node):
        return node
    root, far = node.copy(), np.iinfo(np.int64).max
    while True:
        best = np.where(near, root[None, :], far).min(axis=1)
        if (best == root).all():
            return root
        root = best


def _compared(dealt: DataFrame, distance: int) -> DataFrame:
    """(node, root) from rows sorted by (cell, lo, hi); groups are handled as they are complete."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        held = None

        def finish(rows) -> pa.RecordBatch:
            keys, node, words = rows
            edges = np.flatnonzero(np.concatenate([[True], (keys[1:] != keys[:-1]).any(axis=1)]))
            ends = np.append(edges[1:], len(node))
            out = [np.empty((0, 2), dtype=np.int64)]
            for a, b in zip(edges[ends - edges > 1].tolist(), ends[ends - edges > 1].tolist()):
                root = group_roots(node[a:b], words[a:b], distance)
                moved = root != node[a:b]
                if moved.any():
                    out.append(np.stack([node[a:b][moved], root[moved]], axis=1))
            pairs = np.unique(np.concatenate(out), axis=0)
            return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["node", "root"])

        for batch in batches:
            if not batch.num_rows:
                continue
            cols = [batch.column(i).to_numpy() for i in range(batch.num_columns)]
            rows = np.stack(cols[:3], axis=1), cols[3], np.stack(cols[4:], axis=1).view(np.uint64)
            if held is not None:
                rows = tuple(np.concatenate(x) for x in zip(held, rows))
            last = np.flatnonzero((rows[0] != rows[0][-1]).any(axis=1))
            cut = int(last[-1]) + 1 if len(last) else 0
            if cut:
                yield finish(tuple(x[:cut] for x in rows))
            held = tuple(x[cut:] for x in rows)
        if held is not None and len(held[1]):
            yield finish(held)

    return dealt.mapInArrow(run, "node long, root long")


def verified_roots(node, words, texts, distance: int, similarity: float):
    """The smallest node of each row's group, rows being linked if their sets of shingles have at least ``similarity``."""
    import numpy as np

    sets = [shingle_hashes(t) for t in texts]
    sizes = np.array([len(s) for s in sets])
    starts = np.cumsum(sizes) - sizes
    ids = np.unique(np.concatenate(sets), return_inverse=True)[1]
    mark = np.zeros(ids.max() + 1, dtype=bool)
    root = node.copy()
    for i in range(len(node) - 1):
        apart = np.bitwise_count(words[i + 1 :] ^ words[i]).sum(axis=1, dtype=np.int64)
        open_ = i + 1 + np.flatnonzero((apart <= distance) & (root[i + 1 :] != root[i]))
        if not len(open_):
            continue
        own = ids[starts[i] : starts[i] + sizes[i]]
        mark[own] = True
        length = sizes[open_]
        ends = np.cumsum(length)
        at = np.arange(ends[-1]) - np.repeat(ends - length, length) + np.repeat(starts[open_], length)
        both = np.add.reduceat(mark[ids[at]].astype(np.int64), ends - length)
        mark[own] = False
        for label in np.unique(root[open_[both >= similarity * (length + sizes[i] - both) - 1e-9]]).tolist():
            low, high = min(label, root[i]), max(label, root[i])
            root[root == high] = low
    return root


def _verified(dealt: DataFrame, distance: int, similarity: float) -> DataFrame:
    """(node, root) from candidates' texts sorted by (component, lo, hi, node); a group is handled as it is complete."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        current, node, words, texts = None, [], [], []

        def finish() -> pa.RecordBatch:
            own = np.array(node, dtype=np.int64)
            root = verified_roots(own, np.array(words, dtype=np.int64).view(np.uint64), texts, distance, similarity)
            moved = root != own
            return pa.RecordBatch.from_arrays([pa.array(own[moved]), pa.array(root[moved])], names=["node", "root"])

        for batch in batches:
            columns = [batch.column(i).to_pylist() for i in range(4 + WORDS)]
            for row, (*place, one) in enumerate(zip(*columns[:4])):
                if place != current:
                    if len(node) > 1:
                        yield finish()
                    current, node, words, texts = place, [], [], []
                if node and node[-1] == one:  # rows repeated in key and text
                    continue
                node.append(one)
                words.append([c[row] for c in columns[4:]])
                texts.append(batch.column(4 + WORDS)[row].as_py())
        if len(node) > 1:
            yield finish()

    return dealt.mapInArrow(run, "node long, root long")


def near_copy_groups(docs: DataFrame, key: str = "doc_id", text: str = "text", similarity: float = SIMILARITY, block: int = 1000) -> DataFrame:
    """(key, group): the smallest key of the texts that links of at least ``similarity`` join, for every row of ``docs``.

    Null and empty texts are equal to each other and to no other text. Keys may repeat; a null key names a group only if it has no other.
    """
    ship_package(docs.sparkSession)
    words = [f"w{i}" for i in range(WORDS)]
    prints = written(_fingerprints(docs, key, text), "prints")
    first = F.min(F.struct(F.col(key).isNull().alias("none"), F.col(key).alias("key"), "text_key"))
    distinct = prints.groupBy(*words).agg(first.alias("first"), F.min("closeness").alias("closeness"), F.max("shingles").alias("shingles"))
    distinct = distinct.select(*words, F.col("first.key").alias("least"), F.col("first.text_key").alias("text_key"), "closeness", "shingles")
    reps = written(distinct.withColumn("node", F.monotonically_increasing_id()), "fingerprints")
    plan = table_plan(reps.count())
    # the fingerprint of texts without words is zero and meets nothing near it
    entries = _entries(reps.where(" or ".join(f"{w} <> 0" for w in words)), *plan)
    sizes = written(entries.groupBy("cell").agg(F.count(F.lit(1)).alias("n")).where(f"n > {block}"), "cells")
    cut = entries.join(small_side(sizes), "cell", "left")
    chunks = F.ceil(F.coalesce(F.col("n"), F.lit(1)) / block).cast("long")
    dealt = _in_chunks(cut.withColumn("chunks", chunks), "cell", words)
    near = written(_compared(dealt, farthest(similarity)).distinct(), "candidates")
    drop_written(sizes)
    loose = written(connected_components(near.select(F.col("node").alias("a"), F.col("root").alias("b"))), "loose")
    members = reps.join(loose, "node").select("component", "node", *words, "least", "text_key", "shingles")
    members = written(members, "members")
    weight = F.greatest(F.count(F.lit(1)) / block, F.sum("shingles") / SHINGLES)
    large = members.groupBy("component").agg(F.ceil(weight).cast("long").alias("chunks")).where("chunks > 1")
    members = members.join(small_side(written(large, "large")), "component", "left").withColumn("chunks", F.coalesce("chunks", F.lit(1).cast("long")))
    texts = docs.select(F.col(key).alias("__key"), text_or_empty(text).alias("__text"))
    same = F.col("__key").eqNullSafe(F.col("least")) & (F.xxhash64("__text") == F.col("text_key"))
    found = texts.join(small_side(written(members, "wanted")), same)
    links = written(_verified(_in_chunks(found, "component", [*words, "__text"]), farthest(similarity), similarity).distinct(), "links")
    groups = connected_components(links.select(F.col("node").alias("a"), F.col("root").alias("b")))
    labelled = reps.select(*words, "least", "node").join(groups, "node", "left").withColumn("root", F.coalesce("component", "node"))
    labelled = written(labelled.select(*words, "least", "root"), "labelled")
    names = labelled.groupBy("root").agg(F.min("least").alias("group"))
    labels = labelled.join(names, "root").select(*words, "group")
    return prints.join(labels, words).select(key, "group")


def _in_chunks(rows: DataFrame, place: str, columns: list[str]) -> DataFrame:
    """(place, lo, hi, node, columns): each row of a place of ``chunks`` chunks in all pairs of chunks that have its own, sorted."""
    cut = rows.withColumn("chunk", F.pmod(F.xxhash64("node"), F.col("chunks")))
    cut = cut.withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)))
    dealt = cut.select(place, F.least("chunk", "other").alias("lo"), F.greatest("chunk", "other").alias("hi"), "node", *columns)
    return dealt.repartition(place, "lo", "hi").sortWithinPartitions(place, "lo", "hi", "node")


def keep_one_per_group(docs: DataFrame, key: str = "doc_id", text: str = "text", similarity: float = SIMILARITY) -> DataFrame:
    """``docs`` with one row of each group of near copies: the one with the smallest key; columns are unchanged.

    A null key stands after all others; among rows with that key the smallest hash of the text stays, and of rows with
    equal key and text one. Texts are fingerprinted once and not shuffled: what is dropped is a table of keys, broadcast if it is small.
    """
    own = F.xxhash64(text_or_empty(text))
    marked = docs.select(F.struct(F.col(key).isNull().alias("none"), F.col(key).alias("key"), own.alias("hash")).alias("doc"), text)
    groups = written(near_copy_groups(marked, "doc", text, similarity), "groups")
    columns = [F.col("doc.key").alias("__key"), F.col("doc.hash").alias("__hash")]
    gone = written(groups.where(F.col("doc") != F.col("group")).select(*columns).distinct(), "gone")
    same = F.col(key).eqNullSafe(F.col("__key")) & (own == F.col("__hash"))
    rest = docs.join(small_side(gone), same, "left_anti")
    # rows repeated in key and text, usually none
    again = groups.groupBy("doc").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*columns)
    again = written(again, "repeated")
    if again.isEmpty():
        return rest
    again = small_side(again)
    once = rest.join(again, same, "left_anti")
    return once.unionByName(rest.join(again, same, "left_semi").dropDuplicates([key, text]))
