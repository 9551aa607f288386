"""SimHash fingerprints and the groups that near fingerprints link.

Fingerprints. Each word shingle's 64-bit hash votes on every bit; a bit is set where more than half
of the hashes have it. Whole texts are hashed in Arrow batches in one pass over the scan.

Links by multi-index hashing. The 64 bits are cut into segments with search radii r_i chosen so
that the sum of (r_i + 1) exceeds the distance: by the pigeonhole principle, two fingerprints
within the distance agree to within r_i in some segment i. Each fingerprint looks up the small
Hamming ball around each of its segments in the table of that segment; whole distances are then
verified. A ball is walked from one side only, the end whose lowest differing bit is 0.

Copies never meet each other: equal fingerprints are one row, so a group of any number of copies costs
one probe. Groups are connected components over distinct fingerprints.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate, combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from incidence_engine.llm.common import table, text_or_empty, written
from incidence_engine.llm.components import connected_components
from incidence_engine.shipping import ship_package

BITS = 64


def simhash(text: str, words: int = 3, seed: int = 42) -> int:
    """The fingerprint as a signed 64-bit integer; 0 for a text without words.

    Words are split at ASCII white space after A-Z are lower-cased; fewer words than a shingle holds form
    one shingle.
    """
    import numpy as np
    from xxhash import xxh64_digest

    parts = text.encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return 0
    body = b" ".join(parts)
    if len(parts) <= words:
        digests = xxh64_digest(body, seed)
    else:
        after = list(accumulate(map(len, parts), lambda end, size: end + 1 + size))
        starts = [0, *(end + 1 for end in after)]
        digests = b"".join([xxh64_digest(body[s:e], seed) for s, e in zip(starts, after[words - 1 :])])
    votes = np.unpackbits(np.frombuffer(digests, np.uint8).reshape(-1, 8), axis=1)
    n = len(votes)
    kind = np.uint8 if n < 256 else np.uint16 if n < 65536 else np.int64
    bits = votes.sum(axis=0, dtype=kind).astype(np.int64) * 2 > n
    return int(np.packbits(bits).view(">i8")[0])


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", words: int = 3, seed: int = 42) -> DataFrame:
    """(key, fingerprint long), one row per row of ``docs``; a null text is an empty one."""
    ship_package(docs.sparkSession)
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            prints = pa.array([simhash(body.as_py(), words, seed) for body in batch.column(1)], type=pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), prints], names=[key, "fingerprint"])

    return docs.select(F.col(key), text_or_empty(text).alias("__text")).mapInArrow(
        run, f"`{key}` {kind}, fingerprint long"
    )


def radii(distance: int, segments: int) -> list[int]:
    """Search radius of each segment, as even as possible; -1: the segment needs no table."""
    each, more = divmod(distance + 1, segments)
    return [each - 1 + (i < more) for i in range(segments)]


def _layout(segments: int) -> list[tuple[int, int]]:
    """(lowest bit, width) of each segment."""
    each, more = divmod(BITS, segments)
    widths = [each + (i < more) for i in range(segments)]
    return [(sum(widths[:i]), width) for i, width in enumerate(widths)]


def _signed(bits: int) -> int:
    return bits - (1 << BITS) if bits >> (BITS - 1) else bits


def near_pairs(distinct: DataFrame, distance: int = 2, segments: int = 2) -> DataFrame:
    """(a, b): all pairs a < b of the distinct ``fingerprint`` values at most ``distance`` bits apart."""
    stored, probes = [], []
    for i, ((low, width), radius) in enumerate(zip(_layout(segments), radii(distance, segments))):
        if radius < 0:
            continue
        part = F.shiftrightunsigned("fingerprint", low).bitwiseAND(F.lit(_signed((1 << width) - 1)))
        masks = [_signed(sum(1 << bit for bit in bits)) for r in range(radius + 1) for bits in combinations(range(width), r)]
        stored.append(F.struct(F.lit(i).alias("table"), part.alias("part"), F.lit(0).cast("long").alias("mask")))
        probes += [
            F.struct(F.lit(i).alias("table"), part.bitwiseXOR(F.lit(mask)).alias("part"), F.lit(mask).cast("long").alias("mask"))
            for mask in masks
        ]
    held = distinct.select(F.col("fingerprint").alias("b"), F.explode(F.array(*stored)).alias("s"))
    asked = distinct.select(F.col("fingerprint").alias("a"), F.explode(F.array(*probes)).alias("p"))
    # a ball of radius r around one end holds the other end, so half of the one-sided probes suffice:
    # those that set a lowest differing bit which is 0 at the asker
    asked = asked.where((F.col("p.mask") == 0) | (F.col("p.part").bitwiseAND(F.col("p.mask").bitwiseAND(-F.col("p.mask"))) != 0))
    held = held.select("b", F.col("s.table").alias("table"), F.col("s.part").alias("part"))
    asked = asked.select("a", F.col("p.table").alias("table"), F.col("p.part").alias("part"), "p.mask")
    apart = F.bit_count(F.col("a").bitwiseXOR(F.col("b")))
    once = (F.col("mask") != 0) | (F.col("a") < F.col("b"))
    pairs = asked.join(held, ["table", "part"]).where((F.col("a") != F.col("b")) & once & (apart <= distance))
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def near_groups(prints: DataFrame, key: str = "doc_id", distance: int = 2, segments: int = 2) -> DataFrame:
    """(key, fingerprint, component_id): component_id is the smallest key of the linked group.

    ``prints`` is read several times: pass a table. Null keys belong to a group like others but never name it
    while it has another key. Rows that repeat a key stay as they are.
    """
    distinct = prints.groupBy("fingerprint").agg(F.min(key).alias("__least"))
    linked = connected_components(near_pairs(distinct.select("fingerprint"), distance, segments))
    linked = linked.select(F.col("node").alias("fingerprint"), F.col("component").alias("__root"))
    labelled = distinct.join(linked, "fingerprint", "left").withColumn("__root", F.coalesce("__root", "fingerprint"))
    labelled = written(labelled, "prints")
    names = labelled.groupBy("__root").agg(F.min("__least").alias("component_id"))
    labels = labelled.join(names, "__root").select("fingerprint", "component_id")
    return prints.join(labels, "fingerprint").select(key, "fingerprint", "component_id")


def near_duplicate_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op8: every document with its fingerprint and the group of fingerprints within 2 bits."""
    prints = written(fingerprints(table(spark, sf_dir, "documents")), "simhash")
    return near_groups(prints).select(
        "doc_id", F.lpad(F.lower(F.hex("fingerprint")), 16, "0").alias("fingerprint"), "component_id"
    )

