"""Weighted rendezvous sharding of records by a stable key, in DataFrame expressions only.

Each (key, shard) pair gets a pseudo-random draw ``u`` in (0, 1) and the score
``weight / -ln(u)``; a record goes to its best-scoring shard. A shard thus receives records in
proportion to its weight, and a change of the shard list moves only the records that the new
shard wins or the removed shard held.

Placement is a narrow projection: no shuffle, no state, the same on every retry. Slots (the
position of a record in its shard) need one pass over small fingerprints of the records.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from incidence_engine.llm.common import table, text_or_empty, written

_MANTISSA = 53


def _score(key: Sequence[Column], shard: int, weight: float, seed: int) -> Column:
    draw = F.xxhash64(*key, F.lit(shard), F.lit(seed)).bitwiseAND(F.lit((1 << _MANTISSA) - 1))
    u = (draw.cast("double") + F.lit(0.5)) / F.lit(float(1 << _MANTISSA))
    # the negated shard breaks ties towards the smaller number
    return F.struct((F.lit(-float(weight)) / F.log(u)).alias("score"), F.lit(-shard).alias("neg"))


def rendezvous_shard(key: Sequence[Column], weights: dict[int, float], seed: int = 0) -> Column:
    """The shard (int) of a key. ``weights``: shard number to positive weight.

    A null key is a key like any other: all its records share one shard.
    """
    if not weights or min(weights.values()) <= 0:
        raise ValueError("each shard needs a positive weight")
    scores = [_score(key, shard, weight, seed) for shard, weight in sorted(weights.items())]
    best = scores[0] if len(scores) == 1 else F.greatest(*scores)
    return (-best["neg"]).cast("int")


def assign_shards(
    df: DataFrame, key: Sequence[str], weights: dict[int, float], seed: int = 0, name: str = "shard"
) -> DataFrame:
    """All rows and columns of ``df`` with their shard; a column called ``name`` is replaced.

    Nulls in the key, repeated rows and empty tables are all allowed: equal keys share a shard.
    """
    return df.withColumn(name, rendezvous_shard([F.col(c) for c in key], weights, seed))


def with_slots(df: DataFrame, shard: str = "shard", slot: str = "slot", buckets: int = 1024) -> DataFrame:
    """Number the rows of each shard 0, 1, 2, ... without a gap.

    Equal rows are interchangeable, so they are counted first and expanded last; a key that holds
    a third of all rows costs one aggregated row per map task. Distinct rows are dealt by hash into
    ``buckets`` per shard; the at most shards x buckets bucket totals are what is broadcast, so its
    size does not depend on the input.
    """
    columns = df.columns
    spread = F.pmod(F.xxhash64(*[F.col(c) for c in columns]), F.lit(buckets)).cast("int")
    counted = df.groupBy(*columns).agg(F.count(F.lit(1)).alias("__n")).withColumn("__bucket", spread)
    totals = counted.groupBy(shard, "__bucket").agg(F.sum("__n").alias("__total"))
    before = Window.partitionBy(shard).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    bases = totals.select(
        F.col(shard).alias("__shard"),
        F.col("__bucket").alias("__b"),
        F.coalesce(F.sum("__total").over(before), F.lit(0)).alias("__base"),
    )
    inside = (
        Window.partitionBy(shard, "__bucket").orderBy(*columns).rowsBetween(Window.unboundedPreceding, -1)
    )
    placed = counted.withColumn("__in", F.coalesce(F.sum("__n").over(inside), F.lit(0)))
    joined = placed.join(
        F.broadcast(bases), F.col(shard).eqNullSafe(F.col("__shard")) & (F.col("__bucket") == F.col("__b"))
    )
    first = F.col("__base") + F.col("__in")
    # two steps, so that no array is longer than 10,000 however often one row repeats
    lap = 10_000
    laps = F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("__n") - 1) / lap).cast("long")))
    stepped = joined.select(*columns, first.alias("__first"), "__n", laps.alias("__lap"))
    low = F.col("__first") + F.col("__lap") * lap
    high = F.least(low + lap - 1, F.col("__first") + F.col("__n") - 1)
    return stepped.select(*columns, F.explode(F.sequence(low, high)).alias(slot))


SHARDS = 8


def shard_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query op3: every document in one of eight equal shards by its doc_id (law ``key``)."""
    raw = F.encode(text_or_empty(), "UTF-8")
    docs = table(spark, sf_dir, "documents").select(
        "doc_id",
        (F.octet_length(text_or_empty()).cast("long") + F.lit(1)).alias("size"),
        F.crc32(raw).cast("long").alias("text_crc32"),
    )
    even = {shard: 1.0 for shard in range(SHARDS)}
    placed = assign_shards(docs, ["doc_id"], even)
    placed = assign_shards(placed, ["doc_id"], even | {SHARDS: 1.0}, name="grown_shard")
    digest = written(placed, "shards")
    return with_slots(digest).select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("key").alias("law"),
        "shard",
        F.col("slot").cast("long").alias("slot"),
        "grown_shard",
    )
