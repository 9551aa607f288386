"""Dense ids and prefix sums without a window over all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from incidence_engine.scratch import materialise

_PART = 33  # monotonically_increasing_id keeps the partition above bit 33


def _ranged(rows: DataFrame, order: list[str]) -> DataFrame:
    dealt = rows.repartitionByRange(*order).sortWithinPartitions(*order)
    return materialise(dealt.withColumn("__mono", F.monotonically_increasing_id()), "ranged")


def _before(per_part: DataFrame) -> DataFrame:
    """Running total before each part; one row per partition, so the window is small and the result broadcastable."""
    order = Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)
    return per_part.select("__p", F.coalesce(F.sum("__n").over(order), F.lit(0)).alias("__base"))


def dense_ids(rows: DataFrame, key: str, name: str = "id") -> DataFrame:
    """(key, name): 0, 1, 2, ... for the distinct non-null keys, in their order."""
    keys = _ranged(rows.select(key).where(F.col(key).isNotNull()).distinct(), [key])
    part = F.shiftright("__mono", _PART)
    bases = _before(keys.groupBy(part.alias("__p")).agg(F.count(F.lit(1)).alias("__n")))
    inside = F.col("__mono").bitwiseAND(F.lit((1 << _PART) - 1))
    out = keys.withColumn("__q", part).join(F.broadcast(bases), F.col("__q") == F.col("__p"))
    return out.select(key, (inside + F.col("__base")).alias(name))


def prefix_sum(rows: DataFrame, order: list[str], value: str, name: str = "before") -> DataFrame:
    """``rows`` plus ``name``: the sum of ``value`` over all rows before each one (exclusive).

    ``order`` must tell rows apart. Rows are dealt by range; sums of whole ranges are prefix-summed (a row per
    partition) and added to sums inside each range.
    """
    dealt = _ranged(rows, order).withColumn("__q", F.shiftright("__mono", _PART))
    bases = _before(dealt.groupBy(F.col("__q").alias("__p")).agg(F.sum(value).alias("__n")))
    inside = Window.partitionBy("__q").orderBy("__mono").rowsBetween(Window.unboundedPreceding, -1)
    summed = dealt.withColumn("__in", F.coalesce(F.sum(value).over(inside), F.lit(0)))
    out = summed.join(F.broadcast(bases), F.col("__q") == F.col("__p"))
    return out.withColumn(name, F.col("__in") + F.col("__base")).select(*rows.columns, name)
