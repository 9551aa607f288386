"""A table function, a grouped aggregate for cross-checks and a local finisher."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType="vertex_id: bigint")
class ExpandMembers:
    """Members of a packed hyperedge, decoded from first differences when ``delta``."""

    def eval(self, members: list[int], delta: bool):
        at = 0
        for m in members or []:
            at = at + m if delta else m
            yield (at,)


def h_index_udf():
    """Grouped aggregate: the largest h such that h of the values are at least h. For cross-checks of the window form."""

    @pandas_udf("long")
    def h_index(values: pd.Series) -> int:
        ordered = sorted((int(x) for x in values.dropna()), reverse=True)
        return max([0, *(min(i + 1, x) for i, x in enumerate(ordered))])

    return h_index


def entropy_bits(weights: Column) -> Column:
    """Shannon entropy in bits of an array of positive weights, in one pass over the array."""
    sums = F.aggregate(
        weights, F.struct(F.lit(0.0).alias("r"), F.lit(0.0).alias("s")),
        lambda a, x: F.struct((a["r"] + x).alias("r"), (a["s"] + F.when(x > 0, x * F.log(x)).otherwise(0.0)).alias("s")),
        lambda a: F.when(a["r"] > 0, (F.log(a["r"]) - a["s"] / a["r"]) / F.log(F.lit(2.0))),
    )
    return sums
