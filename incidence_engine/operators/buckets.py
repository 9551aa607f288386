"""A queue of vertices in integer buckets, popped in order."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from incidence_engine.scratch import discard, folders, materialise


class BucketQueue:
    """Vertices by bucket. ``order``: ``inc`` pops the smallest bucket first, ``dec`` the largest.

    The table lies in one folder for each logarithmic range of buckets: a pop reads the first range that has rows, and the
    far ranges play the part of an overflow bucket that is not touched.
    """

    def __init__(self, rows: DataFrame, order: str = "inc"):
        self.order, self.rows, self.held = order, rows, rows
        self.ranges = sorted(map(int, folders(rows, "range")), reverse=order == "dec")

    @classmethod
    def build(cls, scores: DataFrame, order: str = "inc") -> "BucketQueue":
        """From (vertex_id, bucket); null buckets are not in the queue."""
        return cls(cls._written(scores.where("bucket is not null")), order)

    @staticmethod
    def _written(rows: DataFrame) -> DataFrame:
        rows = rows.select("vertex_id", F.col("bucket").cast("long").alias("bucket"))
        return materialise(rows.withColumn("range", F.floor(F.log2(F.col("bucket") + 1)).cast("int")), "buckets", "range")

    def next_bucket(self) -> tuple[int, int] | None:
        """(bucket, its vertices) of the next bucket, from the first range that has any."""
        while self.ranges:
            own = self.rows.where(F.col("range") == self.ranges[0]).groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
            best = own.orderBy(F.col("bucket") if self.order == "inc" else F.desc("bucket")).limit(1).collect()
            if best:
                return best[0]["bucket"], best[0]["n"]
            self.ranges = self.ranges[1:]
        return None

    def peek(self, bucket: int) -> DataFrame:
        """(vertex_id) of the vertices in ``bucket``."""
        level = (bucket + 1).bit_length() - 1
        return self.rows.where((F.col("range") == level) & (F.col("bucket") == bucket)).select("vertex_id")

    def pop(self) -> tuple[int, DataFrame] | None:
        """The next bucket and its vertices, which leave the queue; None when it is empty. ``popped`` is their number."""
        found = self.next_bucket()
        if found is None:
            return None
        bucket, self.popped = found
        # only what was popped is written; the rest is the same table with one more filter until the next move
        out = materialise(self.peek(bucket), "popped")
        self.rows = self.rows.where(F.col("bucket") != bucket)
        return bucket, out

    def move(self, pairs: DataFrame) -> None:
        """Put vertices of the queue into new buckets: (vertex_id, bucket); a null bucket drops the vertex."""
        moved = pairs.select("vertex_id", F.col("bucket").cast("long").alias("__new"), F.lit(True).alias("__moved"))
        rows = self.rows.join(moved, "vertex_id", "left")
        rows = rows.select("vertex_id", F.when(F.col("__moved"), F.col("__new")).otherwise(F.col("bucket")).alias("bucket"))
        new = self._written(rows.where("bucket is not null"))
        discard(self.held)
        self.__init__(new, self.order)
