"""Table access and shared scratch space for the operators of this subpackage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from incidence_engine.scratch import discard, materialise, new_folder, shared_dir

__all__ = ["drop_written", "new_folder", "shared_dir", "small_side", "table", "text_or_empty", "written"]

written, drop_written = materialise, discard


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(column: str = "text"):
    return F.coalesce(F.col(column).cast(StringType()), F.lit(""))


def small_side(rows: DataFrame, most: int = 2_000_000) -> DataFrame:
    """A written table of a few numbers per row, to be broadcast if it has at most ``most`` rows; else as it is, for a shuffle."""
    return F.broadcast(rows) if rows.count() <= most else rows
