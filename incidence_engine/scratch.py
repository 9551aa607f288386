"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; where a session on one machine names none (tests), a temporary folder, set once."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    context = spark.sparkContext
    if not context.getCheckpointDir():
        if not context.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="shared_"))
    return context.getCheckpointDir().rstrip("/")


def _hadoop(spark: SparkSession, path: str):
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), where


def new_folder(spark: SparkSession, tag: str) -> str:
    """A fresh path in the shared folder, removed when the session's JVM ends."""
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    fs, where = _hadoop(spark, path)
    fs.deleteOnExit(where)
    return path


def materialise(df: DataFrame, tag: str = "state", folders_by: str | None = None) -> DataFrame:
    """``df`` written to the shared folder and read back.

    This cuts the lineage of iterative jobs with files that survive lost executors and keeps state columnar; later reads prune
    columns, and with ``folders_by`` the folders of other values of that column.
    """
    spark = df.sparkSession
    path = new_folder(spark, tag)
    writer = df.write.partitionBy(folders_by) if folders_by else df.write
    writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def bucketed(df: DataFrame, key: str, tag: str) -> DataFrame:
    """``df`` written to the shared folder in buckets by ``key``, one sorted file each, and read back.

    A join or aggregation by the key needs no exchange of these rows, and a list of keys prunes buckets and row groups.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    name = f"{tag}_{uuid.uuid4().hex}"
    path = new_folder(spark, tag)
    df.repartition(n, key).write.bucketBy(n, key).sortBy(key).option("path", path).saveAsTable(name)
    out = spark.table(name)
    out.scratch_path, out.scratch_table = path, name
    return out


def discard(df: DataFrame | None) -> None:
    """Delete the files of a table from :func:`materialise` that no plan needs any more."""
    path = getattr(df, "scratch_path", None)
    if path:
        fs, where = _hadoop(df.sparkSession, path)
        fs.delete(where, True)
    if getattr(df, "scratch_table", None):
        df.sparkSession.sql(f"DROP TABLE IF EXISTS {df.scratch_table}")


class Collected:
    """Rows of many rounds in one folder: each round appends, and all are read at the end, so no plan grows with the rounds."""

    def __init__(self, spark: SparkSession, schema: str, tag: str = "rounds"):
        self.spark, self.schema, self.path = spark, schema, new_folder(spark, tag)
        spark.createDataFrame([], schema).write.parquet(self.path)

    def add(self, rows: DataFrame, n: int | None = None, per_file: int = 1_000_000) -> None:
        """``n``: how many rows there are at most, if known; few rows make few files."""
        rows = rows if n is None else rows.coalesce(max(1, -(-n // per_file)))
        rows.write.mode("append").parquet(self.path)

    def all(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(self.path)


def folders(df: DataFrame, column: str) -> list[str]:
    """Values of ``column`` for which a table from :func:`materialise`, written in folders by it, has any."""
    fs, where = _hadoop(df.sparkSession, df.scratch_path)
    names = [status.getPath().getName() for status in fs.listStatus(where) if status.isDirectory()]
    return [n.removeprefix(f"{column}=") for n in names if n.startswith(f"{column}=")]
