"""Hypergraphs in files: tables, edge lists, adjacency text, JSON, and a Spark data source for adjacency text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from incidence_engine.model import Hypergraph
from incidence_engine.sources.build import from_incidence

INCIDENCE = "hyperedge_id long, vertex_id long, role string"


def write_tables(graph: Hypergraph, name: str, buckets: int = 8) -> None:
    """Two bucketed and sorted copies of the memberships as managed tables ``name_by_vertex`` and ``name_by_hyperedge``, and both sides."""
    for key in ("vertex_id", "hyperedge_id"):
        table = f"{name}_by_{key.removesuffix('_id')}"
        graph.incidence.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
    graph.vertices.select("vertex_id").write.mode("overwrite").saveAsTable(f"{name}_vertices")
    graph.hyperedges.write.mode("overwrite").saveAsTable(f"{name}_hyperedges")


def read_tables(spark: SparkSession, name: str, side: str = "vertex") -> Hypergraph:
    """From :func:`write_tables`; ``side`` picks the copy whose joins need no exchange."""
    return Hypergraph(spark.table(f"{name}_by_{side}"), spark.table(f"{name}_vertices"), spark.table(f"{name}_hyperedges"))


def write_parquet(graph: Hypergraph, path: str) -> None:
    graph.incidence.repartition("hyperedge_id").sortWithinPartitions("hyperedge_id", "vertex_id").write.parquet(f"{path}/incidence")
    graph.vertices.select("vertex_id").write.parquet(f"{path}/vertices")
    graph.hyperedges.write.parquet(f"{path}/hyperedges")


def read_parquet(spark: SparkSession, path: str) -> Hypergraph:
    read = spark.read.parquet
    return Hypergraph(read(f"{path}/incidence"), read(f"{path}/vertices"), read(f"{path}/hyperedges"))


def write_edge_list(graph: Hypergraph, path: str) -> None:
    """One membership per CSV line: hyperedge, vertex, role."""
    graph.incidence.select("hyperedge_id", "vertex_id", "role").write.csv(path)


def read_edge_list(spark: SparkSession, path: str) -> Hypergraph:
    return from_incidence(spark.read.schema(INCIDENCE).csv(path))


def write_adjacency(graph: Hypergraph, path: str) -> None:
    """One hyperedge per text line: its id, a tab, its members with spaces between. Undirected hypergraphs only."""
    rows = graph.members.groupBy("hyperedge_id").agg(F.array_sort(F.collect_list("vertex_id")).alias("m"))
    line = F.concat_ws("\t", F.col("hyperedge_id").cast("string"), F.array_join(F.col("m").cast("array<string>"), " "))
    rows.select(line.alias("value")).write.text(path)


def read_adjacency(spark: SparkSession, path: str) -> Hypergraph:
    """Blank lines and members that are not numbers are left out."""
    lines = spark.read.text(path)
    parts = F.split("value", "\t")
    rows = lines.select(
        F.expr("try_cast(split(value, '\t')[0] as bigint)").alias("hyperedge_id"), F.explode(F.split(F.get(parts, F.lit(1)), " ")).alias("m")
    )
    return from_incidence(rows.select("hyperedge_id", F.expr("try_cast(m as bigint)").alias("vertex_id"), F.lit("both").alias("role")))


def write_json(graph: Hypergraph, path: str) -> None:
    """One JSON object per hyperedge: id, weight, members."""
    rows = graph.members.groupBy("hyperedge_id").agg(F.array_sort(F.collect_list("vertex_id")).alias("members"))
    rows = rows.join(graph.hyperedges, "hyperedge_id")
    rows.select(F.to_json(F.struct(F.col("hyperedge_id").alias("id"), "weight", "members")).alias("value")).write.text(path)


def read_json(spark: SparkSession, path: str) -> Hypergraph:
    parsed = spark.read.text(path).select(F.from_json("value", "id long, weight double, members array<long>").alias("h")).select("h.*")
    rows = parsed.select(F.col("id").alias("hyperedge_id"), F.explode("members").alias("vertex_id"), F.lit("both").alias("role"))
    return from_incidence(rows, None, parsed.select(F.col("id").alias("hyperedge_id"), "weight"))


class AdjacencyReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        from pyarrow import fs

        system, root = fs.FileSystem.from_uri(self.path) if ":/" in self.path else (fs.LocalFileSystem(), self.path)
        info = system.get_file_info(root)
        if info.is_file:
            return [InputPartition(root)]
        found = system.get_file_info(fs.FileSelector(root))
        return [InputPartition(f.path) for f in sorted(found, key=lambda f: f.path) if f.is_file and not f.base_name.startswith(("_", "."))]

    def read(self, partition):
        from pyarrow import fs

        system = fs.FileSystem.from_uri(self.path)[0] if ":/" in self.path else fs.LocalFileSystem()
        with system.open_input_stream(partition.value) as raw:
            rest = b""
            while chunk := raw.read(1 << 20):
                *lines, rest = (rest + chunk).split(b"\n")
                yield from self._rows(lines)
            yield from self._rows([rest])

    @staticmethod
    def _rows(lines):
        for line in lines:
            head, tab, members = line.partition(b"\t")
            if tab and head.strip().isdigit():
                for m in members.split():
                    if m.isdigit():
                        yield int(head), int(m), "both"


class AdjacencySource(DataSource):
    """``spark.read.format("adjacency").load(path)``: a row per membership; one task per file."""

    @classmethod
    def name(cls):
        return "adjacency"

    def schema(self):
        return INCIDENCE

    def reader(self, schema):
        return AdjacencyReader(self.options["path"])


def register(spark: SparkSession) -> None:
    from incidence_engine.shipping import ship_package

    ship_package(spark)
    spark.dataSource.register(AdjacencySource)
