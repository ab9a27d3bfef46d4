"""Edge lists and result graphs in files; a generated graph as a data source."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..model import DataGraph

EDGES = "src long, dst long"


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", **options: str) -> DataFrame:
    """Edges from Parquet, ORC, JSON, CSV, or text lines of two numbers; always with a declared schema, as a set."""
    if kind == "text":
        parts = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).filter(~F.col("value").startswith("#")).select(F.get(parts, F.lit(0)).try_cast("long").alias("src"), F.get(parts, F.lit(1)).try_cast("long").alias("dst"))
    else:
        rows = spark.read.schema(EDGES).options(**options).format(kind).load(path)
    return rows.filter("src is not null and dst is not null").distinct()


def write_edges(edges: DataFrame, path: str, kind: str = "parquet") -> None:
    edges.write.format(kind).mode("overwrite").save(path)


def write_graph_table(graph: DataGraph, name: str, buckets: int = 64) -> None:
    """Edges bucketed by head, so that reverse sweeps join without moving them."""
    graph.edges.write.bucketBy(buckets, "dst").sortBy("dst").mode("overwrite").saveAsTable(f"{name}_edges")
    graph.vertices.write.bucketBy(buckets, "vid").sortBy("vid").mode("overwrite").saveAsTable(f"{name}_vertices")


def read_graph_table(spark: SparkSession, name: str) -> DataGraph:
    return DataGraph(spark.table(f"{name}_vertices"), spark.table(f"{name}_edges"))


def write_result(vertices: DataFrame, edges: DataFrame, path: str) -> None:
    """A result graph as JSON lines, a folder for vertices and one for edges."""
    vertices.write.mode("overwrite").json(f"{path}/vertices")
    edges.write.mode("overwrite").json(f"{path}/edges")


class GeneratedGraph(DataSource):
    """``spark.read.format("hopgraph").option("vertices", n).option("edges", m)``: edges of ``synth`` by range."""

    @classmethod
    def name(cls) -> str:
        return "hopgraph"

    def schema(self) -> str:
        return EDGES

    def reader(self, schema) -> DataSourceReader:
        return _Generated(int(self.options.get("vertices", 100)), int(self.options.get("edges", 200)), int(self.options.get("parts", 4)))


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _Generated(DataSourceReader):
    def __init__(self, vertices: int, edges: int, parts: int):
        self.vertices, self.edges, self.parts = vertices, edges, parts

    def partitions(self) -> list[InputPartition]:
        cuts = [self.edges * k // self.parts for k in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]

    def read(self, partition: _Range) -> Iterator[tuple[int, int]]:
        for i in range(partition.start, partition.end):
            x = (i * 1103515245 + 12345) % (1 << 32)
            y = (x * 69069 + 1) % (1 << 32)
            if x // 256 % self.vertices != y // 256 % self.vertices:
                yield x // 256 % self.vertices, y // 256 % self.vertices
