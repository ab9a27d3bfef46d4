"""Files, tables and the generated source; cleaning up; shared folders."""

import os

import pytest

from hopmatch.model import DataGraph
from hopmatch.plans import lineage
from hopmatch.sources import io

ROWS = {(1, 2), (2, 3), (3, 1), (1, 3)}


@pytest.mark.parametrize("kind", ["parquet", "orc", "json", "csv"])
def test_edge_lists(spark, tmp_path, kind):
    edges = spark.createDataFrame([*ROWS, (1, 2)], "src long, dst long")
    io.write_edges(edges, f"{tmp_path}/{kind}", kind)
    assert {tuple(r) for r in io.read_edges(spark, f"{tmp_path}/{kind}", kind).collect()} == ROWS


def test_text_lines(spark, tmp_path):
    (tmp_path / "edges.txt").write_text("# a comment\n1 2\n2\t3\n 3 1 \n1  3 extra\n1 2\nno numbers\n\n")
    assert {tuple(r) for r in io.read_edges(spark, f"{tmp_path}/edges.txt", "text").collect()} == ROWS


def test_result_as_json(spark, tmp_path):
    vertices = spark.createDataFrame([(1, ["a", "b"])], "vid long, pnodes array<string>")
    edges = spark.createDataFrame([(1, 2, "a", "b", 3)], "src long, dst long, p_from string, p_to string, dist int")
    io.write_result(vertices, edges, str(tmp_path))
    assert spark.read.json(f"{tmp_path}/vertices").first()["pnodes"] == ["a", "b"] and spark.read.json(f"{tmp_path}/edges").first()["dist"] == 3


def test_bucketed_tables(spark):
    g = DataGraph(spark.createDataFrame([(1,), (2,), (3,)], "vid long"), spark.createDataFrame(list(ROWS), "src long, dst long"))
    io.write_graph_table(g, "sources_test", 4)
    again = io.read_graph_table(spark, "sources_test")
    assert {tuple(r) for r in again.edges.collect()} == ROWS and again.vertices.count() == 3
    for part in ("edges", "vertices"):
        spark.sql(f"DROP TABLE sources_test_{part}")


def test_generated_source(spark):
    spark.dataSource.register(io.GeneratedGraph)
    one = spark.read.format("hopgraph").option("vertices", 50).option("edges", 300).option("parts", 3).load()
    other = spark.read.format("hopgraph").option("vertices", 50).option("edges", 300).option("parts", 7).load()
    assert one.exceptAll(other).isEmpty() and one.count() == other.count() > 200
    assert all(r["src"] != r["dst"] and 0 <= r["src"] < 50 and 0 <= r["dst"] < 50 for r in one.collect())


def test_intermediate_tables_can_be_deleted(spark):
    since = len(lineage._written)
    df = lineage.materialise(spark.range(3), "gone")
    path = lineage._written[-1].removeprefix("file://")
    assert df.count() == 3 and os.path.exists(path)
    assert lineage.discard(spark, since) == since and not os.path.exists(path)


def test_clusters_need_a_shared_folder():
    class Context:
        master = "spark://host:7077"

        def getConf(self):
            return self

        def get(self, key, default=None):
            return default

    class Session:
        sparkContext, conf = Context(), Context()

    with pytest.raises(ValueError, match="checkpoint"):
        lineage.shared_dir(Session())
