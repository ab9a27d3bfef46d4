"""Update lists: normalised to net changes of the edge set."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import DataGraph
from ..plans.lineage import sent


def normalize(delta: DataFrame, edges: DataFrame) -> DataFrame:
    """op, src, dst: what the list (seq, op '+' or '-', src, dst) changes in the end. The last entry for an edge counts;
    inserting what is there and deleting what is not are dropped."""
    last = Window.partitionBy("src", "dst").orderBy(F.col("seq").desc())
    net = delta.withColumn("k", F.row_number().over(last)).filter("k = 1").select("op", "src", "dst")
    named = sent(delta.select("src", "dst").distinct(), delta.count())
    there = edges.select("src", "dst").join(named, ["src", "dst"], "left_semi").distinct().withColumn("there", F.lit(True))
    net = net.join(there, ["src", "dst"], "left")
    return net.filter("(op = '+' and there is null) or (op = '-' and there)").select("op", "src", "dst")


def applied(edges: DataFrame, net: DataFrame) -> DataFrame:
    gone = sent(net.filter("op = '-'").select("src", "dst"), net.count())
    return edges.select("src", "dst").join(gone, ["src", "dst"], "left_anti").unionByName(net.filter("op = '+'").select("src", "dst"))


def apply(graph: DataGraph, delta: DataFrame) -> tuple[DataGraph, DataFrame]:
    net = normalize(delta, graph.plain_edges())
    return graph.with_edges(applied(graph.plain_edges(), net)), net


def remove_vertices(graph: DataGraph, gone: DataFrame) -> tuple[DataGraph, DataFrame]:
    """Deleting vertices (vid): their edges become deletions, which maintenance takes as any others."""
    ids = gone.select("vid").distinct()
    edges = graph.plain_edges()
    touched = edges.join(ids.withColumnRenamed("vid", "src"), "src", "left_semi").unionByName(edges.join(ids.withColumnRenamed("vid", "dst"), "dst", "left_semi").select("src", "dst")).distinct()
    return DataGraph(graph.vertices.join(ids, "vid", "left_anti"), graph.edges), touched.select(F.lit(0).alias("seq"), F.lit("-").alias("op"), "src", "dst")


def deletions(edges: DataFrame, n: int) -> DataFrame:
    """The first ``n`` existing edges in an order by modular arithmetic."""
    order = [(F.col("src") * 131 + F.col("dst") * 17) % 10007, F.col("src"), F.col("dst")]
    return edges.orderBy(*order).limit(n).select(F.lit("-").alias("op"), "src", "dst")


def insertions(fresh: DataFrame, n: int) -> DataFrame:
    order = [(F.col("src") * 31 + F.col("dst")) % 10007, F.col("src"), F.col("dst")]
    return fresh.orderBy(*order).limit(n).select(F.lit("+").alias("op"), "src", "dst")


def mixed(edges: DataFrame, wider: DataFrame, n: int, insert_share: float = 0.5) -> DataFrame:
    """A list of ``n`` updates: deletions of existing edges, insertions of edges of a wider graph."""
    more = int(n * insert_share)
    out = deletions(edges, n - more).unionByName(insertions(wider.join(edges, ["src", "dst"], "left_anti"), more))
    return out.select((F.col("src") * 7 + F.col("dst")).alias("seq"), "op", "src", "dst")
