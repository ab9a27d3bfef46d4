"""Distances searched when needed: breadth first from the live tails of each pattern edge, ended at the first live head."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DataGraph, Pattern
from ..plans.lineage import materialise


def witnessed(graph: DataGraph, pattern: Pattern, alive: DataFrame, allowed: DataFrame | None = None) -> DataFrame:
    """(pedge, x): live tails with a live head within the bound. ``allowed`` (pedge, x): tails worth searching from.

    The frontier carries (pedge, x, node); a tail that has met a head leaves it, so searches end early."""
    parts = []
    for color in sorted({e.color for e in pattern.edges}, key=str):
        edges = graph.plain_edges(color).select(F.col("src").alias("node"), F.col("dst").alias("to"))
        own = [(k, e) for k, e in enumerate(pattern.edges) if e.color == color]
        spec = F.broadcast(graph.spark.createDataFrame([(k, e.tail, e.head, e.hi if e.hi is not None else 1 << 30) for k, e in own], "pedge int, tail string, head string, bound long"))
        heads = materialise(alive.withColumnRenamed("pnode", "head").join(spec, "head").select("pedge", F.col("vid").alias("node")), "search-heads")
        front = alive.withColumnRenamed("pnode", "tail").join(spec, "tail").select("pedge", F.col("vid").alias("x"), F.col("vid").alias("node"), "bound")
        if allowed is not None:
            front = front.join(allowed, ["pedge", "x"], "left_semi")
        seen = None
        hop, most = 0, max(e.hi if e.hi is not None else 1 << 30 for _, e in own)
        front = materialise(front, "search-front")
        while hop < most:
            hop += 1
            step = front.filter(F.col("bound") >= hop).join(edges, "node").select("pedge", "x", F.col("to").alias("node"), "bound").distinct()
            if seen is not None:
                step = step.join(seen, ["pedge", "x", "node"], "left_anti")
            step = materialise(step, "search-front")
            met = step.join(heads, ["pedge", "node"], "left_semi").select("pedge", "x").distinct()
            parts.append(met)
            seen = step.select("pedge", "x", "node") if seen is None else seen.unionByName(step.select("pedge", "x", "node"))
            front = step.join(met, ["pedge", "x"], "left_anti")
            if front.isEmpty():
                break
    return reduce(DataFrame.unionByName, parts).distinct()


def keep_witnessed(pattern: Pattern, alive: DataFrame, met: DataFrame) -> DataFrame:
    """Rows of ``alive`` all of whose pattern edges are among ``met`` (pedge, x)."""
    need = {n.name: len(pattern.out_edges(n.name)) for n in pattern.nodes}
    spark = alive.sparkSession
    needed = F.broadcast(spark.createDataFrame(list(need.items()), "pnode string, need int"))
    tails = F.broadcast(spark.createDataFrame([(k, e.tail) for k, e in enumerate(pattern.edges)], "pedge int, pnode string"))
    got = met.join(tails, "pedge").groupBy("pnode", F.col("x").alias("vid")).agg(F.count("*").alias("got"))
    return alive.join(needed, "pnode").join(got, ["pnode", "vid"], "left").filter(F.coalesce("got", F.lit(0)) >= F.col("need")).select("pnode", "vid")


def search_refine(graph: DataGraph, pattern: Pattern, alive: DataFrame, allowed: DataFrame | None = None) -> tuple[DataFrame, int]:
    if not pattern.edges:
        return alive, 0
    alive = materialise(alive, "alive")
    n, turn = alive.count(), 0
    while True:
        turn += 1
        alive = materialise(keep_witnessed(pattern, alive, witnessed(graph, pattern, alive, allowed)), "alive")
        was, n = n, alive.count()
        if n == was:
            return alive, turn
