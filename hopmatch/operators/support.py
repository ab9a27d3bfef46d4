"""Support pairs (pedge, x, y): y can witness pattern edge ``pedge`` for x."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DataGraph, Pattern
from ..plans.lineage import sent, unsent
from . import distance, rows


def _of(cand: DataFrame, name: str) -> DataFrame:
    return cand.filter(F.col("pnode") == name).select("vid")


def edge_pairs(graph: DataGraph, pattern: Pattern, cand: DataFrame, index: DataFrame | None = None, most_pairs: int | None = None) -> DataFrame:
    """Pairs with their distances, from candidates of tails to candidates of heads; one search for all edges of a colour and
    bound, or the given index. ``most_pairs``: raise TooManyPairs beyond."""
    parts = []
    # candidates go to the pairs; pairs, which a plan takes for as few as the ids they are searched from, stay where they are
    n = cand.count()
    for color in sorted({e.color for e in pattern.edges}, key=str):
        own = [(k, e) for k, e in enumerate(pattern.edges) if e.color == color]
        near = [(k, e) for k, e in own if e.lo == 1]
        edges = graph.plain_edges(color)
        given = index is not None and color is None
        # edges of one bound share a search, from their own tails to their own heads
        shared = [near] if given and near else [[(k, e) for k, e in near if e.hi == hi] for hi in dict.fromkeys(e.hi for _, e in near)]
        for some in shared:
            spec = [(k, e.tail, e.head, e.hi if e.hi is not None else 1 << 30) for k, e in some]
            pairs = index
            if not given:
                hops = some[0][1].hi
                tails, heads = (cand.filter(F.col("pnode").isin(sorted({s[at] for s in spec}))).select("vid") for at in (1, 2))
                pairs = rows.pairs(edges, None, tails, heads) if hops is None else distance.bounded(edges, hops, tails, heads, most_pairs)
            edge_spec = F.broadcast(graph.spark.createDataFrame(spec, "pedge int, tail string, head string, bound long"))
            tail = sent(cand.select(F.col("pnode").alias("tail"), F.col("vid").alias("src")).join(edge_spec, "tail"), n)
            head = sent(cand.select(F.col("pnode").alias("head"), F.col("vid").alias("dst")), n)
            near_tails = unsent(unsent(pairs, n).join(tail, "src").filter("dist <= bound"), n)
            parts.append(near_tails.join(head, ["head", "dst"]).select("pedge", F.col("src").alias("x"), F.col("dst").alias("y"), "dist"))
        for k, e in own:
            if e.lo > 1:
                if e.hi is None:
                    raise ValueError("a lower bound needs an upper one")
                pairs = unsent(distance.walks(edges, e.lo, e.hi, _of(cand, e.tail)), n).join(sent(_of(cand, e.head).withColumnRenamed("vid", "dst"), n), "dst")
                parts.append(pairs.select(F.lit(k).alias("pedge"), F.col("src").alias("x"), F.col("dst").alias("y"), F.lit(None).cast("int").alias("dist")))
    if not parts:
        return graph.spark.createDataFrame([], "pedge int, x long, y long, dist int")
    return reduce(DataFrame.unionByName, parts)


def support_pairs(graph: DataGraph, pattern: Pattern, cand: DataFrame, index: DataFrame | None = None, most_pairs: int | None = None) -> DataFrame:
    return edge_pairs(graph, pattern, cand, index, most_pairs).select("pedge", "x", "y").distinct()


def edge_table(graph: DataGraph, pattern: Pattern) -> DataFrame:
    """pedge, tail, head: a few rows."""
    return F.broadcast(graph.spark.createDataFrame([(k, e.tail, e.head) for k, e in enumerate(pattern.edges)], "pedge int, tail string, head string"))


def initial_doomed(pattern: Pattern, cand: DataFrame, support: DataFrame, graph: DataGraph) -> DataFrame:
    """(pedge, x): candidates of an edge's tail with no witness at all, kept for each edge (a node of several parents may be
    unable to serve one and able to serve another)."""
    asked = cand.withColumnRenamed("pnode", "tail").join(edge_table(graph, pattern), "tail").select("pedge", F.col("vid").alias("x"))
    return asked.join(support.select("pedge", "x").distinct(), ["pedge", "x"], "left_anti")
