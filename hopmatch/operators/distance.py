"""Distances between ordered pairs, as tables (src, dst, dist). No row: unreachable (or beyond the window). The diagonal
holds the shortest cycle: a path is never empty."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DataGraph
from ..plans.lineage import materialise, unsent



class TooManyPairs(ValueError):
    """More pairs than the caller wants as a table."""


def bounded(edges: DataFrame, hops: int | None, sources: DataFrame | None = None, targets: DataFrame | None = None, most_pairs: int | None = None) -> DataFrame:
    """Pairs within ``hops`` edges (None: any number) from ``sources`` (vid; default all) to ``targets``. Each turn joins
    only the pairs found in the turn before and keeps those that are new, so a pair is expanded once. With targets and a
    number of hops, a pair is kept only while a target is within the hops that are left. ``most_pairs``: raise TooManyPairs
    beyond."""
    edges = edges.select("src", "dst").distinct()
    start = edges if sources is None else edges.join(sources.select(F.col("vid").alias("src")).distinct(), "src", "left_semi")
    left = None
    if targets is not None and hops is not None and hops > 1:
        ids = targets.select("vid").distinct()
        back = set_frontier(edges, ids, hops - 1).unionByName(ids.withColumn("d", F.lit(0)))
        left = materialise(back.groupBy(F.col("vid").alias("dst")).agg(F.min("d").alias("d")), "hops-left")
        start = start.join(left, "dst").filter(F.col("d") < hops).select("src", "dst")
    new = materialise(start.withColumn("dist", F.lit(1)), "pairs")
    parts, hop = [new], 1
    known = new
    step = edges.select(F.col("src").alias("dst"), F.col("dst").alias("to"))
    total = n = new.count()
    while hop < (hops or 1 << 30):
        hop += 1
        found = unsent(new, n).join(step, "dst").select("src", F.col("to").alias("dst")).distinct()
        if left is not None:
            found = found.join(left, "dst").filter(F.col("d") <= hops - hop).select("src", "dst")
        new = materialise(found.join(unsent(known.select("src", "dst"), total), ["src", "dst"], "left_anti").withColumn("dist", F.lit(hop)), "pairs")
        n = new.count()
        if not n:
            break
        total += n
        if most_pairs is not None and total > most_pairs:
            raise TooManyPairs(f"more than {most_pairs} pairs")
        parts.append(new)
        known = known.unionByName(new)
    out = known
    if targets is not None:
        out = out.join(targets.select(F.col("vid").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst", "dist")
    return out


def all_pairs(graph: DataGraph, sources: DataFrame | None = None, targets: DataFrame | None = None, hops: int | None = None) -> DataFrame:
    """The matrix of all distances, or its rows and columns of ``sources`` and ``targets``; of distances up to ``hops``."""
    from . import rows

    return rows.pairs(graph.plain_edges(), hops, sources, targets)


def few_pairs(edges: DataFrame, hops: int | None, most_pairs: int) -> bool:
    """Whether no more than ``most_pairs`` pairs can be within ``hops``, told without forming them: neither tails times heads
    nor walks are fewer."""
    tails, heads = edges.agg(F.countDistinct("src"), F.countDistinct("dst")).first()
    if tails * heads <= most_pairs or hops is None:
        return tails * heads <= most_pairs
    ahead, total = None, 0.0
    for _ in range(hops):
        step = edges.select("src", "dst").distinct()
        step = step.withColumn("n", F.lit(1.0)) if ahead is None else step.join(ahead, F.col("dst") == F.col("vid"))
        ahead = materialise(step.groupBy(F.col("src").alias("vid")).agg(F.sum("n").alias("n")), "walks")
        total += ahead.agg(F.sum("n")).first()[0] or 0
        if total > most_pairs:
            return False
    return True


def walks(edges: DataFrame, lo: int, hi: int, sources: DataFrame) -> DataFrame:
    """Pairs joined by a walk of lo..hi edges, layer by layer: shortest distances do not answer a lower bound."""
    layer = edges.select("src", "dst").join(sources.select(F.col("vid").alias("src")).distinct(), "src", "left_semi").distinct()
    step = edges.select(F.col("src").alias("dst"), F.col("dst").alias("to"))
    layers = [layer]
    for _ in range(hi - 1):
        layer = layer.join(step, "dst").select("src", F.col("to").alias("dst")).distinct()
        layers.append(layer)
    out = layers[lo - 1]
    for x in layers[lo:]:
        out = out.unionByName(x)
    return out.distinct()


def set_frontier(edges: DataFrame, heads: DataFrame, hops: int) -> DataFrame:
    """Of every vertex, the fewest edges (1..hops) to some vertex of ``heads`` (vid): one row a vertex, whatever the pairs."""
    near = None
    for _ in range(hops):
        ahead = heads.select("vid", F.lit(0).alias("d"))
        if near is not None:
            ahead = ahead.unionByName(near).groupBy("vid").agg(F.min("d").alias("d"))
        near = edges.join(ahead, F.col("dst") == F.col("vid")).groupBy(F.col("src").alias("vid")).agg((F.min("d") + 1).alias("d"))
    return near
