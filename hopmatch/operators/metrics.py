"""Cost and accuracy measures, each a small table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Pattern
from .incremental import Update, relevant_pairs


def matches_per_pnode(relation: DataFrame, pattern: Pattern) -> DataFrame:
    return relation.agg(F.round(F.count("*") / F.lit(len(pattern.nodes)), 6).alias("matches_per_pnode"))


def distinct_matches(pairs: DataFrame) -> DataFrame:
    return pairs.select("pnode", "vid").distinct().agg(F.count("*").alias("distinct_matches"))


def affected(update: Update) -> DataFrame:
    """aff1: changed ordered pairs; aff2: changed matches (of the visible answers, and raw); relevant: changed pairs that
    join candidates across a bound; total: aff1 + aff2."""
    pattern = update.before.pattern
    relevant = relevant_pairs(pattern, update.changed, update.before.cand, update.before.cand)
    counts = [("aff1", update.changed), ("aff2", update.match_delta(raw=False)), ("aff2_raw", update.match_delta()), ("relevant", relevant.select("x", "y").distinct())]
    out = None
    for name, df in counts:
        one = df.agg(F.lit(name).alias("measure"), F.count("*").alias("n"))
        out = one if out is None else out.unionByName(one)
    total = out.filter("measure in ('aff1', 'aff2')").agg(F.lit("total").alias("measure"), F.sum("n").alias("n"))
    return out.unionByName(total)


def affected_adjacent(update: Update) -> DataFrame:
    """Changed matches with their neighbours: pattern nodes one edge away related to data nodes that reach, or are reached
    from, a changed one (one hop of the size measure)."""
    delta = update.match_delta(raw=False).select("pnode", "vid").distinct()
    spark = delta.sparkSession
    near = [(e.tail, e.head) for e in update.before.pattern.edges] + [(e.head, e.tail) for e in update.before.pattern.edges]
    nodes = F.broadcast(spark.createDataFrame(near or [("", "")], "pnode string, other string"))
    index = update.after.index
    pairs = index.select("src", "dst").unionByName(index.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    step = delta.join(nodes, "pnode").join(pairs, F.col("vid") == F.col("src")).select(F.col("other").alias("pnode"), F.col("dst").alias("vid")).distinct()
    adjacent = step.join(update.after.cand, ["pnode", "vid"], "left_semi").unionByName(delta).distinct()
    return adjacent.agg(F.count("*").alias("aff2_adjacent"))


def extended_distance_size(update: Update) -> DataFrame:
    """Affected vertices, their neighbourhood of two hops, and the edges in it."""
    from .maintain import affected_endpoints

    edges = update.after.graph.plain_edges()
    ids = affected_endpoints(update.changed).select("vid").distinct()
    both = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
    for _ in range(2):
        ids = ids.unionByName(ids.join(both, F.col("vid") == F.col("src")).select(F.col("dst").alias("vid"))).distinct()
    inside = edges.join(ids.withColumnRenamed("vid", "src"), "src", "left_semi").agg(F.count("*").alias("edges"))
    return ids.agg(F.count("*").alias("vertices")).crossJoin(inside).select((F.col("vertices") + F.col("edges")).alias("aff1_extended"))


def failed_patterns(results: dict[str, bool]) -> int:
    return sum(not found for found in results.values())


def crossover(points: list[tuple[int, float, float]]) -> int | None:
    """The least update size at which recomputing (third) beats maintenance (second)."""
    return min((n for n, incremental, recompute in points if recompute < incremental), default=None)
