"""Candidate generation: one scan of the vertices for all pattern nodes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.predicates import any_node, mask_column
from ..model import DataGraph, Pattern


def candidate_masks(graph: DataGraph, pattern: Pattern, prune_sinks: bool = False) -> DataFrame:
    """vid and a bit mask of the pattern nodes whose conditions it satisfies; vertices that satisfy none are left out.
    ``prune_sinks``: a vertex without out-edges cannot stand for a pattern node that has some."""
    out = graph.vertices.filter(any_node(pattern)).select("vid", mask_column(pattern).alias("mask"))
    if prune_sinks:
        inner = sum(1 << k for k, n in enumerate(pattern.nodes) if pattern.out_edges(n.name))
        sources = graph.edges.select(F.col("src").alias("vid")).distinct().withColumn("has_out", F.lit(True))
        out = out.join(sources, "vid", "left")
        out = out.select("vid", F.when(F.col("has_out"), F.col("mask")).otherwise(F.col("mask").bitwiseAND(F.lit(~inner).cast("long"))).alias("mask")).filter("mask <> 0")
    return out


def mask_to_rows(masks: DataFrame, pattern: Pattern) -> DataFrame:
    """One row (pnode, vid) for each set bit."""
    names = F.array(*[F.lit(n.name) for n in pattern.nodes])
    bits = F.explode(F.sequence(F.lit(0), F.lit(len(pattern.nodes) - 1)))
    rows = masks.select("vid", "mask", bits.alias("k"))
    return rows.filter(F.expr("shiftright(mask, k) & 1") == 1).select(F.element_at(names, F.col("k") + 1).alias("pnode"), "vid")


def rows_to_masks(rows: DataFrame, pattern: Pattern) -> DataFrame:
    bit = F.element_at(F.create_map(*[x for k, n in enumerate(pattern.nodes) for x in (F.lit(n.name), F.lit(1 << k).cast("long"))]), F.col("pnode"))
    return rows.groupBy("vid").agg(F.bit_or(bit).alias("mask"))


def candidates(graph: DataGraph, pattern: Pattern, prune_sinks: bool = False) -> DataFrame:
    return mask_to_rows(candidate_masks(graph, pattern, prune_sinks), pattern)
