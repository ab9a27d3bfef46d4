"""Matching from SQL: views in, pattern text, views out."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..model import DataGraph
from ..operators.match import MatchResult, match, result_graph
from .pattern_text import parse


def match_views(spark: SparkSession, vertices: str, edges: str, pattern: str, name: str, strategy: str = "auto") -> MatchResult:
    """Match a pattern's text over two views or tables (vid and attributes; src, dst and perhaps color), and create the
    temporary views ``<name>_relation``, ``<name>_vertices`` and ``<name>_edges`` (the witnessed result graph)."""
    result = match(DataGraph(spark.table(vertices), spark.table(edges)), parse(pattern, name), strategy)
    result.relation().createOrReplaceTempView(f"{name}_relation")
    for part, df in zip(("vertices", "edges"), result_graph(result), strict=True):
        df.createOrReplaceTempView(f"{name}_{part}")
    return result
