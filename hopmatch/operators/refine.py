"""Refinement by counters over support pairs, in rounds of what was just removed."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DataGraph, Pattern
from ..plans.lineage import materialise, sent, unsent
from .support import edge_table, initial_doomed


@dataclass
class Rounds:
    removed: list[int] = field(default_factory=list)
    failed_early: bool = False


def refine(graph: DataGraph, pattern: Pattern, alive: DataFrame, support: DataFrame, early_exit: bool = False) -> tuple[DataFrame, Rounds]:
    """The greatest set of rows (pnode, vid) of ``alive`` in which every pattern edge is witnessed within the set.

    Counters hold the live witnesses of each (pedge, x). A round joins only what the round before removed with the support
    pairs, so each pair is used once in all rounds, lowers the counters, and removes what has reached zero. One action a
    round tells how much is left of every pattern node."""
    log = Rounds()
    if not pattern.edges:
        return alive, log
    edges = edge_table(graph, pattern)
    heads = alive.select(F.col("pnode").alias("head"), F.col("vid").alias("y"))
    tails = alive.select(F.col("pnode").alias("tail"), F.col("vid").alias("x"))
    support = materialise(support.join(edges, "pedge").join(heads, ["head", "y"], "left_semi").join(tails, ["tail", "x"], "left_semi").select("pedge", "tail", "head", "x", "y"), "support")
    counts = materialise(support.groupBy("pedge", "x").agg(F.count("*").alias("n")), "counts")
    doomed = initial_doomed(pattern, alive, support, graph)
    gone = materialise(doomed.join(edges, "pedge").select(F.col("tail").alias("pnode"), F.col("x").alias("vid")).distinct(), "gone")
    while n := gone.count():
        log.removed.append(n)
        alive = materialise(alive.join(gone, ["pnode", "vid"], "left_anti"), "alive")
        if early_exit and alive.select("pnode").distinct().count() < len(pattern.nodes):
            log.failed_early = True
            return alive.limit(0), log
        lost = unsent(support, n).join(sent(gone.select(F.col("pnode").alias("head"), F.col("vid").alias("y")), n), ["head", "y"]).groupBy("pedge", "x").agg(F.count("*").alias("less"))
        counts = materialise(counts.join(lost, ["pedge", "x"], "left").select("pedge", "x", (F.col("n") - F.coalesce("less", F.lit(0))).alias("n"), F.col("less").isNotNull().alias("touched")), "counts")
        zero = counts.filter("touched and n = 0").join(edges, "pedge").select(F.col("tail").alias("pnode"), F.col("x").alias("vid")).distinct()
        gone = materialise(zero.join(alive, ["pnode", "vid"], "left_semi"), "gone")
        counts = counts.select("pedge", "x", "n")
    return alive, log
