"""The batch matcher: one result, five strategies."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DataGraph, Pattern, side_by_side
from ..plans.lineage import BROADCAST_ROWS, materialise, sent
from ..plans.optimizer import MOST_PAIRS, choose_strategy, impossible, normalize
from . import distance
from .candidates import candidate_masks, mask_to_rows
from .reach import ReachLabels, labels_refine
from .refine import refine
from .search import search_refine
from .support import edge_pairs, support_pairs
from .sweep import Steps, sweep

STRATEGIES = ("support", "matrix", "search", "labels", "frontier")
#: Parts over which a large literal result graph deals the heads of a pattern node.
PARTS = 64


@dataclass
class MatchResult:
    """``raw``: the greatest fixpoint (pnode, vid), kept even where a pattern node has no match (maintenance needs it)."""

    graph: DataGraph
    pattern: Pattern
    raw: DataFrame
    metrics: dict = field(default_factory=dict)

    def relation(self) -> DataFrame:
        """The visible answer: all of ``raw``, or nothing if some pattern node has no match. The gate is part of the plan."""
        gate = self.raw.agg(F.countDistinct("pnode").alias("seen")).filter(F.col("seen") == len(self.pattern.nodes)).select(F.lit(1).alias("gate"))
        # one row or none
        return self.raw.withColumn("gate", F.lit(1)).join(F.broadcast(gate), "gate", "left_semi").select("pnode", "vid")

    def matches(self) -> bool:
        return self.raw.select("pnode").distinct().count() == len(self.pattern.nodes)

    def by_node(self) -> DataFrame:
        return self.relation().groupBy("pnode").agg(F.count("*").alias("n"))


def match(graph: DataGraph, pattern: Pattern, strategy: str = "support", *, index: DataFrame | None = None, labels: ReachLabels | Callable[[], ReachLabels] | None = None, steps: Steps | None = None, early_exit: bool = False, prune_sinks: bool = True) -> MatchResult:
    """The unique largest match of ``pattern`` in ``graph``.

    ``support``: bounded distances from candidate tails to candidate heads, then counters; ``matrix``: the same over a
    distance ``index`` of all pairs (unless given, its rows and columns of candidates, up to the largest bound, are built here); ``search``: breadth-first on the fly; ``labels``: the same
    behind reachability labels; ``frontier``: no pairs (for graphs of any size; ``steps``: its edge table, built here unless
    given); ``auto``: by estimated pairs. Where more than MOST_PAIRS are expected or found, the sweep takes over whatever
    was asked for (``metrics["strategy"]`` tells). Whatever is built here is counted in ``metrics["total_s"]``, not in ``match_s``."""
    began = time.perf_counter()
    pattern = normalize(pattern)
    masks = candidate_masks(graph, pattern, prune_sinks)
    if impossible(pattern):
        return MatchResult(graph, pattern, mask_to_rows(masks.limit(0), pattern))
    metrics: dict = {}
    if strategy not in ("auto", *STRATEGIES):
        raise ValueError(f"unknown strategy {strategy!r}")
    if strategy != "frontier" and index is None:
        masks = materialise(masks, "masks")
        sizes = {r["pnode"]: r["count"] for r in mask_to_rows(masks, pattern).groupBy("pnode").count().collect()}
        # counting a graph is dear: only where candidates could make too many pairs
        if strategy == "auto" or sum(sizes.get(e.tail, 0) * sizes.get(e.head, 0) for e in pattern.edges) > MOST_PAIRS:
            graph = graph.prepared()
            chosen = choose_strategy(pattern, sizes, graph.vertices.count(), graph.edges.count())
            strategy = chosen if "auto" == strategy or chosen == "frontier" else strategy

    def swept() -> DataFrame:
        metrics["strategy"], own = "frontier", steps or Steps.of(graph)
        metrics["index_s"] = time.perf_counter() - began
        kept, metrics["rounds"] = sweep(graph, pattern, masks, steps=own)
        return mask_to_rows(kept, pattern)

    metrics["strategy"] = strategy
    if strategy == "frontier":
        out = swept()
    else:
        alive = materialise(mask_to_rows(masks, pattern), "candidates")
        if strategy in ("support", "matrix"):
            if strategy == "matrix" and index is None:
                # the rows and columns that candidates ask for
                ends = [alive.filter(F.col("pnode").isin(sorted(names))).select("vid") for names in ({e.tail for e in pattern.edges}, {e.head for e in pattern.edges})]
                index = distance.all_pairs(graph, *ends, hops=None if any(e.hi is None for e in pattern.edges) else pattern.most_hops)
            metrics["index_s"] = time.perf_counter() - began
            try:
                out, log = refine(graph, pattern, alive, support_pairs(graph, pattern, alive, index, MOST_PAIRS), early_exit)
                metrics |= {"rounds": len(log.removed), "removed": log.removed, "failed_early": log.failed_early}
            except distance.TooManyPairs:
                out = swept()
        elif strategy == "search":
            out, metrics["rounds"] = search_refine(graph, pattern, alive)
        elif strategy == "labels":
            labels = labels() if callable(labels) else labels or ReachLabels.build(graph)
            metrics["index_s"] = time.perf_counter() - began
            out, metrics["rounds"] = labels_refine(graph, pattern, alive, labels)
    metrics["total_s"] = time.perf_counter() - began
    metrics["match_s"] = metrics["total_s"] - metrics.get("index_s", 0)
    return MatchResult(graph, pattern, out, metrics)


def matches(graph: DataGraph, pattern: Pattern, strategy: str = "support") -> bool:
    return match(graph, pattern, strategy, early_exit=True).matches()


def union(one: DataFrame, other: DataFrame) -> DataFrame:
    """The union of two relations (pnode, vid). If both satisfy a pattern's conditions, so does their union: each row keeps
    its witnesses. So the largest match is unique, and every match is part of it."""
    return one.select("pnode", "vid").unionByName(other.select("pnode", "vid")).distinct()


def simulate(graph: DataGraph, pattern: Pattern) -> MatchResult:
    """Plain simulation: every pattern edge is one edge; no distance work."""
    if not pattern.is_plain_simulation:
        raise ValueError("plain simulation takes patterns with bound 1 on all edges")
    pattern = normalize(pattern)
    alive = materialise(mask_to_rows(candidate_masks(graph, pattern, True), pattern), "candidates")
    spec = F.broadcast(graph.spark.createDataFrame([(k, e.tail, e.head) for k, e in enumerate(pattern.edges)] or [(0, "", "")], "pedge int, tail string, head string"))
    tail = alive.select(F.col("pnode").alias("tail"), F.col("vid").alias("src")).join(spec, "tail")
    head = alive.select(F.col("pnode").alias("head"), F.col("vid").alias("dst"))
    support = graph.plain_edges().join(tail, "src").join(head, ["head", "dst"]).select("pedge", F.col("src").alias("x"), F.col("dst").alias("y"))
    out, log = refine(graph, pattern, alive, support)
    return MatchResult(graph, pattern, out, {"rounds": len(log.removed)})


def match_many(graph: DataGraph, patterns: list[Pattern], index: DataFrame | None = None) -> dict[str, MatchResult]:
    """Several patterns over one shared, prepared graph and one bounded distance index (the largest bound of all)."""
    graph = graph.prepared()
    if index is None and not any(e.color or e.lo > 1 for p in patterns for e in p.edges):
        hops = None if any(e.hi is None for p in patterns for e in p.edges) else max(p.most_hops for p in patterns)
        index = materialise(distance.bounded(graph.plain_edges(), hops), "shared-index")
    return {p.name or str(k): match(graph, p, index=index) for k, p in enumerate(patterns)}


def match_together(graph: DataGraph, patterns: list[Pattern], strategy: str = "frontier") -> DataFrame:
    """(pattern, pnode, vid): the visible matches of many patterns, ``pattern`` being a place in the list. The patterns are
    put side by side, so that one pass serves as many of them as fit into a mask."""
    graph, out = graph.prepared(), None
    steps = Steps.of(graph) if strategy == "frontier" else None
    able = [k for k, p in enumerate(patterns) if not impossible(p)]
    for joined, places in side_by_side([normalize(patterns[k]) for k in able]):
        raw = materialise(match(graph, joined, strategy, steps=steps).raw, "together")
        parts = raw.select(F.regexp_extract("pnode", r"^g(\d+)_", 1).cast("int").alias("place"), F.regexp_extract("pnode", r"^g\d+_(.*)$", 1).alias("pnode"), "vid")
        sizes = F.broadcast(graph.spark.createDataFrame([(at, able[at], len(patterns[able[at]].nodes)) for at in places], "place int, pattern int, nodes int"))
        parts = parts.join(sizes, "place").select("pattern", "pnode", "vid", "nodes")
        whole = parts.groupBy("pattern", "nodes").agg(F.countDistinct("pnode").alias("seen")).filter("seen = nodes")
        one = parts.join(F.broadcast(whole.select("pattern")), "pattern", "left_semi").select("pattern", "pnode", "vid")
        out = one if out is None else out.unionByName(one)
    return out if out is not None else graph.spark.createDataFrame([], "pattern int, pnode string, vid long")


def result_sizes(graph: DataGraph, patterns: list[Pattern], matches: DataFrame) -> DataFrame:
    """(pattern, vertices, edges) of the witnessed result graphs of ``matches`` (as ``match_together`` gives them), together:
    an edge of a result graph is one pair of vertices, whatever pattern edges it witnesses."""
    out = matches.groupBy("pattern").agg(F.countDistinct("vid").alias("vertices"))
    pairs = None
    for joined, own in side_by_side([normalize(p) for p in patterns]):
        alive = materialise(matches.filter(F.col("pattern").isin(own)).select(F.concat(F.lit("g"), F.col("pattern"), F.lit("_"), F.col("pnode")).alias("pnode"), "vid"), "alive")
        owner = graph.spark.createDataFrame([(k, int(e.tail[1 : e.tail.index("_")])) for k, e in enumerate(joined.edges)] or [(-1, -1)], "pedge int, pattern int")
        one = edge_pairs(graph, joined, alive).join(F.broadcast(owner), "pedge").select("pattern", "x", "y").distinct()
        pairs = one if pairs is None else pairs.unionByName(one)
    edges = pairs.groupBy("pattern").agg(F.count("*").alias("edges"))
    return out.join(edges, "pattern", "left").select("pattern", "vertices", F.coalesce("edges", F.lit(0).cast("long")).alias("edges"))


def result_graph(result: MatchResult, witness: str = "bounded") -> tuple[DataFrame, DataFrame]:
    """Vertices (vid, pnodes) and edges (src, dst, p_from, p_to, dist) of the result graph. ``literal``: an edge for every
    pattern edge and pair of its matches, however many; ``bounded``: only pairs that witness it, with their distance."""
    relation = materialise(result.relation(), "relation")
    pattern = result.pattern
    vertices = relation.groupBy("vid").agg(F.sort_array(F.collect_set("pnode")).alias("pnodes"))
    spec = F.broadcast(result.graph.spark.createDataFrame([(k, e.tail, e.head) for k, e in enumerate(pattern.edges)] or [(-1, "", "")], "pedge int, p_from string, p_to string"))
    if witness == "literal":
        # rows of a relation differ and so do the links: pairs need no comparison with each other
        tail = relation.withColumnRenamed("pnode", "p_from").withColumnRenamed("vid", "src").join(spec.select("p_from", "p_to").distinct(), "p_from")
        head = relation.select(F.col("pnode").alias("p_to"), F.col("vid").alias("dst"))
        n = relation.count()
        if n > BROADCAST_ROWS:
            # few names, many rows: each name's heads are dealt over parts, and its tails go to all of them
            head = head.withColumn("part", F.pmod(F.xxhash64("dst"), F.lit(PARTS)).cast("int"))
            pairs = tail.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1)))).join(head, ["p_to", "part"])
        else:
            pairs = tail.repartition(result.graph.spark.sparkContext.defaultParallelism, "src").join(sent(head, n), "p_to")
        return vertices, pairs.select("src", "dst", "p_from", "p_to", F.lit(None).cast("int").alias("dist"))
    pairs = edge_pairs(result.graph, pattern, relation)
    return vertices, pairs.join(spec, "pedge").select(F.col("x").alias("src"), F.col("y").alias("dst"), "p_from", "p_to", "dist").distinct()


def check_match(graph: DataGraph, pattern: Pattern, relation: DataFrame, maximal: bool = False) -> DataFrame:
    """What is wrong with a given relation: (pnode, vid, problem) for rows that fail their condition or lack a witness for an
    edge of the pattern as it is given; with ``maximal``, also for rows of the largest match that it leaves out."""
    relation = materialise(relation.select("pnode", "vid").distinct(), "relation")
    cand = mask_to_rows(candidate_masks(graph, pattern), pattern)
    found = relation.join(cand, ["pnode", "vid"], "left_anti").withColumn("problem", F.lit("condition"))
    if pattern.edges:
        support = support_pairs(graph, pattern, relation)
        spec = F.broadcast(graph.spark.createDataFrame([(k, e.tail) for k, e in enumerate(pattern.edges)], "pedge int, pnode string"))
        alone = relation.join(spec, "pnode").join(support.select("pedge", F.col("x").alias("vid")).distinct(), ["pedge", "vid"], "left_anti")
        found = found.unionByName(alone.select("pnode", "vid", F.concat(F.lit("edge "), F.col("pedge").cast("string")).alias("problem")))
    if maximal:
        found = found.unionByName(match(graph, pattern).raw.join(relation, ["pnode", "vid"], "left_anti").select("pnode", "vid", F.lit("left out").alias("problem")))
    return found
