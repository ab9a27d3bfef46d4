"""The experiment sweeps as functions: each returns plain rows, ready to be averaged or plotted.

``python -m hopmatch.experiments.suites <sf_dir> <effectiveness|strategies|updates|deletions|insertions>`` prints them. The
queries ``exp_*`` and ``m_*`` hold what such sweeps find against SQL; here are the times, and patterns drawn from the graph."""

from __future__ import annotations

import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import DataGraph
from ..operators import distance, isomorphism, metrics, updates
from ..operators.generate import generate_pattern
from ..operators.incremental import MatchState
from ..operators.match import match
from ..operators.reach import ReachLabels
from ..operators.sweep import Steps
from ..plans.lineage import materialise
from ..sources import graphs
from . import patterns


def _timed(df: DataFrame) -> tuple[int, float]:
    began = time.perf_counter()
    return df.count(), time.perf_counter() - began


def effectiveness(graph: DataGraph, n: int = 20, nodes: int = 4, edges: int = 4, k: int = 3) -> list[dict]:
    """Generated patterns: matches for each pattern node by the relation and by isomorphism at bound 1; an empty answer is a
    failed pattern."""
    graph, out = graph.prepared(), []
    for seed in range(n):
        p = generate_pattern(graph, nodes, edges, k, seed=seed)
        began = time.perf_counter()
        related = match(graph, p).relation().count()
        took = time.perf_counter() - began
        pairs = isomorphism.embedding_pairs(isomorphism.isomorphisms(graph, p.uniform(1), "lookahead"))
        isomorphic, iso_took = _timed(pairs)
        out.append({"seed": seed, "relation": related / len(p.nodes), "isomorphism": isomorphic / len(p.nodes), "relation_s": round(took, 2), "isomorphism_s": round(iso_took, 2)})
    return out


def strategies(graph: DataGraph, which=("matrix", "search", "labels", "frontier", "support"), pattern=patterns.V2) -> list[dict]:
    """Seconds to match by strategy, without and with what is built beforehand; all must agree."""
    graph = graph.prepared()
    began = time.perf_counter()
    index = distance.bounded(graph.plain_edges(), pattern.most_hops or None).cache()
    index.count()
    index_s = time.perf_counter() - began
    began = time.perf_counter()
    labels = ReachLabels.build(graph)
    labels_s = time.perf_counter() - began
    began = time.perf_counter()
    steps = Steps.of(graph)
    steps_s = time.perf_counter() - began
    out = []
    for s in which:
        began = time.perf_counter()
        found = match(graph, pattern, s, index=index if s == "matrix" else None, labels=labels, steps=steps).raw.count()
        took = time.perf_counter() - began
        out.append({"strategy": s, "matches": found, "match_s": round(took, 2), "total_s": round(took + {"matrix": index_s, "labels": labels_s, "frontier": steps_s}.get(s, 0.0), 2)})
    if len({r["matches"] for r in out}) != 1:
        raise AssertionError(f"strategies disagree: {out}")
    return out


def update_sweep(graph: DataGraph, wider: DataFrame, sizes=(4, 400, 800, 1600, 3200), insert_share: float = 0.5, pattern=patterns.V2) -> tuple[list[dict], int | None]:
    """Maintenance against matching anew (which pays for its distances), by update size; and the size where the latter
    begins to win. Each list is applied to the same state; its affected areas are counted after the clock has stopped."""
    state, out = MatchState.start(graph, pattern), []
    for n in sizes:
        delta = materialise(updates.mixed(state.graph.plain_edges(), wider, n, insert_share), "delta")
        began = time.perf_counter()
        update = state.apply(delta)
        update.after.raw.count()
        maintained = time.perf_counter() - began
        changed = materialise(update.after.graph.plain_edges(), "edges")
        began = time.perf_counter()
        fresh = MatchState.start(state.graph.with_edges(changed), pattern)
        fresh.raw.count()
        anew = time.perf_counter() - began
        if not fresh.raw.exceptAll(update.after.raw).unionByName(update.after.raw.exceptAll(fresh.raw)).isEmpty():
            raise AssertionError("maintenance and matching anew disagree")
        out.append({"updates": n, "maintained_s": round(maintained, 2), "anew_s": round(anew, 2)} | {r["measure"]: r["n"] for r in metrics.affected(update).collect()})
    return out, metrics.crossover([(r["updates"], r["maintained_s"], r["anew_s"]) for r in out])


def main(sf_dir: str, what: str) -> None:
    spark = SparkSession.builder.getOrCreate()
    graph = graphs.copurchase(spark, sf_dir, 0.03)
    if what == "effectiveness":
        rows = effectiveness(graph)
        failed = {m: metrics.failed_patterns({str(r["seed"]): r[m] > 0 for r in rows}) for m in ("relation", "isomorphism")}
        print(*rows, failed, sep="\n")
    elif what == "strategies":
        print(*strategies(graph), sep="\n")
    elif what in ("updates", "deletions", "insertions"):
        rows, cross = update_sweep(graph, graphs.copurchase(spark, sf_dir, 0.02).edges.select(F.col("src"), F.col("dst")), insert_share={"updates": 0.5, "deletions": 0.0, "insertions": 1.0}[what])
        print(*rows, f"crossover: {cross}", sep="\n")
    else:
        raise SystemExit(__doc__)


if __name__ == "__main__":
    main(*sys.argv[1:3])
