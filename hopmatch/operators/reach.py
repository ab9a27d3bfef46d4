"""Reachability labels (a two-hop cover on strongly connected components) and what they filter.

Labels are for graphs whose edges fit one task (``MOST_EDGES``, checked); the frontier sweep needs none and serves the rest."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DataGraph, Pattern
from ..plans.lineage import materialise
from . import search

MOST_EDGES = 20_000_000


class _Heads:
    """Heads by tail, as ``strong_components`` asks for them."""

    def __init__(self, n: int, tails: np.ndarray, heads: np.ndarray) -> None:
        order = np.argsort(tails, kind="stable")
        self.heads, self.first = heads[order].astype(np.int32), np.searchsorted(tails[order], np.arange(n + 1))

    def get(self, v: int, _none: tuple = ()) -> list[int]:
        return self.heads[self.first[v] : self.first[v + 1]].tolist()


def strong_components(nodes: Iterable[int], out: dict[int, list[int]] | _Heads) -> dict[int, int]:
    """Component (its least vertex) of every vertex; depth-first with an explicit stack."""
    order, low, on, stack, comp = {}, {}, set(), [], {}
    for root in nodes:
        if root in order:
            continue
        work = [(root, iter(out.get(root, ())))]
        order[root] = low[root] = len(order)
        stack.append(root)
        on.add(root)
        while work:
            v, it = work[-1]
            for w in it:
                if w not in order:
                    order[w] = low[w] = len(order)
                    stack.append(w)
                    on.add(w)
                    work.append((w, iter(out.get(w, ()))))
                    break
                if w in on:
                    low[v] = min(low[v], order[w])
            else:
                work.pop()
                if work:
                    low[work[-1][0]] = min(low[work[-1][0]], low[v])
                if low[v] == order[v]:
                    own = []
                    while True:
                        w = stack.pop()
                        on.discard(w)
                        own.append(w)
                        if w == v:
                            break
                    least = min(own)
                    comp.update((w, least) for w in own)
    return comp


def hub_labels(nodes: list[int], out: dict[int, set[int]], into: dict[int, set[int]]) -> tuple[dict[int, set[int]], dict[int, set[int]]]:
    """Hubs that a vertex reaches and hubs that reach it (itself included), on an acyclic graph: vertices in descending
    degree sweep forward and backward, and a sweep stops where the labels so far already answer."""
    reaches: dict[int, set[int]] = {v: set() for v in nodes}
    reached: dict[int, set[int]] = {v: set() for v in nodes}
    for hub in sorted(nodes, key=lambda v: (-(len(out.get(v, ())) + 1) * (len(into.get(v, ())) + 1), v)):
        for near, mark, other in ((out, reached, reaches), (into, reaches, reached)):
            todo, seen = deque([hub]), {hub}
            while todo:
                v = todo.popleft()
                if v != hub and not other[hub].isdisjoint(mark[v]):
                    continue
                mark[v].add(hub)
                for w in near.get(v, ()):
                    if w not in seen:
                        seen.add(w)
                        todo.append(w)
    return reaches, reached


@dataclass(frozen=True)
class ReachLabels:
    """labels: vid, comp, cyclic (its component has a cycle), hubs_out, hubs_in (of the component)."""

    labels: DataFrame

    @classmethod
    def build(cls, graph: DataGraph, most_edges: int = MOST_EDGES) -> ReachLabels:
        edges = graph.plain_edges()
        n = edges.count()
        if n > most_edges:
            raise ValueError(f"{n} edges: more than one task labels ({most_edges}); use the frontier strategy")

        def label(table: pa.Table) -> pa.Table:
            # places in ids take the names of vertices: edges stay in arrays, and a vertex's heads are listed when it is entered
            src, dst = (table.column(c).drop_null().to_numpy() for c in ("src", "dst"))
            ids = np.unique(np.concatenate([src, dst]))
            linked = table.filter(pc.is_valid(table.column("dst")))
            tails, heads = (np.searchsorted(ids, linked.column(c).to_numpy()) for c in ("src", "dst"))
            comp = np.zeros(len(ids), np.int64)
            for v, least in strong_components(range(len(ids)), _Heads(len(ids), tails, heads)).items():
                comp[v] = least
            ends = comp[tails], comp[heads]
            cyclic = np.isin(comp, ends[0][ends[0] == ends[1]])
            across = np.unique(np.stack(ends, axis=1)[ends[0] != ends[1]], axis=0)
            down: dict[int, set[int]] = {}
            up: dict[int, set[int]] = {}
            for v, w in across.tolist():
                down.setdefault(v, set()).add(w)
                up.setdefault(w, set()).add(v)
            reaches, reached = hub_labels(np.unique(comp).tolist(), down, up)
            named = lambda hubs: ids[sorted(hubs)].tolist()
            own = comp.tolist()
            return pa.table({"vid": pa.array(ids, pa.int64()), "comp": pa.array(ids[comp], pa.int64()), "cyclic": pa.array(cyclic), "hubs_out": pa.array([named(reaches[c]) for c in own], pa.list_(pa.int64())), "hubs_in": pa.array([named(reached[c]) for c in own], pa.list_(pa.int64()))})

        alone = graph.vertices.select(F.col("vid").alias("src"), F.lit(None).cast("long").alias("dst"))
        rows = edges.unionByName(alone).groupBy(F.lit(0).alias("all")).applyInArrow(lambda t: label(t.select(["src", "dst"])), "vid long, comp long, cyclic boolean, hubs_out array<long>, hubs_in array<long>")
        return cls(materialise(rows, "reach-labels"))

    def reaches(self, pairs: DataFrame) -> DataFrame:
        """Those of ``pairs`` (x, y, ...) joined by a nonempty path: within a component if it has a cycle, else by a common
        hub. A vertex reaches itself through a cycle only."""
        one = self.labels.select(F.col("vid").alias("x"), F.col("comp").alias("cx"), "cyclic", "hubs_out")
        two = self.labels.select(F.col("vid").alias("y"), F.col("comp").alias("cy"), "hubs_in")
        same = F.col("cx") == F.col("cy")
        return pairs.join(one, "x").join(two, "y").filter((same & F.col("cyclic")) | (~same & F.arrays_overlap("hubs_out", "hubs_in"))).select(*pairs.columns)

    def between(self, tails: DataFrame, heads: DataFrame) -> DataFrame:
        """(x, y) of ``tails`` (x) and ``heads`` (y) joined by a nonempty path. They meet at hubs and in components with a
        cycle, so pairs that no path joins are never formed."""
        one = self.labels.join(tails.select(F.col("x").alias("vid")).distinct(), "vid").select(F.col("vid").alias("x"), F.col("comp").alias("cx"), "cyclic", "hubs_out")
        two = self.labels.join(heads.select(F.col("y").alias("vid")).distinct(), "vid").select(F.col("vid").alias("y"), F.col("comp").alias("cy"), "hubs_in")
        hub = one.select("x", "cx", F.explode("hubs_out").alias("hub")).join(two.select("y", "cy", F.explode("hubs_in").alias("hub")), "hub")
        inner = one.filter("cyclic").select("x", "cx").join(two.select("y", "cy"), F.col("cx") == F.col("cy"))
        return hub.filter("cx <> cy").select("x", "y").unionByName(inner.select("x", "y")).distinct()

    def condensation(self) -> DataFrame:
        """Components as the labels have them; ``condense.condense`` finds them without labels, at any size."""
        return self.labels.select("vid", "comp", "cyclic")


def labels_refine(graph: DataGraph, pattern: Pattern, alive: DataFrame, labels: ReachLabels) -> tuple[DataFrame, int]:
    """Search, but only from tails whose labels meet those of some candidate head; labels alone answer unbounded edges.
    Hubs of heads are gathered for each pattern edge, so no pairs are formed."""
    spec = F.broadcast(graph.spark.createDataFrame([(k, e.tail, e.head) for k, e in enumerate(pattern.edges)], "pedge int, tail string, head string"))
    own = labels.labels
    heads = alive.withColumnRenamed("pnode", "head").join(spec, "head").join(own, "vid")
    hubs = heads.select("pedge", F.explode("hubs_in").alias("hub")).distinct()
    inner = heads.filter("cyclic").select("pedge", "comp").distinct()
    tails = alive.withColumnRenamed("pnode", "tail").join(spec, "tail").join(own, "vid").select("pedge", F.col("vid").alias("x"), "comp", "cyclic", "hubs_out")
    by_hub = tails.select("pedge", "x", F.explode("hubs_out").alias("hub")).join(hubs, ["pedge", "hub"], "left_semi").select("pedge", "x")
    by_comp = tails.filter("cyclic").join(inner, ["pedge", "comp"], "left_semi").select("pedge", "x")
    allowed = materialise(by_hub.unionByName(by_comp).distinct(), "label-allowed")
    return search.search_refine(graph, pattern, alive, allowed)
