"""Generators of patterns and update lists from a data graph."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Atom, DataGraph, Pattern, PatternEdge, PatternNode
from . import distance


def generate_pattern(graph: DataGraph, nodes: int, edges: int, k: int, spread: int = 1, star: float = 0.0, seed: int = 1, attributes: tuple[str, ...] = (), bound_policy: str = "upto", acyclic: bool = False, label_only: bool = False) -> Pattern:
    """A pattern of ``nodes`` and ``edges`` with bounds around ``k``.

    Tree phase: from a base vertex, each new node is witnessed by a vertex within the new edge's bound of an earlier
    witness, and its condition is drawn from what that vertex is; so the tree always matches. Extra edges then join random
    nodes and may break the match. ``bound_policy``: ``upto`` draws bounds from k - spread..k, ``around`` from
    k - spread..k + spread. The base is drawn from all vertices with an out-edge, a witness from the whole neighbourhood
    within its bound (no bound: from all that can be reached): each time the vertex with the least hash under a drawn seed,
    so the driver gets one vertex, whatever the number to choose from."""
    dice = random.Random(seed)
    attributes = attributes or tuple(c for c in graph.vertices.columns if c != "vid")
    out = graph.plain_edges()

    def bound() -> int | None:
        if dice.random() < star:
            return None
        return max(1, dice.randint(k - spread, k + (spread if bound_policy == "around" else 0)))

    def condition(vid: int) -> tuple[Atom, ...]:
        row = graph.vertices.filter(F.col("vid") == vid).first().asDict()
        known = [a for a in attributes if row.get(a) is not None]
        atoms = []
        for a in dice.sample(known, min(len(known), 1 if label_only else dice.randint(1, 2))):
            v = row[a]
            atoms.append(Atom(a, "=" if isinstance(v, str | bool) else dice.choice(("<=", ">=")), v))
        return tuple(atoms)

    def drawn(vids: DataFrame) -> int | None:
        """One of the vertices ``vids`` (vid), each as likely."""
        order = F.struct(F.xxhash64("vid", F.lit(dice.getrandbits(62))).alias("order"), "vid")
        least = vids.agg(F.min(order).alias("least")).first()["least"]
        return None if least is None else least["vid"]

    back = out.select(F.col("dst").alias("src"), F.col("src").alias("dst"))

    def neighbourhood(vid: int, hops: int | None) -> DataFrame:
        start = graph.spark.createDataFrame([(vid,)], "vid long")
        if hops is None:
            return distance.bounded(out, None, start).select(F.col("dst").alias("vid"))
        return distance.set_frontier(back, start, hops).select("vid")

    base = drawn(out.select(F.col("src").alias("vid")))
    if base is None:
        raise ValueError("a graph without edges has no base vertex")
    witness = [base]
    tree: list[PatternEdge] = []
    for i in range(1, nodes):
        for _ in range(20):
            parent, b = dice.randrange(i), bound()
            found = drawn(neighbourhood(witness[parent], b).filter(~F.col("vid").isin(witness)))
            if found is not None:
                witness.append(found)
                tree.append(PatternEdge(f"u{parent}", f"u{i}", b))
                break
        else:
            break
    made = [PatternNode(f"u{i}", condition(v)) for i, v in enumerate(witness)]
    have = {(e.tail, e.head) for e in tree}
    open_ = [(a, b) for a in range(len(made)) for b in range(len(made)) if a != b and (f"u{a}", f"u{b}") not in have and (a < b or not acyclic)]
    extra = [PatternEdge(f"u{a}", f"u{b}", bound()) for a, b in dice.sample(open_, min(len(open_), max(0, edges - len(tree))))]
    return Pattern(tuple(made), tuple(tree + extra), f"G{seed}")
