"""Subgraph isomorphism baselines: chains of edge joins, plain or with look-ahead pruning."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.predicates import node_column
from ..model import DataGraph, Pattern, PatternNode
from ..plans.lineage import materialise


#: Rows of a product of unconnected pieces that are accepted.
MOST_PRODUCT = 50_000_000


def _order(pattern: Pattern, sizes: dict[str, int] | None) -> list[str]:
    """Each node after the first touches an earlier one where possible; small candidate sets first if sizes are known."""
    names = [n.name for n in pattern.nodes]
    rank = {n: (sizes or {}).get(n, k) for k, n in enumerate(names)}
    out: list[str] = []
    while len(out) < len(names):
        touching = [n for n in names if n not in out and any({e.tail, e.head} & set(out) and n in (e.tail, e.head) for e in pattern.edges)]
        out.append(min(touching or [n for n in names if n not in out], key=lambda n: rank[n]))
    return out


def _domains(graph: DataGraph, pattern: Pattern, lookahead: bool) -> dict[str, DataFrame]:
    edges = graph.plain_edges()
    domains = {n.name: graph.vertices.filter(node_column(n)).select("vid") for n in pattern.nodes}
    if not lookahead:
        return domains
    # degrees: an embedding needs as many different out- and in-neighbours as the pattern node has
    real = edges.filter("src <> dst")
    out_deg, in_deg = real.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("d")), real.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("d"))
    for name in domains:
        for degrees, need in ((out_deg, len({e.head for e in pattern.edges if e.tail == name and e.head != name})), (in_deg, len({e.tail for e in pattern.edges if e.head == name and e.tail != name}))):
            if need:
                domains[name] = domains[name].join(degrees.filter(F.col("d") >= need), "vid", "left_semi")
    # neighbours of one kind: as many different ones as the pattern node has with the same condition
    for n in pattern.nodes:
        for out in (True, False):
            kinds = Counter(pattern.nodes[pattern.index[m]].atoms for m in {(e.head if out else e.tail) for e in pattern.edges if (e.tail if out else e.head) == n.name} - {n.name})
            for atoms, need in kinds.items():
                if need > 1:
                    near, far = ("src", "dst") if out else ("dst", "src")
                    fit = graph.vertices.filter(node_column(PatternNode("", atoms))).select(F.col("vid").alias(far))
                    rich = real.join(fit, far, "left_semi").groupBy(F.col(near).alias("vid")).agg(F.count("*").alias("d")).filter(F.col("d") >= need)
                    domains[n.name] = domains[n.name].join(rich, "vid", "left_semi")
    # mutual semi-joins along the pattern's edges: a vertex needs a neighbour in each neighbouring domain
    for _ in range(2):
        domains = {n: materialise(d, "domain") for n, d in domains.items()}
        for e in pattern.edges:
            step = edges.join(domains[e.head].withColumnRenamed("vid", "dst"), "dst", "left_semi").select(F.col("src").alias("vid"))
            domains[e.tail] = domains[e.tail].join(step, "vid", "left_semi")
            step = edges.join(domains[e.tail].withColumnRenamed("vid", "src"), "src", "left_semi").select(F.col("dst").alias("vid"))
            domains[e.head] = domains[e.head].join(step, "vid", "left_semi")
    return {n: materialise(d, "domain") for n, d in domains.items()}


def isomorphisms(graph: DataGraph, pattern: Pattern, method: str = "enumerate", induced: bool = False) -> DataFrame:
    """One row for each embedding, a column for each pattern node: pattern edges are edges, different nodes are different
    vertices; ``induced``: pairs without a pattern edge have no edge either. ``lookahead`` first prunes each node's domain
    by degrees, by numbers of neighbours of a kind and by its neighbours' domains, starts from the smallest, and before each
    extension narrows the domains ahead to neighbours of what is placed. A pattern in several pieces has the product of
    their embeddings, which is refused beyond MOST_PRODUCT rows."""
    if method not in ("enumerate", "lookahead"):
        raise ValueError(f"unknown method {method!r}")
    domains = _domains(graph, pattern, method == "lookahead")
    sizes = {n: d.count() for n, d in domains.items()} if method == "lookahead" else None
    edges = graph.plain_edges()
    order = _order(pattern, sizes)
    out = domains[order[0]].withColumnRenamed("vid", order[0])
    placed = [order[0]]
    out = _closed(out, edges, pattern, placed)
    for name in order[1:]:
        link = next((e for e in pattern.edges if name in (e.tail, e.head) and ({e.tail, e.head} - {name}) & set(placed)), None)
        domain = domains[name].withColumnRenamed("vid", name)
        if link is None:
            out = materialise(out, "embeddings")
            if out.count() * domain.count() > MOST_PRODUCT:
                raise ValueError(f"more than {MOST_PRODUCT} rows: match the pieces of the pattern apart")
            out = out.crossJoin(domain)
        elif link.head == name:
            out = out.join(edges.select(F.col("src").alias(link.tail), F.col("dst").alias(name)), link.tail).join(domain, name, "left_semi")
        else:
            out = out.join(edges.select(F.col("dst").alias(link.head), F.col("src").alias(name)), link.head).join(domain, name, "left_semi")
        apart: Column = F.lit(True)
        for other in placed:
            apart = apart & (F.col(name) != F.col(other))
        out = out.filter(apart)
        placed.append(name)
        out = _closed(out, edges, pattern, placed, link)
        if method == "lookahead" and len(placed) < len(order):
            out = materialise(out, "embeddings")
            here = out.select(F.col(name).alias("at")).distinct()
            for e in pattern.edges:
                ahead, near, far = (e.head, "src", "dst") if e.tail == name else (e.tail, "dst", "src")
                if name in (e.tail, e.head) and ahead not in placed:
                    step = edges.select(F.col(near).alias("at"), F.col(far).alias("vid")).join(here, "at", "left_semi").select("vid")
                    domains[ahead] = domains[ahead].join(step, "vid", "left_semi")
    if induced:
        has = {(e.tail, e.head) for e in pattern.edges}
        for a in placed:
            for b in placed:
                if (a, b) not in has:
                    out = out.join(edges.select(F.col("src").alias(a), F.col("dst").alias(b)) if a != b else edges.filter("src = dst").select(F.col("src").alias(a)), [a, b] if a != b else [a], "left_anti")
    return out.select(*[n.name for n in pattern.nodes])


def _closed(out: DataFrame, edges: DataFrame, pattern: Pattern, placed: list[str], used=None) -> DataFrame:
    """Check the pattern edges between the newest node and those placed before."""
    new = placed[-1]
    for e in pattern.edges:
        if e is not used and new in (e.tail, e.head) and {e.tail, e.head} <= set(placed):
            if e.tail == e.head:
                out = out.join(edges.filter("src = dst").select(F.col("src").alias(new)), new, "left_semi")
            else:
                out = out.join(edges.select(F.col("src").alias(e.tail), F.col("dst").alias(e.head)), [e.tail, e.head], "left_semi")
    return out


def embedding_pairs(embeddings: DataFrame) -> DataFrame:
    """Distinct (pnode, vid) over all embeddings."""
    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("pnode"), F.col(c).alias("vid")) for c in embeddings.columns])).alias("p")
    return embeddings.select(pairs).select("p.pnode", "p.vid").distinct()
