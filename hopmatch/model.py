"""Patterns (driver side) and data graphs (DataFrames)."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import cached_property
from typing import Any

from pyspark.sql import DataFrame

OPERATORS = ("=", "!=", "<", "<=", ">", ">=")
#: Bits of a state mask; wider patterns are refused.
MOST_NODES = 62


@dataclass(frozen=True)
class Atom:
    """``attr op value``; false where the attribute is undefined (null), for every operator."""

    attr: str
    op: str
    value: Any

    def __post_init__(self) -> None:
        if self.op not in OPERATORS:
            raise ValueError(f"unknown comparison {self.op!r}")

    def sql(self) -> str:
        value = "'" + self.value.replace("'", "''") + "'" if isinstance(self.value, str) else repr(self.value)
        return f"{self.attr} {'<>' if self.op == '!=' else self.op} {value}"


@dataclass(frozen=True)
class PatternNode:
    name: str
    atoms: tuple[Atom, ...] = ()

    def sql(self) -> str:
        return " AND ".join(f"({a.sql()})" for a in self.atoms) or "TRUE"


@dataclass(frozen=True)
class PatternEdge:
    """A path of lo..hi edges (hi None: any length), optionally over edges of one colour."""

    tail: str
    head: str
    hi: int | None = 1
    lo: int = 1
    color: str | None = None

    def __post_init__(self) -> None:
        if self.lo < 1 or (self.hi is not None and self.hi < self.lo):
            raise ValueError(f"bounds {self.lo}..{self.hi}")


@dataclass(frozen=True)
class Pattern:
    nodes: tuple[PatternNode, ...]
    edges: tuple[PatternEdge, ...] = ()
    name: str = field(default="", compare=False)

    def __post_init__(self) -> None:
        names = [n.name for n in self.nodes]
        if len(set(names)) != len(names):
            raise ValueError("node names repeat")
        if len(names) > MOST_NODES:
            raise ValueError(f"more than {MOST_NODES} pattern nodes")
        for e in self.edges:
            if e.tail not in names or e.head not in names:
                raise ValueError(f"edge {e.tail} -> {e.head} has no such node")

    @cached_property
    def index(self) -> dict[str, int]:
        return {n.name: k for k, n in enumerate(self.nodes)}

    def out_edges(self, node: str) -> list[int]:
        return [k for k, e in enumerate(self.edges) if e.tail == node]

    @cached_property
    def levels(self) -> list[list[str]] | None:
        """Nodes by level, those without out-edges first, each level depending on earlier ones only; None if cyclic."""
        done: set[str] = set()
        out: list[list[str]] = []
        while len(done) < len(self.nodes):
            level = [n.name for n in self.nodes if n.name not in done and all(self.edges[k].head in done for k in self.out_edges(n.name))]
            if not level:
                return None
            out.append(level)
            done |= set(level)
        return out

    @property
    def is_dag(self) -> bool:
        return self.levels is not None

    @property
    def is_plain_simulation(self) -> bool:
        return all(e.lo == e.hi == 1 and e.color is None for e in self.edges)

    @property
    def most_hops(self) -> int:
        return max((e.hi for e in self.edges if e.hi is not None), default=0)

    def uniform(self, bound: int | None) -> Pattern:
        """The pattern with one bound on all edges."""
        return replace(self, edges=tuple(replace(e, hi=bound, lo=1) for e in self.edges))

    def with_edges(self, *edges: PatternEdge) -> Pattern:
        return replace(self, edges=(*self.edges, *edges))


def side_by_side(patterns: list[Pattern], most: int = MOST_NODES) -> list[tuple[Pattern, list[int]]]:
    """Patterns joined into few larger ones without common nodes, each of ``most`` nodes and edges at most, with the places of
    their parts in the list. Nodes of the k-th part are called ``g<k>_<name>``; parts do not influence each other's largest
    raw match."""
    out: list[tuple[list[int], list[PatternNode], list[PatternEdge]]] = []
    for k, p in enumerate(patterns):
        if not out or len(out[-1][1]) + len(p.nodes) > most or len(out[-1][2]) + len(p.edges) > most:
            out.append(([], [], []))
        own, nodes, edges = out[-1]
        own.append(k)
        nodes += [replace(n, name=f"g{k}_{n.name}") for n in p.nodes]
        edges += [replace(e, tail=f"g{k}_{e.tail}", head=f"g{k}_{e.head}") for e in p.edges]
    return [(Pattern(tuple(nodes), tuple(edges)), own) for own, nodes, edges in out]


@dataclass(frozen=True)
class DataGraph:
    """vertices: vid and attribute columns (null: undefined); edges: src, dst, optionally color; edges are a set."""

    vertices: DataFrame
    edges: DataFrame

    @property
    def spark(self):
        return self.vertices.sparkSession

    def plain_edges(self, color: str | None = None) -> DataFrame:
        edges = self.edges if color is None else self.edges.filter(self.edges["color"] == color)
        return edges.select("src", "dst").distinct() if "color" in self.edges.columns else edges.select("src", "dst")

    def with_edges(self, edges: DataFrame) -> DataGraph:
        return DataGraph(self.vertices, edges)

    def prepared(self) -> DataGraph:
        """Vertices and edges written once, for loops that read them again and again."""
        from .plans.lineage import materialise

        return DataGraph(materialise(self.vertices, "vertices"), materialise(self.edges, "edges"))
