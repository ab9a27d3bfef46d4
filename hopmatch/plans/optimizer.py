"""Rewrites of patterns and the choice of a strategy."""

from __future__ import annotations

from dataclasses import replace

from ..model import Atom, Pattern, PatternEdge

#: Support pairs up to which they are kept as a table; beyond, the frontier sweep is used, whose state is one row a node.
MOST_PAIRS = 50_000_000


def contradictory(atoms: tuple[Atom, ...]) -> bool:
    """Whether the comparisons of one attribute exclude each other."""
    for attr in {a.attr for a in atoms}:
        own = [a for a in atoms if a.attr == attr]
        fixed = {a.value for a in own if a.op == "="}
        if len(fixed) > 1:
            return True
        tests = {"=": lambda x, y: x == y, "!=": lambda x, y: x != y, "<": lambda x, y: x < y, "<=": lambda x, y: x <= y, ">": lambda x, y: x > y, ">=": lambda x, y: x >= y}
        try:
            if any(not tests[a.op](v, a.value) for v in fixed for a in own):
                return True
            low, high = [a for a in own if a.op in (">", ">=")], [a for a in own if a.op in ("<", "<=")]
            if any(g.value > s.value or (g.value == s.value and (g.op == ">" or s.op == "<")) for g in low for s in high):
                return True
        except TypeError:
            pass
    return False


def normalize(pattern: Pattern) -> Pattern:
    """Repeated comparisons once; of edges between the same nodes, those that a tighter one implies go."""
    nodes = tuple(replace(n, atoms=tuple(dict.fromkeys(n.atoms))) for n in pattern.nodes)

    def implied(e: PatternEdge, by: PatternEdge) -> bool:
        same = (e.tail, e.head) == (by.tail, by.head) and e.color in (None, by.color)
        return same and e.lo <= by.lo and (e.hi is None or (by.hi is not None and by.hi <= e.hi))

    edges = tuple(dict.fromkeys(pattern.edges))
    edges = tuple(e for e in edges if not any(o != e and implied(e, o) for o in edges))
    return replace(pattern, nodes=nodes, edges=edges)


def impossible(pattern: Pattern) -> bool:
    return any(contradictory(n.atoms) for n in pattern.nodes)


def choose_strategy(pattern: Pattern, candidates: dict[str, int], vertices: int, edges: int) -> str:
    """``support`` while the support pairs are expected to stay a modest table, ``frontier`` beyond. The expected pairs of
    an edge are its tails times the heads within reach of one, by the mean degree."""
    degree = edges / max(1, vertices)
    pairs = 0.0
    for e in pattern.edges:
        heads = candidates.get(e.head, 0)
        reached = heads if e.hi is None else min(heads, heads / max(1, vertices) * max(1.0, degree) ** e.hi)
        pairs += candidates.get(e.tail, 0) * reached
    return "support" if pairs <= MOST_PAIRS else "frontier"
