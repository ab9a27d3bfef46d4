"""Patterns for the experiments, drawn over the attributes' known domains: the same for every table, so that SQL can check
what they find. ``operators.generate`` draws patterns from a graph instead."""

from __future__ import annotations

import random
from dataclasses import replace

from ..model import Atom, Pattern, PatternEdge, PatternNode

#: Part types and brands of the given tables.
TYPES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")
BRANDS = tuple(f"Brand#{k}" for k in range(1, 26))


def _part(dice: random.Random) -> tuple[Atom, ...]:
    kind = dice.randrange(4)
    if kind == 0:
        return (Atom("p_type", "=", dice.choice(TYPES)),)
    if kind == 1:
        return (Atom("p_brand", "=", dice.choice(BRANDS)),)
    if kind == 2:
        return (Atom("p_type", "=", dice.choice(TYPES)), Atom("p_size", dice.choice((">", "<=")), dice.randint(15, 35)))
    return (Atom("p_size", dice.choice(("<", ">=")), dice.randint(20, 30)), Atom("p_retailprice", dice.choice(("<", ">=")), 1000))


def drawn(nodes: int, edges: int, k: int, seed: int, acyclic: bool = True, condition=_part) -> Pattern:
    """A tree from node 0, then random edges (towards later nodes if ``acyclic``), with bounds from max(1, k - 1)..k."""
    dice = random.Random(seed)
    made = tuple(PatternNode(f"u{i}", condition(dice)) for i in range(nodes))
    tree = [(dice.randrange(i), i) for i in range(1, nodes)]
    rest = [(a, b) for a in range(nodes) for b in range(nodes) if a != b and (a, b) not in tree and (a < b or not acyclic)]
    pairs = tree + dice.sample(rest, min(len(rest), max(0, edges - len(tree))))
    return Pattern(made, tuple(PatternEdge(f"u{a}", f"u{b}", dice.randint(max(1, k - 1), k)) for a, b in pairs), f"D{seed}")


def twenty(nodes: int = 4, edges: int = 4, k: int = 3) -> list[Pattern]:
    return [drawn(nodes, edges, k, seed) for seed in range(20)]


def grid(nodes=(3, 4, 5, 6), ks=(1, 2, 3)) -> dict[tuple[int, int], Pattern]:
    """P(nv, nv, k): bounds of exactly k."""
    return {(n, k): drawn(n, n, 1, 100 * n).uniform(k) for n in nodes for k in ks}


def chain(nodes: int, seed: int, k: int = 2, condition=_part) -> Pattern:
    """As many edges as nodes: a chain and one edge that skips a node."""
    dice = random.Random(seed)
    made = tuple(PatternNode(f"u{i}", condition(dice)) for i in range(nodes))
    pairs = [(i, i + 1) for i in range(nodes - 1)] + [(0, 2)]
    return Pattern(made, tuple(PatternEdge(f"u{a}", f"u{b}", k) for a, b in pairs), f"L{nodes}")


def _label(dice: random.Random) -> tuple[Atom, ...]:
    return (Atom("label", "<", dice.randint(300, 600)),)


def growing(most: int = 8, seed: int = 5) -> list[Pattern]:
    """One pattern of five nodes over labels with 0, 1, ... ``most`` further edges of bound 1."""
    base = drawn(5, 4, 3, seed, condition=_label)
    dice = random.Random(seed + 1)
    have = {(e.tail, e.head) for e in base.edges}
    names = [n.name for n in base.nodes]
    rest = [(a, b) for a in names for b in names if a != b and (a, b) not in have]
    extra = [PatternEdge(a, b, 1) for a, b in dice.sample(rest, most)]
    return [replace(base.with_edges(*extra[:n]), name=f"E{n}") for n in range(most + 1)]
