"""Text and dict forms of patterns: ``node a where p_type = 'PROMO' and p_size > 25; edge a -> b within 2; edge b -> a any``."""

from __future__ import annotations

import ast
import re
from typing import Any

from ..model import Atom, Pattern, PatternEdge, PatternNode

_NODE = re.compile(r"node\s+(\w+)(?:\s+where\s+(.+))?$", re.S | re.I)
_EDGE = re.compile(r"edge\s+(\w+)\s*->\s*(\w+)(?:\s+(any|within\s+\d+|between\s+\d+\s+and\s+\d+))?(?:\s+colou?r\s+(\w+))?$", re.S | re.I)
_ATOM = re.compile(r"\s*(\w+)\s*(<=|>=|!=|<>|=|<|>)\s*('(?:[^']|'')*'|[-+.\w]+)\s*(?:and\b|$)", re.S | re.I)
_PIECE = re.compile(r"(?:'(?:[^']|'')*'|[^;'])+")


def _value(text: str) -> Any:
    return text[1:-1].replace("''", "'") if text[0] == "'" else ast.literal_eval(text.capitalize() if text.lower() in ("true", "false") else text)


def _atoms(text: str | None) -> tuple[Atom, ...]:
    out, at = [], 0
    while text and at < len(text):
        m = _ATOM.match(text, at)
        if not m:
            raise ValueError(f"no comparison: {text[at:]!r}")
        out.append(Atom(m[1], "!=" if m[2] == "<>" else m[2], _value(m[3])))
        at = m.end()
    return tuple(out)


def parse(text: str, name: str = "") -> Pattern:
    nodes, edges = [], []
    for piece in filter(None, (p.strip() for p in _PIECE.findall(text))):
        if m := _NODE.match(piece):
            nodes.append(PatternNode(m[1], _atoms(m[2].strip() if m[2] else None)))
        elif m := _EDGE.match(piece):
            how = (m[3] or "within 1").lower().split()
            lo, hi = (1, None) if how[0] == "any" else (1, int(how[1])) if how[0] == "within" else (int(how[1]), int(how[3]))
            edges.append(PatternEdge(m[1], m[2], hi, lo, m[4]))
        else:
            raise ValueError(f"neither node nor edge: {piece!r}")
    return Pattern(tuple(nodes), tuple(edges), name)


def render(pattern: Pattern) -> str:
    out = [f"node {n.name}" + (" where " + " and ".join(a.sql().replace("<>", "!=") for a in n.atoms) if n.atoms else "") for n in pattern.nodes]
    for e in pattern.edges:
        how = "any" if e.hi is None else f"within {e.hi}" if e.lo == 1 else f"between {e.lo} and {e.hi}"
        out.append(f"edge {e.tail} -> {e.head} {how}" + (f" color {e.color}" if e.color else ""))
    return "; ".join(out)


def to_dict(pattern: Pattern) -> dict:
    return {
        "name": pattern.name,
        "nodes": [{"name": n.name, "where": [[a.attr, a.op, a.value] for a in n.atoms]} for n in pattern.nodes],
        "edges": [{"tail": e.tail, "head": e.head, "lo": e.lo, "hi": e.hi, "color": e.color} for e in pattern.edges],
    }


def from_dict(d: dict) -> Pattern:
    return Pattern(tuple(PatternNode(n["name"], tuple(Atom(*a) for a in n.get("where", ()))) for n in d["nodes"]), tuple(PatternEdge(e["tail"], e["head"], e.get("hi"), e.get("lo", 1), e.get("color")) for e in d.get("edges", ())), d.get("name", ""))
