"""Worked examples as literals, and a brute-force reference in plain Python."""

from __future__ import annotations

from hopmatch.model import DataGraph, Pattern
from hopmatch.plans.pattern_text import parse


def graph(spark, nodes: dict[int, tuple], edges: list[tuple[int, int]], columns: str = "kind string, flag int") -> DataGraph:
    return DataGraph(spark.createDataFrame([(v, *row) for v, row in nodes.items()], f"vid long, {columns}"), spark.createDataFrame(edges, "src long, dst long").distinct())


def brute(nodes: dict[int, tuple], edges: list[tuple[int, int]], pattern: Pattern, columns=("kind", "flag")) -> set[tuple[str, int]]:
    """The greatest fixpoint, by repeated deletion."""
    out: dict[int, set[int]] = {}
    for a, b in edges:
        out.setdefault(a, set()).add(b)

    def near(v: int) -> dict[int, int]:
        dist, front, d = {}, {v}, 0
        while front:
            d += 1
            front = {w for x in front for w in out.get(x, ())} - dist.keys()
            dist |= dict.fromkeys(front, d)
        return dist

    reach = {v: near(v) for v in nodes}
    tests = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}
    mat = {n.name: {v for v, row in nodes.items() if all((x := row[columns.index(a.attr)]) is not None and tests[a.op](x, a.value) for a in n.atoms)} for n in pattern.nodes}
    changed = True
    while changed:
        changed = False
        for e in pattern.edges:
            for v in list(mat[e.tail]):
                if not any(w in mat[e.head] and (e.hi is None or d <= e.hi) for w, d in reach[v].items()):
                    mat[e.tail].discard(v)
                    changed = True
    return {(n, v) for n, vs in mat.items() for v in vs}


def rows(df) -> set[tuple]:
    return {tuple(r) for r in df.collect()}


# a small team: both jobs in one person, two sales managers, one edge that the deletion run removes
TEAM_NODES = {1: ("A", 0), 2: ("HR", 0), 3: ("SE", 0), 4: ("HRSE", 0), 5: ("DM", 1), 6: ("DM", 1)}
TEAM_EDGES = [(1, 2), (1, 3), (2, 4), (3, 4), (3, 5), (5, 3), (4, 6), (6, 1)]
#: Two nodes of the pattern accept the person with both jobs; kinds are tested through flags of a wider table.
TEAM = {v: (k, int(k in ("SE", "HRSE")), int(k in ("HR", "HRSE")), f) for v, (k, f) in TEAM_NODES.items()}
TEAM_COLUMNS = "kind string, se int, hr int, golf int"
TEAM_PATTERN = parse("node A where kind = 'A'; node SE where se = 1; node HR where hr = 1; node DM where golf = 1; edge A -> SE within 2; edge A -> HR within 2; edge SE -> DM; edge HR -> DM within 2; edge DM -> A any")

# collaborators: DB 1, AI 2, Gen 3, Eco 4, Chem 5, Med 6, Soc 7
COLLAB = {1: ("CS", 0), 2: ("CS", 0), 3: ("Bio", 0), 4: ("Bio", 0), 5: ("Chem", 0), 6: ("Med", 0), 7: ("Soc", 0)}
COLLAB_EDGES = [(1, 3), (1, 2), (2, 1), (3, 4), (4, 7), (4, 5), (5, 6), (6, 1)]
COLLAB_PATTERN = parse("node CS where kind = 'CS'; node Bio where kind = 'Bio'; node Med where kind = 'Med'; node Soc where kind = 'Soc'; edge CS -> Bio within 2; edge CS -> Soc within 3; edge CS -> Med any; edge Med -> CS any; edge Bio -> Soc within 2; edge Bio -> Med within 3")
