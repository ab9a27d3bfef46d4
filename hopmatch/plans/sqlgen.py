"""DuckDB SQL of patterns, for checks: candidates, bounded walks and the fixpoint, derived apart from the engine."""

from __future__ import annotations

from ..model import Pattern


def _ctes(vertices: str, edges: str, pattern: Pattern) -> list[str]:
    out = [f"v AS ({vertices})", f"e AS ({edges})"]
    out.append("cand AS (" + " UNION ALL ".join(f"SELECT '{n.name}' AS pnode, vid FROM v WHERE {n.sql()}" for n in pattern.nodes) + ")")
    parts = []
    for k, edge in enumerate(pattern.edges):
        step = "(SELECT DISTINCT src, dst FROM e)" if edge.color is None else f"(SELECT src, dst FROM e WHERE color = '{edge.color}')"
        tails = f"(SELECT vid FROM cand WHERE pnode = '{edge.tail}')"
        heads = f"(SELECT vid FROM cand WHERE pnode = '{edge.head}')"
        if edge.hi is None:
            out.append(f"w{k}(x, y) AS (SELECT src, dst FROM {step} s WHERE src IN {tails} UNION SELECT x, dst FROM w{k} JOIN {step} s ON y = src)")
            parts.append(f"SELECT {k} AS pe, '{edge.tail}' AS t, '{edge.head}' AS h, x, y FROM w{k} WHERE y IN {heads}")
        else:
            out.append(f"w{k}(x, y, d) AS (SELECT src, dst, 1 FROM {step} s WHERE src IN {tails} UNION SELECT x, dst, d + 1 FROM w{k} JOIN {step} s ON y = src WHERE d < {edge.hi})")
            parts.append(f"SELECT DISTINCT {k} AS pe, '{edge.tail}' AS t, '{edge.head}' AS h, x, y FROM w{k} WHERE d >= {edge.lo} AND y IN {heads}")
    out.append("w AS (" + (" UNION ALL ".join(parts) or "SELECT 0 AS pe, '' AS t, '' AS h, 0 AS x, 0 AS y WHERE FALSE") + ")")
    return out


def fixpoint_ctes(vertices: str, edges: str, pattern: Pattern, steps: int = 24) -> str:
    """CTEs ending in ``raw(pnode, vid)``. Patterns without cycles: a CTE for each node, heads first, an EXISTS for each of
    its edges. Others: the surviving rows are derived anew ``steps`` times (more than any fixpoint here takes)."""
    out = _ctes(vertices, edges, pattern)
    if pattern.levels is not None:
        for name in (n for level in pattern.levels for n in level):
            checks = [f"EXISTS (SELECT 1 FROM w JOIN m_{pattern.edges[k].head} h ON h.vid = w.y WHERE w.pe = {k} AND w.x = c.vid)" for k in pattern.out_edges(name)]
            out.append(f"m_{name} AS (SELECT vid FROM cand c WHERE pnode = '{name}'" + "".join(f" AND {c}" for c in checks) + ")")
        out.append("raw AS (" + " UNION ALL ".join(f"SELECT '{n.name}' AS pnode, vid FROM m_{n.name}" for n in pattern.nodes) + ")")
    else:
        degrees = " UNION ALL ".join(f"SELECT '{n.name}' AS pnode, {len(pattern.out_edges(n.name))} AS d" for n in pattern.nodes)
        out.append(f"deg AS ({degrees})")
        out.append(
            f"""r(n, pnode, vid) AS (SELECT 0, pnode, vid FROM cand UNION ALL
            SELECT s.n + 1, s.pnode, s.vid FROM (SELECT a.n, a.pnode, a.vid, count(DISTINCT ww.pe) AS got FROM r a LEFT JOIN
              (SELECT w.pe, w.t, w.x FROM w JOIN r b ON b.pnode = w.h AND b.vid = w.y) ww ON ww.t = a.pnode AND ww.x = a.vid WHERE a.n < {steps} GROUP BY a.n, a.pnode, a.vid) s
            JOIN deg ON deg.pnode = s.pnode AND deg.d = s.got)"""
        )
        out.append(f"raw AS (SELECT pnode, vid FROM r WHERE n = {steps})")
    return "WITH RECURSIVE " + ",\n".join(out)


def match_sql(graph: tuple[str, str], pattern: Pattern, raw: bool = False, select: str = "SELECT pnode, vid FROM raw") -> str:
    gate = "" if raw else f" WHERE (SELECT count(DISTINCT pnode) FROM raw) = {len(pattern.nodes)}"
    return f"{fixpoint_ctes(*graph, pattern)}\n{select}{gate}"


def distances_sql(edges: str, hops: int, select: str = "SELECT src, dst, dist FROM m") -> str:
    """Shortest distances up to ``hops`` edges."""
    return f"""WITH RECURSIVE e AS ({edges}), walk(x, y, d) AS (SELECT src, dst, 1 FROM e UNION SELECT x, dst, d + 1 FROM walk JOIN e ON y = src WHERE d < {hops}),
m AS (SELECT x AS src, y AS dst, CAST(min(d) AS INTEGER) AS dist FROM walk GROUP BY x, y)
{select}"""
