"""Queries over the given tables, one for each method, variant, baseline, measure and operator, with their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable
from functools import cache

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .experiments import patterns as P
from .model import Atom, DataGraph, Pattern, PatternEdge, PatternNode
from .operators import candidates as cands
from .operators import distance, isomorphism, rows, support
from .operators.match import match, match_many, result_graph, simulate
from .operators.reach import ReachLabels
from .plans import sqlgen
from .plans.optimizer import MOST_PAIRS
from .sources import graph_sql as S
from .sources import graphs as B

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        SQL[name] = sql


def _typed(df: DataFrame, **kinds: str) -> DataFrame:
    return df.select(*[F.col(c).cast(kinds.get(c, t)).alias(c) for c, t in df.dtypes])


# graph builders: edges of each, and degree statistics
_GRAPHS: dict[str, tuple[Callable[[SparkSession, str], DataGraph], tuple[str, str]]] = {
    "copurchase": (lambda s, d: B.copurchase(s, d, 0.0), S.copurchase(0.0)),
    "handoff": (lambda s, d: B.handoff(s, d, 20), S.handoff(20)),
    "coshop": (B.coshop, S.coshop()),
    "trade": (B.trade, S.trade()),
    "docshare": (B.docshare, S.docshare()),
    "doctrail": (B.doctrail, S.doctrail()),
    "weblinks": (B.weblinks, S.weblinks()),
    "knn": (lambda s, d: B.knn(s, d, 3), S.knn(3)),
    "dialog": (B.dialog, S.dialog()),
    "geo": (lambda s, d: B.geo(s, d, 2), S.geo(2)),
    "synth": (lambda s, d: B.drawn(s, d, 200), S.drawn(200)),
}
for _name, (_build, _sql) in _GRAPHS.items():
    add(f"graph_{_name}", lambda s, d, b=_build: b(s, d).edges, _sql[1])
add(
    "graph_degree_stats",
    lambda s, d: B.copurchase(s, d).edges.groupBy("src").agg(F.count("*").alias("out_degree")).groupBy("out_degree").agg(F.count("*").alias("n")),
    f"SELECT out_degree, count(*) AS n FROM (SELECT src, count(*) AS out_degree FROM ({S.copurchase()[1]}) GROUP BY src) GROUP BY out_degree",
)
add("graph_handoff_users", lambda s, d: B.handoff(s, d).vertices, S.handoff()[0])

# candidates
_cand = lambda p, g, **kw: lambda s, d: cands.candidates(g(s, d), p, **kw)
_cand_sql = lambda g, p: "SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{n.name}' AS pnode, vid FROM ({g[0]}) WHERE {n.sql()}" for n in p.nodes) + ")"
add(
    "cand_masks",
    lambda s, d: cands.candidate_masks(B.copurchase(s, d), P.V1),
    "SELECT vid, CAST(mask AS BIGINT) AS mask FROM (SELECT vid, " + " + ".join(f"CASE WHEN {n.sql()} THEN {1 << k} ELSE 0 END" for k, n in enumerate(P.V1.nodes)) + f" AS mask FROM ({S.copurchase()[0]})) WHERE mask <> 0",
)
add("cand_all_ops", _cand(P.ALL_OPS, B.copurchase), _cand_sql(S.copurchase(), P.ALL_OPS))
add("cand_null_attr", _cand(P.D1, B.docshare), _cand_sql(S.docshare(), P.D1))
add(
    "cand_sink_pruned",
    _cand(P.V2, lambda s, d: B.copurchase(s, d, 0.05), prune_sinks=True),
    _cand_sql(S.copurchase(0.05), P.V2) + f" WHERE pnode = 'p7' OR vid IN (SELECT src FROM ({S.copurchase(0.05)[1]}))",
)

# distances
add("dist_all_pairs", lambda s, d: distance.all_pairs(B.copurchase(s, d, 0.07)), sqlgen.distances_sql(S.copurchase(0.07)[1], 40))
add("dist_bounded", lambda s, d: distance.bounded(B.copurchase(s, d, 0.05).edges, 3), sqlgen.distances_sql(S.copurchase(0.05)[1], 3))
add("dist_cycle_diagonal", lambda s, d: rows.cycles(B.handoff(s, d, 20).edges, 6), sqlgen.distances_sql(S.handoff(20)[1], 6, "SELECT src, dst, dist FROM m WHERE src = dst"))
add(
    "dist_reachability",
    lambda s, d: distance.bounded(B.copurchase(s, d, 0.07).edges, None).groupBy("src").agg(F.count("*").alias("reached")),
    sqlgen.distances_sql(S.copurchase(0.07)[1], 40, "SELECT src, count(*) AS reached FROM m GROUP BY src"),
)
# where most pairs are reachable; the SQL would list each pair once for each length of a walk, so tests hold these against a search in Python
add("dist_all_pairs_dense", lambda s, d: distance.all_pairs(B.copurchase(s, d, 0.03)))
add("dist_reachability_dense", lambda s, d: rows.reached(B.copurchase(s, d, 0.03).edges))
add(
    "dist_set_frontier",
    lambda s, d: (lambda g: distance.set_frontier(g.edges, g.vertices.filter("p_brand = 'Brand#7'").select("vid"), 4))(B.copurchase(s, d)),
    sqlgen.distances_sql(S.copurchase()[1], 4, f"SELECT src AS vid, min(dist) AS d FROM m WHERE dst IN (SELECT vid FROM ({S.copurchase()[0]}) WHERE p_brand = 'Brand#7') GROUP BY src").replace("SELECT src, dst, 1 FROM e", "SELECT src, dst, 1 FROM e"),
)
add("support_pairs", lambda s, d: (lambda g: support.support_pairs(g, P.V1, cands.candidates(g, P.V1)))(B.copurchase(s, d)), "WITH RECURSIVE " + ", ".join(sqlgen._ctes(*S.copurchase(), P.V1)) + " SELECT pe AS pedge, x, y FROM w")


def _doomed(s: SparkSession, d: str) -> DataFrame:
    g = B.copurchase(s, d)
    c = cands.candidates(g, P.V1)
    return support.initial_doomed(P.V1, c, support.support_pairs(g, P.V1, c), g)


add(
    "initial_doomed",
    _doomed,
    "WITH RECURSIVE " + ", ".join(sqlgen._ctes(*S.copurchase(), P.V1)) + " SELECT pe AS pedge, x FROM (" + " UNION ALL ".join(f"SELECT {k} AS pe, vid AS x FROM cand WHERE pnode = '{e.tail}'" for k, e in enumerate(P.V1.edges)) + ") q WHERE NOT EXISTS (SELECT 1 FROM w WHERE w.pe = q.pe AND w.x = q.x)",
)

# batch matching
_WORKLOADS: dict[str, tuple[Callable[[SparkSession, str], DataGraph], tuple[str, str], Pattern, str]] = {
    "match_org": (B.trade, S.trade(), P.T1, "support"),
    "match_team": (lambda s, d: B.handoff(s, d, 60), S.handoff(60), P.H1, "support"),
    # each bound of the pattern searches the edges: they are written once, not joined anew from the orders for each
    "match_collab_star": (lambda s, d: B.coshop(s, d).prepared(), S.coshop(), P.C1, "support"),
    "match_video5": (B.copurchase, S.copurchase(), P.V3, "frontier"),
    "match_v1": (B.copurchase, S.copurchase(), P.V1, "support"),
    "match_v2": (B.copurchase, S.copurchase(), P.V2, "frontier"),
    "match_h1": (B.handoff, S.handoff(20), P.H1, "support"),
    "match_h2": (B.handoff, S.handoff(20), P.H2, "support"),
    "match_empty": (lambda s, d: B.copurchase(s, d, 0.05), S.copurchase(0.05), P.V1, "support"),
    "match_null_attr": (B.docshare, S.docshare(), P.D1, "frontier"),
    "match_dialog": (B.dialog, S.dialog(), P.G1, "frontier"),
    "match_weblinks": (B.weblinks, S.weblinks(), P.L1, "frontier"),
    "match_knn": (B.knn, S.knn(3), P.K1, "support"),
    "match_coloured": (B.trade, S.trade(), P.COLOURED, "support"),
    "match_hop_range": (B.copurchase, S.copurchase(), P.RANGE, "support"),
    "match_v1_matrix": (lambda s, d: B.copurchase(s, d, 0.07), S.copurchase(0.07), P.V1, "matrix"),
    "match_v1_matrix_dense": (lambda s, d: B.copurchase(s, d, 0.03), S.copurchase(0.03), P.V1, "matrix"),
    "match_v1_search": (lambda s, d: B.copurchase(s, d, 0.03), S.copurchase(0.03), P.V1, "search"),
    "match_v1_labels": (lambda s, d: B.copurchase(s, d, 0.03), S.copurchase(0.03), P.V1, "labels"),
    "match_v1_support": (lambda s, d: B.copurchase(s, d, 0.03), S.copurchase(0.03), P.V1, "support"),
    "match_v1_frontier": (lambda s, d: B.copurchase(s, d, 0.03), S.copurchase(0.03), P.V1, "frontier"),
    "match_h2_frontier": (B.handoff, S.handoff(20), P.H2, "frontier"),
    "match_h2_labels": (B.handoff, S.handoff(20), P.H2, "labels"),
    "match_v2_auto": (B.copurchase, S.copurchase(), P.V2, "auto"),
}
for _name, (_build, _sql, _p, _how) in _WORKLOADS.items():
    add(_name, lambda s, d, b=_build, p=_p, how=_how: match(b(s, d), p, how).relation(), sqlgen.match_sql(_sql, _p))
add("match_raw_state", lambda s, d: match(B.geo(s, d, 2), P.GEO).raw, sqlgen.match_sql(S.geo(2), P.GEO, raw=True))
add("match_raw_empty", lambda s, d: match(B.copurchase(s, d, 0.05), P.V1.uniform(2)).raw, sqlgen.match_sql(S.copurchase(0.05), P.V1.uniform(2), raw=True))
add("match_geo_empty", lambda s, d: match(B.geo(s, d, 2), P.GEO).relation(), sqlgen.match_sql(S.geo(2), P.GEO))
add("match_early_exit", lambda s, d: match(B.copurchase(s, d, 0.05), P.V1, early_exit=True).relation(), sqlgen.match_sql(S.copurchase(0.05), P.V1))
add("simulate_plain", lambda s, d: simulate(B.copurchase(s, d), P.PLAIN).relation(), sqlgen.match_sql(S.copurchase(), P.PLAIN))


def _many(s: SparkSession, d: str) -> DataFrame:
    out = None
    for name, r in match_many(B.copurchase(s, d, 0.03), [P.V1, P.V2, P.V3]).items():
        one = r.relation().select(F.lit(name).alias("pattern"), "pnode", "vid")
        out = one if out is None else out.unionByName(one)
    return out


add("match_many", _many, " UNION ALL ".join(f"SELECT '{p.name}' AS pattern, pnode, vid FROM ({sqlgen.match_sql(S.copurchase(0.03), p)})" for p in (P.V1, P.V2, P.V3)))
add("match_decision", lambda s, d: match(B.handoff(s, d), P.H1).raw.agg((F.countDistinct("pnode") == 3).alias("matches")), sqlgen.match_sql(S.handoff(), P.H1, raw=True, select="SELECT count(DISTINCT pnode) = 3 AS matches FROM raw"))

# result graphs
_head = lambda g, p: sqlgen.fixpoint_ctes(*g, p) + f",\nvis AS (SELECT * FROM raw WHERE (SELECT count(DISTINCT pnode) FROM raw) = {len(p.nodes)})"
add(
    "result_literal",
    lambda s, d: result_graph(match(B.copurchase(s, d), P.V3, "frontier"), "literal")[1].select("src", "dst", "p_from", "p_to"),
    _head(S.copurchase(), P.V3) + " " + " UNION ALL ".join(f"SELECT a.vid AS src, b.vid AS dst, '{e.tail}' AS p_from, '{e.head}' AS p_to FROM vis a, vis b WHERE a.pnode = '{e.tail}' AND b.pnode = '{e.head}'" for e in P.V3.edges),
)
_bounded_sql = lambda g, p: _head(g, p) + " " + " UNION ALL ".join(f"SELECT x AS src, y AS dst, '{e.tail}' AS p_from, '{e.head}' AS p_to, CAST(min(d) AS INTEGER) AS dist FROM w{k} WHERE x IN (SELECT vid FROM vis WHERE pnode = '{e.tail}') AND y IN (SELECT vid FROM vis WHERE pnode = '{e.head}') GROUP BY x, y" for k, e in enumerate(p.edges))
add("result_bounded", lambda s, d: result_graph(match(B.copurchase(s, d, 0.03), P.V1))[1], _bounded_sql(S.copurchase(0.03), P.V1))
add(
    "result_vertices",
    lambda s, d: result_graph(match(B.handoff(s, d), P.H1))[0].select("vid", F.concat_ws(",", "pnodes").alias("pnodes")),
    _head(S.handoff(), P.H1) + " SELECT vid, string_agg(pnode, ',' ORDER BY pnode) AS pnodes FROM vis GROUP BY vid",
)


def _size(s: SparkSession, d: str) -> DataFrame:
    v, e = result_graph(match(B.copurchase(s, d, 0.03), P.V1))
    return v.agg(F.count("*").alias("vertices")).crossJoin(e.select("src", "dst").distinct().agg(F.count("*").alias("edges")))


add("result_size", _size, f"SELECT (SELECT count(DISTINCT vid) FROM ({sqlgen.match_sql(S.copurchase(0.03), P.V1)})) AS vertices, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM ({_bounded_sql(S.copurchase(0.03), P.V1)}))) AS edges")

# isomorphism


def iso_sql(g: tuple[str, str], p: Pattern, induced: bool = False) -> str:
    """Embeddings by joins along the edges."""
    names = [n.name for n in p.nodes]
    conditions = [f"({n.name}.{a.sql()})" for n in p.nodes for a in n.atoms]
    conditions += [f"e{k}.src = {e.tail}.vid AND e{k}.dst = {e.head}.vid" for k, e in enumerate(p.edges)]
    conditions += [f"{a} <> {b}" for i, a in enumerate(f"{n}.vid" for n in names) for b in [f"{n}.vid" for n in names[:i]]]
    if induced:
        has = {(e.tail, e.head) for e in p.edges}
        conditions += [f"NOT EXISTS (SELECT 1 FROM e x WHERE x.src = {a}.vid AND x.dst = {b}.vid)" for a in names for b in names if (a, b) not in has]
    tables = [f"v {n}" for n in names] + [f"e e{k}" for k in range(len(p.edges))]
    return f"WITH v AS ({g[0]}), e AS ({g[1]}) SELECT {', '.join(f'{n}.vid AS {n}' for n in names)} FROM {', '.join(tables)} WHERE {' AND '.join(conditions)}"


add("iso_enumerate", lambda s, d: isomorphism.isomorphisms(B.copurchase(s, d), P.TRIANGLE), iso_sql(S.copurchase(), P.TRIANGLE))
add("iso_lookahead", lambda s, d: isomorphism.isomorphisms(B.copurchase(s, d), P.TRIANGLE, "lookahead"), iso_sql(S.copurchase(), P.TRIANGLE))
add("iso_induced", lambda s, d: isomorphism.isomorphisms(B.copurchase(s, d), P.CHAIN3, induced=True), iso_sql(S.copurchase(), P.CHAIN3, True))
add("iso_bound1", lambda s, d: isomorphism.isomorphisms(B.copurchase(s, d), P.V1.uniform(1), "lookahead"), iso_sql(S.copurchase(), P.V1.uniform(1)))
_UNPIVOT = " UNION ALL ".join(f"SELECT '{n.name}' AS pnode, {n.name} AS vid FROM i" for n in P.CHAIN3.nodes)


def _iso_vs_match(s: SparkSession, d: str) -> DataFrame:
    g = B.copurchase(s, d)
    iso = isomorphism.embedding_pairs(isomorphism.isomorphisms(g, P.CHAIN3)).withColumn("method", F.lit("isomorphism"))
    relation = match(g, P.CHAIN3).relation().withColumn("method", F.lit("relation"))
    return iso.unionByName(relation).groupBy("method", "pnode").agg(F.count("*").alias("n"))


add(
    "iso_vs_match_counts",
    _iso_vs_match,
    f"WITH i AS ({iso_sql(S.copurchase(), P.CHAIN3)}), m AS ({sqlgen.match_sql(S.copurchase(), P.CHAIN3)}) SELECT method, pnode, count(*) AS n FROM (SELECT DISTINCT 'isomorphism' AS method, pnode, vid FROM ({_UNPIVOT}) UNION ALL SELECT 'relation', pnode, vid FROM m) GROUP BY method, pnode",
)


# maintenance
from .operators import maintain, metrics, updates  # noqa: E402
from .operators.incremental import MatchState  # noqa: E402

_OLD, _WIDE = S.copurchase(0.05)[1], S.copurchase(0.03)[1]
_DEL = lambda n: f"SELECT src, dst FROM ({_OLD}) ORDER BY (src * 131 + dst * 17) % 10007, src, dst LIMIT {n}"
_INS = lambda n: f"SELECT src, dst FROM (SELECT * FROM ({_WIDE}) EXCEPT SELECT * FROM ({_OLD})) ORDER BY (src * 31 + dst) % 10007, src, dst LIMIT {n}"


def _new_sql(gone: int, more: int) -> str:
    return f"SELECT src, dst FROM ({_OLD}) EXCEPT SELECT src, dst FROM ({_DEL(gone)}) UNION ALL SELECT src, dst FROM ({_INS(more)})"


def _delta(s: SparkSession, d: str, gone: int, more: int) -> tuple[DataGraph, DataFrame]:
    g = B.copurchase(s, d, 0.05).prepared()
    fresh = B.copurchase(s, d, 0.03).edges.join(g.edges, ["src", "dst"], "left_anti")
    delta = updates.deletions(g.edges, gone).unionByName(updates.insertions(fresh, more))
    return g, delta.select(F.lit(1).cast("long").alias("seq"), "op", "src", "dst")


def _noisy(s: SparkSession, d: str) -> DataFrame:
    """Repeats, no-ops, and an edge that goes and comes back."""
    g, delta = _delta(s, d, 20, 20)
    twice = delta.withColumn("seq", F.lit(2).cast("long"))
    back = delta.filter("op = '-' and src % 3 = 0").select(F.lit(3).cast("long").alias("seq"), F.lit("+").alias("op"), "src", "dst")
    missing = delta.filter("op = '+'").select(F.lit(4).cast("long").alias("seq"), F.lit("-").alias("op"), (F.col("src") + 1_000_000).alias("src"), "dst")
    return updates.normalize(delta.unionByName(twice).unionByName(back).unionByName(missing), g.edges)


add("delta_normalize", _noisy, f"SELECT '-' AS op, src, dst FROM ({_DEL(20)}) WHERE src % 3 <> 0 UNION ALL SELECT '+', src, dst FROM ({_INS(20)})")
add("gen_updates", lambda s, d: _delta(s, d, 15, 25)[1].select("op", "src", "dst"), f"SELECT '-' AS op, src, dst FROM ({_DEL(15)}) UNION ALL SELECT '+', src, dst FROM ({_INS(25)})")


def _aff1(gone: int, more: int) -> tuple[Query, str]:
    def query(s: SparkSession, d: str) -> DataFrame:
        g, delta = _delta(s, d, gone, more)
        return maintain.maintain(distance.bounded(g.edges, 3), g.edges, updates.normalize(delta, g.edges), 3).changed

    sql = f"SELECT coalesce(a.src, b.src) AS src, coalesce(a.dst, b.dst) AS dst, a.dist AS old_dist, b.dist AS new_dist FROM ({sqlgen.distances_sql(_OLD, 3)}) a FULL JOIN ({sqlgen.distances_sql(_new_sql(gone, more), 3)}) b ON a.src = b.src AND a.dst = b.dst WHERE a.dist IS DISTINCT FROM b.dist"
    return query, sql


add("aff1_delete", *_aff1(1, 0))
add("aff1_insert", *_aff1(0, 1))
add("aff1_batch", *_aff1(60, 60))


def _endpoints(s: SparkSession, d: str) -> DataFrame:
    return maintain.affected_endpoints(_aff1(5, 5)[0](s, d))


_AFF = _aff1(5, 5)[1]
add("aff1_endpoints", _endpoints, f"WITH c AS ({_AFF}) SELECT DISTINCT src AS vid, 'source' AS side FROM c UNION ALL SELECT DISTINCT dst, 'sink' FROM c")


def _repair(s: SparkSession, d: str) -> DataFrame:
    g, delta = _delta(s, d, 60, 60)
    return maintain.repair_sources(distance.bounded(g.edges, 3), g.edges, updates.normalize(delta, g.edges), g.vertices.filter("vid % 10 = 0"), 3)


add("aff1_sources", _repair, f"SELECT * FROM ({_aff1(60, 60)[1]}) WHERE src % 10 = 0")


def _repair_all(s: SparkSession, d: str) -> DataFrame:
    """The same repair for every source."""
    g, delta = _delta(s, d, 60, 60)
    return maintain.repair_sources(distance.bounded(g.edges, 3), g.edges, updates.normalize(delta, g.edges), g.vertices, 3)


add("aff1_all_sources", _repair_all, _aff1(60, 60)[1])


def _inc(gone: int, more: int, pattern: Pattern) -> tuple[Query, str]:
    def query(s: SparkSession, d: str) -> DataFrame:
        g, delta = _delta(s, d, gone, more)
        return MatchState.start(g, pattern).apply(delta).after.relation()

    return query, sqlgen.match_sql((S.copurchase()[0], _new_sql(gone, more)), pattern)


add("inc_delete", *_inc(1, 0, P.V2))
add("inc_insert", *_inc(0, 1, P.V2))
add("inc_batch", *_inc(80, 80, P.V2))


def _recomputed(s: SparkSession, d: str) -> DataFrame:
    """The same answer as inc_batch's, from a new index and a new match over the changed graph."""
    g, delta = _delta(s, d, 80, 80)
    return MatchState.start(updates.apply(g, delta)[0], P.V2).relation()


add("inc_recompute", _recomputed, _inc(80, 80, P.V2)[1])
add("inc_delete_only", *_inc(150, 0, P.V2))
add("inc_insert_only", *_inc(0, 150, P.V2))
add("inc_cyclic_reseed", *_inc(40, 2000, P.V1))


def _revive(s: SparkSession, d: str) -> DataFrame:
    """No match at first; the raw state lets it come back."""
    g, delta = _delta(s, d, 0, 5000)
    update = MatchState.start(g, P.V1).apply(delta)
    return update.before.relation().withColumn("at", F.lit("before")).unionByName(update.after.relation().withColumn("at", F.lit("after")))


add("inc_revive", _revive, f"SELECT pnode, vid, 'before' AS at FROM ({sqlgen.match_sql((S.copurchase()[0], _OLD), P.V1)}) UNION ALL SELECT pnode, vid, 'after' FROM ({sqlgen.match_sql((S.copurchase()[0], _new_sql(0, 5000)), P.V1)})")
_RAW = lambda e: f"SELECT pnode, vid FROM ({sqlgen.match_sql((S.copurchase()[0], e), P.V2, raw=True)})"


def _match_delta(s: SparkSession, d: str) -> DataFrame:
    g, delta = _delta(s, d, 80, 80)
    return MatchState.start(g, P.V2).apply(delta).match_delta()


add("inc_match_delta", _match_delta, f"SELECT '+' AS op, * FROM ({_RAW(_new_sql(80, 80))} EXCEPT {_RAW(_OLD)}) UNION ALL SELECT '-', * FROM ({_RAW(_OLD)} EXCEPT {_RAW(_new_sql(80, 80))})")
_W1, _W2 = "ts < TIMESTAMP '2024-01-30'", "ts >= TIMESTAMP '2024-01-02' AND ts < TIMESTAMP '2024-01-31'"


def _slide(s: SparkSession, d: str) -> DataFrame:
    """Edges of days 1-29, then of days 2-30: what expires is deleted, what arrives is inserted."""
    g = B.handoff(s, d, 60)
    old, new = (B.materialise(B.handoffs(B.read(s, d, "events").filter(w.replace("TIMESTAMP", "TIMESTAMP_NTZ")), 60), "window") for w in (_W1, _W2))
    delta = old.join(new, ["src", "dst"], "left_anti").select(F.lit("-").alias("op"), "src", "dst").unionByName(new.join(old, ["src", "dst"], "left_anti").select(F.lit("+").alias("op"), "src", "dst"))
    return MatchState.start(g.with_edges(old), P.H1, most_pairs=MOST_PAIRS).apply(delta.select(F.lit(1).cast("long").alias("seq"), "op", "src", "dst")).after.relation()


add("inc_window_slide", _slide, sqlgen.match_sql((S.handoff(60)[0], S.handoff_edges(60, _W2)), P.H1))

# measures
add("m_per_pnode", lambda s, d: metrics.matches_per_pnode(match(B.copurchase(s, d), P.V2, "frontier").relation(), P.V2), f"SELECT round(count(*) / 4, 6) AS matches_per_pnode FROM ({sqlgen.match_sql(S.copurchase(), P.V2)})")
add("m_distinct", lambda s, d: metrics.distinct_matches(match(B.copurchase(s, d), P.V3, "frontier").relation()), f"SELECT count(*) AS distinct_matches FROM ({sqlgen.match_sql(S.copurchase(), P.V3)})")


def _affected(s: SparkSession, d: str) -> DataFrame:
    g, delta = _delta(s, d, 80, 80)
    return metrics.affected(MatchState.start(g, P.V2).apply(delta)).filter("measure <> 'relevant'")


_VIS = lambda e: f"SELECT pnode, vid FROM ({sqlgen.match_sql((S.copurchase()[0], e), P.V2)})"
_N1 = f"(SELECT count(*) FROM ({_aff1(80, 80)[1]}))"
_N2 = lambda f: f"((SELECT count(*) FROM ({f(_OLD)} EXCEPT {f(_new_sql(80, 80))})) + (SELECT count(*) FROM ({f(_new_sql(80, 80))} EXCEPT {f(_OLD)})))"
add("m_aff_sizes", _affected, f"SELECT 'aff1' AS measure, CAST({_N1} AS BIGINT) AS n UNION ALL SELECT 'aff2', CAST({_N2(_VIS)} AS BIGINT) UNION ALL SELECT 'aff2_raw', CAST({_N2(_RAW)} AS BIGINT) UNION ALL SELECT 'total', CAST({_N1} + {_N2(_VIS)} AS BIGINT)")


def _relevant(s: SparkSession, d: str) -> DataFrame:
    g, delta = _delta(s, d, 80, 80)
    return metrics.affected(MatchState.start(g, P.V2).apply(delta)).filter("measure = 'relevant'")


_CROSS = " OR ".join(f"(c.src IN (SELECT vid FROM cand WHERE pnode = '{e.tail}') AND c.dst IN (SELECT vid FROM cand WHERE pnode = '{e.head}') AND coalesce(old_dist <= {e.hi}, FALSE) <> coalesce(new_dist <= {e.hi}, FALSE))" for e in P.V2.edges)
add("m_aff_relevant", _relevant, f"WITH c AS ({_aff1(80, 80)[1]}), cand AS ({_cand_sql(S.copurchase(), P.V2)}) SELECT 'relevant' AS measure, count(*) AS n FROM c WHERE {_CROSS}")


# experiments: many patterns in one pass, checked pattern by pattern
from .experiments import pool  # noqa: E402
from .operators.match import match_together, result_sizes  # noqa: E402

_C3 = lambda s, d: B.copurchase(s, d, 0.03)


def _counted(build: Callable[[SparkSession, str], DataGraph], patterns: dict, name: str) -> Query:
    """Of each pattern its key, all matches, and its nodes that have one."""

    def query(s: SparkSession, d: str) -> DataFrame:
        found = match_together(build(s, d), list(patterns.values())).groupBy("pattern").agg(F.count("*").alias("matches"), F.countDistinct("pnode").alias("matched_nodes"))
        keys = s.createDataFrame([(k, int(key)) for k, key in enumerate(patterns)], f"pattern int, {name} int")
        none = F.lit(0).cast("long")
        return keys.join(found, "pattern", "left").select(name, F.coalesce("matches", none).alias("matches"), F.coalesce("matched_nodes", none).alias("matched_nodes"))

    return query


def _counted_sql(graph: tuple[str, str], patterns: dict, name: str) -> str:
    return " UNION ALL ".join(f"SELECT {key} AS {name}, count(*) AS matches, count(DISTINCT pnode) AS matched_nodes FROM ({sqlgen.match_sql(graph, p)})" for key, p in patterns.items())


_EXTRA = (PatternEdge("p4", "p7", 1), PatternEdge("p5", "p7", 1), PatternEdge("p4", "p5", 2), PatternEdge("p5", "p6", 1))
_GROWN = {n: P.V2.with_edges(*_EXTRA[:n]) for n in range(5)}
add("m_vary_edges", _counted(_C3, _GROWN, "added"), _counted_sql(S.copurchase(0.03), _GROWN, "added"))
_LABELLED = dict(enumerate(pool.growing()))
# the same query as m_vary_edges on another graph, whose SQL takes minutes
add("exp_flex_edges", _counted(lambda s, d: B.synth(s, 20000, 40000, 2000), _LABELLED, "added"))
_CHAINS = {k: P.k_sweep(k) for k in (3, 4, 8, 9, 12)}


def _vary_k(s: SparkSession, d: str) -> DataFrame:
    found = match_together(B.doctrail(s, d), list(_CHAINS.values())).groupBy("pattern").agg(F.count("*").alias("matches"), F.count(F.when(F.col("pnode") == "n0", 1)).alias("head_matches"))
    keys = s.createDataFrame(list(enumerate(_CHAINS)), "pattern int, k int")
    none = F.lit(0).cast("long")
    return keys.join(found, "pattern", "left").select("k", F.coalesce("matches", none).alias("matches"), F.coalesce("head_matches", none).alias("head_matches"))


add("m_vary_k", _vary_k, " UNION ALL ".join(f"SELECT {k} AS k, count(*) AS matches, count(*) FILTER (pnode = 'n0') AS head_matches FROM ({sqlgen.match_sql(S.doctrail(), p)})" for k, p in _CHAINS.items()))
_TWENTY = pool.twenty()
_UNIT = [p.uniform(1) for p in _TWENTY]
_pairs_sql = lambda g, p: f"SELECT DISTINCT pnode, vid FROM (WITH i AS ({iso_sql(g, p)}) " + " UNION ALL ".join(f"SELECT '{n.name}' AS pnode, {n.name} AS vid FROM i" for n in p.nodes) + ")"


def _effectiveness(s: SparkSession, d: str) -> DataFrame:
    """Of twenty patterns: matched pairs by the relation, by the relation at bound 1, and by isomorphism at bound 1; none is
    a failed pattern."""
    g, out = _C3(s, d).prepared(), None
    for method, patterns in (("relation", _TWENTY), ("relation_1", _UNIT)):
        one = match_together(g, patterns).select(F.lit(method).alias("method"), "pattern", "pnode", "vid")
        out = one if out is None else out.unionByName(one)
    for k, p in enumerate(_UNIT):
        out = out.unionByName(isomorphism.embedding_pairs(isomorphism.isomorphisms(g, p)).select(F.lit("isomorphism_1").alias("method"), F.lit(k).alias("pattern"), "pnode", "vid"))
    found = out.groupBy("method", "pattern").agg(F.count("*").alias("n"))
    every = s.createDataFrame([(m, k) for m in ("relation", "relation_1", "isomorphism_1") for k in range(len(_TWENTY))], "method string, pattern int")
    every = every.join(found, ["method", "pattern"], "left").select("method", "pattern", F.coalesce("n", F.lit(0).cast("long")).alias("n"))
    return every.groupBy("method").agg(F.count(F.when(F.col("n") == 0, 1)).alias("failed"), F.sum("n").alias("pairs"))


_EFFECT = " UNION ALL ".join(
    f"SELECT '{m}' AS method, {k} AS pattern, count(*) AS n FROM ({sql})"
    for k, (p, u) in enumerate(zip(_TWENTY, _UNIT, strict=True))
    for m, sql in (("relation", sqlgen.match_sql(S.copurchase(0.03), p)), ("relation_1", sqlgen.match_sql(S.copurchase(0.03), u)), ("isomorphism_1", _pairs_sql(S.copurchase(0.03), u)))
)
add("m_failed_patterns", _effectiveness, f"SELECT method, count(*) FILTER (n = 0) AS failed, CAST(sum(n) AS BIGINT) AS pairs FROM ({_EFFECT}) GROUP BY method")


def _result_sizes(s: SparkSession, d: str) -> DataFrame:
    g = _C3(s, d).prepared()
    return result_sizes(g, _TWENTY, match_together(g, _TWENTY))


# SQL takes minutes for these sizes: a test holds them against single result graphs
add("exp_result_sizes", _result_sizes)
_GRID = pool.grid()


def _grid(s: SparkSession, d: str) -> DataFrame:
    """Distinct matches over P(nv, nv, k): by the relation, and by look-ahead isomorphism (bound 1, whatever k)."""
    g = _C3(s, d).prepared()
    found = match_together(g, list(_GRID.values())).groupBy("pattern").agg(F.count("*").alias("relation"))
    iso = None
    for n in sorted({n for n, _ in _GRID}):
        pairs = isomorphism.embedding_pairs(isomorphism.isomorphisms(g, _GRID[n, 1], "lookahead"))
        one = pairs.agg(F.lit(n).alias("nodes"), F.count("*").alias("isomorphism"))
        iso = one if iso is None else iso.unionByName(one)
    keys = s.createDataFrame([(i, n, k) for i, (n, k) in enumerate(_GRID)], "pattern int, nodes int, k int")
    return keys.join(found, "pattern", "left").join(F.broadcast(iso), "nodes").select("nodes", "k", F.coalesce("relation", F.lit(0).cast("long")).alias("relation"), "isomorphism")


add("exp_grid", _grid, " UNION ALL ".join(f"SELECT {n} AS nodes, {k} AS k, (SELECT count(*) FROM ({sqlgen.match_sql(S.copurchase(0.03), p)})) AS relation, (SELECT count(*) FROM ({_pairs_sql(S.copurchase(0.03), _GRID[n, 1])})) AS isomorphism" for (n, k), p in _GRID.items()))
_SIZES = {n: pool.chain(n, 7) for n in range(4, 11)}


def _scale(s: SparkSession, d: str) -> DataFrame:
    out = None
    for at in (0.06, 0.05, 0.03):
        one = _counted(lambda s, d, at=at: B.copurchase(s, d, at), _SIZES, "nodes")(s, d).select(F.lit(int(at * 100)).alias("threshold"), "nodes", "matches", "matched_nodes")
        out = one if out is None else out.unionByName(one)
    return out


add("exp_scale", _scale, " UNION ALL ".join(f"SELECT {int(at * 100)} AS threshold, * FROM ({_counted_sql(S.copurchase(at), _SIZES, 'nodes')})" for at in (0.06, 0.05, 0.03)))
_TEAM = [P.H1, pool.drawn(3, 3, 2, 3, condition=lambda dice: (Atom("n_purchase", ">=", dice.randint(12, 18)),))]
_SHOP = [pool.drawn(3, 3, 2, 4, condition=lambda dice: (Atom("c_mktsegment", "=", dice.choice(("BUILDING", "MACHINERY", "FURNITURE"))), Atom("c_acctbal", ">", dice.randint(3000, 8000)))), pool.drawn(3, 3, 1, 6, condition=lambda dice: (Atom("r_regionkey", "=", dice.randrange(5)), Atom("c_acctbal", "<", dice.randint(0, 4000))))]
_STRATEGIES = ("matrix", "search", "labels", "support", "frontier")


def _strategies(build: Callable[[SparkSession, str], DataGraph], patterns: list[Pattern]) -> Query:
    """Matches of each pattern by each strategy over one prepared graph, with shared index, labels and edge table. An index of
    more pairs than a table should hold is not written: the matrix is then built for each pattern's candidates, or swept;
    labels are built when first asked for."""

    def query(s: SparkSession, d: str) -> DataFrame:
        from .operators.sweep import Steps
        from .plans.lineage import materialise

        g, out = build(s, d).prepared(), None
        hops = max(p.most_hops for p in patterns)
        index = materialise(distance.all_pairs(g, hops=hops), "shared-index") if distance.few_pairs(g.plain_edges(), hops, MOST_PAIRS) else None
        labels, steps = cache(lambda: ReachLabels.build(g)), Steps.of(g)
        for k, p in enumerate(patterns):
            for how in _STRATEGIES:
                r = match(g, p, how, index=index if how == "matrix" else None, labels=labels, steps=steps)
                one = r.relation().agg(F.lit(k).alias("pattern"), F.lit(how).alias("strategy"), F.count("*").alias("matches"))
                out = one if out is None else out.unionByName(one)
        return out

    return query


def _strategies_sql(graph: tuple[str, str], patterns: list[Pattern]) -> str:
    return " UNION ALL ".join(f"SELECT {k} AS pattern, unnest([{', '.join(repr(h) for h in _STRATEGIES)}]) AS strategy, (SELECT count(*) FROM ({sqlgen.match_sql(graph, p)})) AS matches" for k, p in enumerate(patterns))


add("exp_strategies_team", _strategies(lambda s, d: B.handoff(s, d, 20), _TEAM), _strategies_sql(S.handoff(20), _TEAM))
add("exp_strategies_shop", _strategies(B.coshop, _SHOP), _strategies_sql(S.coshop(), _SHOP))


def _updates(gone: float, sizes: tuple[int, ...] = (400, 800, 1600, 3200)) -> tuple[Query, str]:
    """Matches after update lists of growing size, each applied to one maintained state; ``gone``: share of deletions."""

    def query(s: SparkSession, d: str) -> DataFrame:
        start, out = None, None
        for n in sizes:
            g, delta = _delta(s, d, int(n * gone), n - int(n * gone))
            start = start or MatchState.start(g, P.V2)
            one = start.apply(delta).after.relation().agg(F.lit(n).alias("updates"), F.count("*").alias("matches"))
            out = one if out is None else out.unionByName(one)
        return out

    return query, " UNION ALL ".join(f"SELECT {n} AS updates, count(*) AS matches FROM ({sqlgen.match_sql((S.copurchase()[0], _new_sql(int(n * gone), n - int(n * gone))), P.V2)})" for n in sizes)


add("exp_updates_mixed", *_updates(0.5))
add("exp_updates_deleted", *_updates(1.0))
add("exp_updates_inserted", *_updates(0.0))

# properties, checks and further maintenance
from .operators.condense import condense  # noqa: E402
from .operators.match import check_match, matches, union  # noqa: E402

_TIGHT = [Pattern((PatternNode("p4", (*P.V2.nodes[0].atoms, Atom("p_size", op, 25))), *P.V2.nodes[1:]), P.V2.edges, "V2") for op in ("<=", ">")]


def _union(s: SparkSession, d: str) -> DataFrame:
    """Matches of V2 with its first node narrowed to small and to large parts: each satisfies V2, and so does their union."""
    g = _C3(s, d)
    one, two = (match(g, p).relation() for p in _TIGHT)
    both = union(one, two)
    return both.agg(F.count("*").alias("n")).crossJoin(check_match(g, P.V2, both).agg(F.count("*").alias("faults")))


add("match_union", _union, f"SELECT count(*) AS n, CAST(0 AS BIGINT) AS faults FROM ({' UNION '.join(f'SELECT * FROM ({sqlgen.match_sql(S.copurchase(0.03), p)})' for p in _TIGHT)})")


def _verify(s: SparkSession, d: str) -> DataFrame:
    """The largest match without p_partkey < 200, and with rows of p7 that are no candidates: what is wrong with it."""
    g = _C3(s, d)
    given = match(g, P.V2).raw.filter("vid >= 200").unionByName(g.vertices.filter("p_type = 'LARGE' and p_size < 5").select(F.lit("p7").alias("pnode"), "vid"))
    return check_match(g, P.V2, given, maximal=True)


_RAW3 = sqlgen.match_sql(S.copurchase(0.03), P.V2, raw=True)
_GIVEN = f"(SELECT * FROM ({_RAW3}) WHERE vid >= 200 UNION SELECT 'p7', p_partkey FROM part WHERE p_type = 'LARGE' AND p_size < 5)"
add(
    "match_verify",
    _verify,
    f"WITH given AS {_GIVEN}, dist AS ({sqlgen.distances_sql(S.copurchase(0.03)[1], 3)}) SELECT pnode, vid, 'condition' AS problem FROM given WHERE pnode = 'p7' AND vid NOT IN (SELECT vid FROM ({S.copurchase(0.03)[0]}) WHERE p_type = 'STANDARD') "
    f"UNION ALL SELECT pnode, vid, 'left out' FROM (SELECT * FROM ({_RAW3}) WHERE vid < 200) "
    + "".join(f"UNION ALL SELECT pnode, vid, 'edge {k}' FROM given g WHERE pnode = '{e.tail}' AND NOT EXISTS (SELECT 1 FROM dist JOIN given h ON h.vid = dist.dst WHERE h.pnode = '{e.head}' AND dist.src = g.vid AND dist.dist <= {e.hi}) " for k, e in enumerate(P.V2.edges)),
)
add("match_decide", lambda s, d: s.createDataFrame([(n, matches(_C3(s, d), p)) for n, p in (("V1", P.V1), ("V2", P.V2), ("never", P.V1.uniform(1)))], "pattern string, matches boolean"), " UNION ALL ".join(f"SELECT '{n}' AS pattern, count(DISTINCT pnode) = {len(p.nodes)} AS matches FROM ({sqlgen.match_sql(S.copurchase(0.03), p, raw=True)})" for n, p in (("V1", P.V1), ("V2", P.V2), ("never", P.V1.uniform(1)))))
add(
    "scc_condensation",
    lambda s, d: condense(B.copurchase(s, d, 0.06)),
    sqlgen.distances_sql(S.copurchase(0.06)[1], 60, f"SELECT vid, least(vid, coalesce((SELECT min(a.dst) FROM m a JOIN m b ON a.src = b.dst AND a.dst = b.src WHERE a.src = vid), vid)) AS comp, EXISTS (SELECT 1 FROM m WHERE src = vid AND dst = vid) AS cyclic FROM ({S.copurchase(0.06)[0]})"),
)


def _sequential(s: SparkSession, d: str) -> DataFrame:
    """Three updates one at a time; the last one takes an earlier one back."""
    g, delta = _delta(s, d, 1, 1)
    delta = delta.withColumn("seq", F.row_number().over(Window.orderBy("op", "src", "dst")).cast("long"))
    back = delta.filter("op = '-'").orderBy("src", "dst").limit(1).select(F.lit(9).cast("long").alias("seq"), F.lit("+").alias("op"), "src", "dst")
    return MatchState.start(g, P.V2).apply_sequential(delta.unionByName(back)).relation()


_BACK = f"SELECT src, dst FROM ({_DEL(1)}) ORDER BY src, dst LIMIT 1"
add("inc_sequential", _sequential, sqlgen.match_sql((S.copurchase()[0], f"{_new_sql(1, 1)} UNION SELECT * FROM ({_BACK})"), P.V2))


def _vertices(s: SparkSession, d: str) -> DataFrame:
    """Parts of one brand go, and a new part without edges comes, which can stand for a pattern node without out-edges."""
    g, _ = _delta(s, d, 0, 0)
    more = g.vertices.filter("vid = 1").withColumn("vid", F.lit(900_000_001).cast("long")).withColumn("p_type", F.lit("STANDARD"))
    return MatchState.start(g, P.V2).with_vertices(more, g.vertices.filter("p_brand = 'Brand#4'").select("vid")).relation()


_LEFT = f"SELECT * FROM ({S.copurchase()[0]}) WHERE p_brand <> 'Brand#4'"
_STAY = f"SELECT * FROM ({_OLD}) WHERE src IN (SELECT vid FROM ({_LEFT})) AND dst IN (SELECT vid FROM ({_LEFT}))"
add("inc_vertices", _vertices, sqlgen.match_sql((f"{_LEFT} UNION ALL SELECT * REPLACE (900000001 AS vid, 'STANDARD' AS p_type) FROM ({S.copurchase()[0]}) WHERE vid = 1", _STAY), P.V2))


def _extended(s: SparkSession, d: str) -> DataFrame:
    g, delta = _delta(s, d, 5, 5)
    return metrics.extended_distance_size(MatchState.start(g, P.V2).apply(delta))


_UNDIRECTED = f"SELECT src, dst FROM ({_new_sql(5, 5)}) UNION SELECT dst, src FROM ({_new_sql(5, 5)})"
add(
    "m_aff_extended",
    _extended,
    f"WITH e AS ({_new_sql(5, 5)}), b AS ({_UNDIRECTED}), c AS ({_aff1(5, 5)[1]}), a0 AS (SELECT src AS vid FROM c UNION SELECT dst FROM c), a1 AS (SELECT vid FROM a0 UNION SELECT dst FROM a0 JOIN b ON vid = src), a2 AS (SELECT vid FROM a1 UNION SELECT dst FROM a1 JOIN b ON vid = src) "
    "SELECT (SELECT count(*) FROM a2) + (SELECT count(*) FROM e WHERE src IN (SELECT vid FROM a2)) AS aff1_extended",
)


def _adjacent(s: SparkSession, d: str) -> DataFrame:
    g, delta = _delta(s, d, 80, 80)
    return metrics.affected_adjacent(MatchState.start(g, P.V2).apply(delta))


_LINKED = " UNION ALL ".join(f"SELECT '{a}' AS pnode, '{b}' AS other" for e in P.V2.edges for a, b in ((e.tail, e.head), (e.head, e.tail)))
add(
    "m_aff_adjacent",
    _adjacent,
    f"WITH dl AS (({_VIS(_OLD)} EXCEPT {_VIS(_new_sql(80, 80))}) UNION ({_VIS(_new_sql(80, 80))} EXCEPT {_VIS(_OLD)})), ix AS ({sqlgen.distances_sql(_new_sql(80, 80), 3)}), bi AS (SELECT src, dst FROM ix UNION SELECT dst, src FROM ix), nb AS ({_LINKED}), cand AS ({_cand_sql(S.copurchase(), P.V2)}), "
    "st AS (SELECT DISTINCT other AS pnode, dst AS vid FROM dl JOIN nb USING (pnode) JOIN bi ON dl.vid = bi.src) SELECT count(*) AS aff2_adjacent FROM (SELECT st.pnode, st.vid FROM st JOIN cand USING (pnode, vid) UNION SELECT pnode, vid FROM dl)",
)


# operators around the methods
from .operators import relational  # noqa: E402
from .operators.generate import generate_pattern  # noqa: E402
from .plans import pattern_text  # noqa: E402
from .streaming import stream  # noqa: E402

_MATCH = sqlgen.match_sql(S.copurchase(), P.V2)


def _matched_parts(s: SparkSession, d: str) -> DataFrame:
    g = B.copurchase(s, d)
    return match(g, P.V2, "frontier").relation().join(g.vertices, "vid")


def _asof(s: SparkSession, d: str) -> DataFrame:
    """Of every error, the value of its user's latest purchase."""
    e = B.read(s, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    left = e.filter("event_type = 'error'").select("event_id", "user_id", "us")
    right = e.filter("event_type = 'purchase'").select("user_id", "us", F.round(F.col("value") * 100).cast("long").alias("cents"))
    return relational.asof_join(left, right, "user_id", "us", "cents")


add("op_asof_attr", _asof, "SELECT l.event_id, l.user_id, epoch_us(l.ts) AS us, r.cents FROM (SELECT * FROM events WHERE event_type = 'error') l ASOF LEFT JOIN (SELECT user_id, ts, CAST(round(value * 100) AS BIGINT) AS cents FROM events WHERE event_type = 'purchase') r ON l.user_id = r.user_id AND l.ts >= r.ts")


def _interval(s: SparkSession, d: str) -> DataFrame:
    """Events within ten minutes after a sign-up."""
    e = B.read(s, d, "events").select("event_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    spans = e.filter("event_type = 'signup'").select(F.col("event_id").alias("signup_id"), F.col("us").alias("start_us"), (F.col("us") + 600_000_000).alias("end_us"))
    return relational.interval_join(e.filter("event_type = 'purchase'").select("event_id", "us"), spans, "us", "start_us", "end_us", 600_000_000).select("event_id", "signup_id")


add("op_interval_join", _interval, "SELECT p.event_id, s.event_id AS signup_id FROM events p JOIN events s ON epoch_us(p.ts) >= epoch_us(s.ts) AND epoch_us(p.ts) < epoch_us(s.ts) + 600000000 WHERE p.event_type = 'purchase' AND s.event_type = 'signup'")
_PARTS = f"(SELECT m.pnode, p.* FROM ({_MATCH}) m JOIN part p ON m.vid = p.p_partkey)"
add("op_cube_matches", lambda s, d: _matched_parts(s, d).cube("pnode", "p_type").agg(F.count("*").alias("n")), f"SELECT pnode, p_type, count(*) AS n FROM {_PARTS} GROUP BY CUBE (pnode, p_type)")
add("op_rollup_matches", lambda s, d: _matched_parts(s, d).rollup("pnode", "p_brand").agg(F.count("*").alias("n"), F.max("p_size").alias("largest")), f"SELECT pnode, p_brand, count(*) AS n, max(p_size) AS largest FROM {_PARTS} GROUP BY ROLLUP (pnode, p_brand)")


def _sets(s: SparkSession, d: str) -> DataFrame:
    _matched_parts(s, d).createOrReplaceTempView("matched_parts")
    return s.sql("SELECT pnode, p_brand, count(*) AS n FROM matched_parts GROUP BY GROUPING SETS ((pnode), (p_brand), ())")


add("op_grouping_sets", _sets, f"SELECT pnode, p_brand, count(*) AS n FROM {_PARTS} GROUP BY GROUPING SETS ((pnode), (p_brand), ())")
add("op_pivot_sizes", lambda s, d: _matched_parts(s, d).groupBy("p_brand").pivot("pnode", [n.name for n in P.V2.nodes]).agg(F.count(F.lit(1))).na.fill(0), f"SELECT p_brand, {', '.join(f'count(*) FILTER (pnode = {chr(39)}{n.name}{chr(39)}) AS {n.name}' for n in P.V2.nodes)} FROM {_PARTS} GROUP BY p_brand")
_OUT = "(SELECT src, count(*) AS out_degree FROM e GROUP BY src)"
add("op_topk", lambda s, d: B.copurchase(s, d).edges.groupBy("src").agg(F.count("*").alias("out_degree")).orderBy(F.col("out_degree").desc(), "src").limit(10), f"WITH e AS ({S.copurchase()[1]}) SELECT src, out_degree FROM {_OUT} ORDER BY out_degree DESC, src LIMIT 10")


def _ranks(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy(F.col("p_retailprice").desc(), "vid")
    return B.copurchase(s, d).vertices.select("vid", F.row_number().over(w).alias("row"), F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense"), F.ntile(4).over(w).alias("quarter"), F.lag("vid").over(w).alias("above"))


add("op_window_rank", _ranks, "SELECT p_partkey AS vid, row_number() OVER w AS row, rank() OVER w AS rank, dense_rank() OVER w AS dense, ntile(4) OVER w AS quarter, lag(p_partkey) OVER w AS above FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey)")


def _ranges(s: SparkSession, d: str) -> DataFrame:
    e = B.read(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    w = Window.partitionBy("user_id").orderBy("us")
    return e.select("event_id", F.count("*").over(w.rangeBetween(-3_600_000_000, 0)).alias("last_hour"), F.count("*").over(w.rowsBetween(-2, 0)).alias("last_three"))


add("op_window_range", _ranges, "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last_three FROM events")


def _set_ops(s: SparkSession, d: str) -> DataFrame:
    a, b = B.copurchase(s, d, 0.05).edges, B.copurchase(s, d, 0.03).edges
    parts = [("both", a.intersect(b)), ("new", b.exceptAll(a)), ("either", a.union(b).distinct())]
    out = None
    for name, df in parts:
        one = df.agg(F.lit(name).alias("part"), F.count("*").alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


add("op_set_ops", _set_ops, f"SELECT 'both' AS part, count(*) AS n FROM (SELECT * FROM ({_OLD}) INTERSECT SELECT * FROM ({_WIDE})) UNION ALL SELECT 'new', count(*) FROM (SELECT * FROM ({_WIDE}) EXCEPT ALL SELECT * FROM ({_OLD})) UNION ALL SELECT 'either', count(*) FROM (SELECT * FROM ({_OLD}) UNION SELECT * FROM ({_WIDE}))")


def _semi_anti(s: SparkSession, d: str) -> DataFrame:
    g = B.copurchase(s, d, 0.07)
    ends = g.edges.select(F.col("src").alias("vid"))
    return g.vertices.join(ends, "vid", "left_semi").select("vid", F.lit("source").alias("kind")).unionByName(g.vertices.join(ends, "vid", "left_anti").select("vid", F.lit("sink").alias("kind")))


add("op_semi_anti", _semi_anti, f"SELECT p_partkey AS vid, CASE WHEN p_partkey IN (SELECT src FROM ({S.copurchase(0.07)[1]})) THEN 'source' ELSE 'sink' END AS kind FROM part")
add("op_json_props", lambda s, d: B.read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")).groupBy("k").agg(F.count("*").alias("n")), "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
add("op_string_url", lambda s, d: B.read(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", r"^https?://([^/]+)", 1)).alias("host"), F.size(F.split("url", "/")).cast("long").alias("parts"), F.length("url").cast("long").alias("len")), "SELECT page_id, lower(regexp_extract(url, '^https?://([^/]+)', 1)) AS host, len(string_split(url, '/')) AS parts, length(url) AS len FROM pages")
add("op_date_parts", lambda s, d: B.read(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.datediff(F.lit("2001-01-01").cast("date"), F.col("o_orderdate").cast("date")).cast("long").alias("age")), "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', CAST(o_orderdate AS DATE), DATE '2001-01-01') AS age FROM orders")


def _array_labels(s: SparkSession, d: str) -> DataFrame:
    """Pairs of sources and targets of the sparse graph that labels join; checked against plain reachability."""
    g = B.copurchase(s, d, 0.07)
    ids = g.vertices.filter("p_brand = 'Brand#7'").select(F.col("vid").alias("x")).join(g.edges.select(F.col("src").alias("x")), "x", "left_semi")
    heads = g.vertices.filter("p_type = 'LARGE'").select(F.col("vid").alias("y"))
    return ReachLabels.build(g).between(ids, heads)


add("op_array_labels", _array_labels, sqlgen.distances_sql(S.copurchase(0.07)[1], 60, "SELECT src AS x, dst AS y FROM m WHERE src IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#7') AND dst IN (SELECT p_partkey FROM part WHERE p_type = 'LARGE')"))


def _map_attrs(s: SparkSession, d: str) -> DataFrame:
    """Attributes as a map, addressed by name with a declared type."""
    parts = B.read(s, d, "part").select(F.col("p_partkey").alias("vid"), F.map_from_arrays(F.array(F.lit("size"), F.lit("brand")), F.array(F.col("p_size").cast("string"), F.col("p_brand"))).alias("attrs"))
    return parts.filter(F.element_at("attrs", "size").cast("int") < 5).select("vid", F.element_at("attrs", "brand").alias("brand"))


add("op_map_attrs", _map_attrs, "SELECT p_partkey AS vid, p_brand AS brand FROM part WHERE p_size < 5")
add("op_approx_distinct", lambda s, d: B.read(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")))


def _recursive(s: SparkSession, d: str) -> DataFrame:
    B.geo(s, d, 2).edges.createOrReplaceTempView("geo_edges")
    return s.sql("WITH RECURSIVE r(vid, hops) AS (SELECT CAST(0 AS BIGINT), 0 UNION ALL SELECT dst, hops + 1 FROM r JOIN geo_edges ON vid = src WHERE hops < 4) SELECT vid, min(hops) AS hops FROM r GROUP BY vid")


add("op_recursive_sql", _recursive, f"WITH RECURSIVE e AS ({S.geo(2)[1]}), r(vid, hops) AS (SELECT 0::BIGINT, 0 UNION ALL SELECT dst, hops + 1 FROM r JOIN e ON vid = src WHERE hops < 4) SELECT vid, min(hops) AS hops FROM r GROUP BY vid")


def _udtf(s: SparkSession, d: str) -> DataFrame:
    """Edges of each part's pattern text, by a table function in SQL."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="tail string, head string, hi int")
    class PatternEdges:
        def eval(self, text: str):
            for e in pattern_text.parse(text).edges:
                yield e.tail, e.head, e.hi

    s.udtf.register("pattern_edges", PatternEdges)
    B.read(s, d, "part").createOrReplaceTempView("pattern_parts")
    text = "concat('node a; node b where p_size > ', p_size, '; edge a -> b within ', 1 + p_size % 7, '; edge b -> a any')"
    return s.sql(f"SELECT p_partkey, e.tail, e.head, e.hi FROM pattern_parts, LATERAL pattern_edges({text}) e")


add("op_udtf_pattern", _udtf, "SELECT p_partkey, 'a' AS tail, 'b' AS head, CAST(1 + p_size % 7 AS INTEGER) AS hi FROM part UNION ALL SELECT p_partkey, 'b', 'a', NULL FROM part")
add("op_hop_neighbors", lambda s, d: (lambda g: distance.set_frontier(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")), g.vertices.filter("vid = 7").select("vid"), 3))(B.copurchase(s, d)), sqlgen.distances_sql(S.copurchase()[1], 3, "SELECT dst AS vid, dist AS d FROM m WHERE src = 7"))


def _generated(s: SparkSession, d: str) -> DataFrame:
    g = B.copurchase(s, d, 0.03).prepared()
    rows = [(seed, pattern_text.render(generate_pattern(g, 4, 4, 3, seed=seed))) for seed in (1, 2)]
    return s.createDataFrame(rows, "seed int, pattern string")


add("gen_pattern", _generated)
add("gen_graph", lambda s, d: B.drawn(s, d, 2000).edges.agg(F.count("*").alias("edges"), F.countDistinct("src").alias("sources")), f"SELECT count(*) AS edges, count(DISTINCT src) AS sources FROM ({S.drawn(2000)[1]})")

def _sql_views(s: SparkSession, d: str) -> DataFrame:
    """A match from SQL: two views and a pattern text in, the result graph's views out."""
    from .plans.sql_api import match_views

    g = _C3(s, d)
    g.vertices.createOrReplaceTempView("parts_v")
    g.edges.createOrReplaceTempView("parts_e")
    match_views(s, "parts_v", "parts_e", pattern_text.render(P.V1), "v1", "support")
    return s.sql("SELECT p_from, p_to, count(*) AS pairs, count(DISTINCT src) AS tails, min(dist) AS nearest, max(dist) AS farthest FROM v1_edges WHERE src IN (SELECT vid FROM v1_relation) GROUP BY p_from, p_to")


add("op_sql_views", _sql_views, f"SELECT p_from, p_to, count(*) AS pairs, count(DISTINCT src) AS tails, min(dist) AS nearest, max(dist) AS farthest FROM ({_bounded_sql(S.copurchase(0.03), P.V1)}) GROUP BY p_from, p_to")
add(
    "op_percentiles",
    lambda s, d: _matched_parts(s, d).groupBy("pnode").agg(F.percentile("p_size", F.lit(0.5)).alias("middle"), F.percentile("p_size", F.lit(0.25)).alias("quarter"), F.bool_and(F.col("p_size") > 1).alias("all_above"), F.bool_or(F.col("p_size") > 49).alias("some_above"), F.bit_or("vid").alias("bits")),
    f"SELECT pnode, quantile_cont(p_size::DOUBLE, 0.5) AS middle, quantile_cont(p_size::DOUBLE, 0.25) AS quarter, bool_and(p_size > 1) AS all_above, bool_or(p_size > 49) AS some_above, bit_or(p_partkey) AS bits FROM {_PARTS} GROUP BY pnode",
)
add(
    "op_json_round_trip",
    lambda s, d: B.read(s, d, "events").select("event_id", F.from_json("props", "k long").alias("p")).select("event_id", F.col("p.k").alias("k"), F.to_json(F.struct(F.col("p.k").alias("key"), "event_id")).alias("again")),
    "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(to_json({'key': CAST(json_extract_string(props, '$.k') AS BIGINT), 'event_id': event_id}) AS VARCHAR) AS again FROM events",
)

# streams (complete mode closes every window; append mode drops what the watermark has passed)
_events = lambda s, d: stream.event_stream(s, f"{d}/events.parque[t]")
add("st_tumbling", lambda s, d: stream.run_to_table(stream.tumbling(_events(s, d)), "complete"), "SELECT epoch_us(time_bucket(INTERVAL 1 DAY, ts)) AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL")
add("st_sliding", lambda s, d: stream.run_to_table(stream.sliding(_events(s, d)), "complete"), "SELECT epoch_us(time_bucket(INTERVAL 1 DAY, ts) - to_days(k::INTEGER)) AS start_us, count(*) AS n FROM events, range(2) t(k) GROUP BY ALL")
add(
    "st_session",
    lambda s, d: stream.run_to_table(stream.sessions(_events(s, d)), "complete"),
    "SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 10 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, k",
)
add("st_late_drop", lambda s, d: stream.run_to_table(stream.tumbling(_events(s, d))), "SELECT epoch_us(b) AS start_us, event_type, count(*) AS n FROM (SELECT *, time_bucket(INTERVAL 1 DAY, ts) AS b FROM events) WHERE b + INTERVAL 1 DAY <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE GROUP BY ALL")


def _deduplicated(s: SparkSession, d: str) -> DataFrame:
    """Every event twice, then each once within the watermark, counted by kind."""
    twice = _events(s, d).unionByName(_events(s, d))
    return stream.run_to_table(stream.deduplicated(twice).select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n"), F.countDistinct("event_id").alias("events"))


add("st_deduplicated", _deduplicated, "SELECT event_type, count(*) AS n, count(DISTINCT event_id) AS events FROM events GROUP BY event_type")


def _streamed_match(s: SparkSession, d: str) -> DataFrame:
    from .plans.lineage import shared_dir

    g, delta = _delta(s, d, 30, 30)
    where = f"{shared_dir(s)}/hopmatch/delta-{id(delta)}"
    delta.coalesce(1).write.mode("overwrite").parquet(where)
    rows = s.readStream.schema("seq long, op string, src long, dst long").parquet(where)
    return stream.maintain_matches(rows, MatchState.start(g, P.V2)).relation()


add("st_incremental_match", _streamed_match, sqlgen.match_sql((S.copurchase()[0], _new_sql(30, 30)), P.V2))
