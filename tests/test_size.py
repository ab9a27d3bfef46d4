"""What lets queries run at size, each held against a plain reference."""

from fixtures import brute, graph, rows

from hopmatch import queries
from hopmatch.operators import distance, sweep
from hopmatch.operators import match as module
from hopmatch.operators import rows as by_rows
from hopmatch.operators.incremental import MatchState
from hopmatch.operators.match import match
from hopmatch.operators.support import edge_pairs
from hopmatch.plans import lineage, optimizer
from hopmatch.plans.pattern_text import parse


def test_collab_star_joins_orders_once(spark):
    """F8: every bound of the pattern searches the edges; they are read from where they were written once."""
    build, *_ = queries._WORKLOADS["match_collab_star"]
    g = build(spark, "/root/testdata/sf0.001")
    assert all("/hopmatch/edges-" in f for f in g.edges.inputFiles())
    assert g.edges.count() == queries.QUERIES["graph_coshop"](spark, "/root/testdata/sf0.001").count()


def test_unbounded_edges_on_a_long_chain(spark, monkeypatch):
    """a chain of 300 edges is no 75 jobs; graphs whose edges a task does not hold go hop by hop, with the same rows."""
    p = parse("node a where kind = 'A'; node b where kind = 'B'; node c where kind = 'C'; edge a -> b any; edge b -> c within 2; edge c -> a any")
    nodes = {v: ("ABC"[v % 3] if v % 50 < 3 or v > 290 else "-", 0) for v in range(310)}
    edges = [(v, v + 1) for v in range(300)] + [(120, 5), (299, 302), (305, 299)]
    g, wrote = graph(spark, nodes, edges), []
    monkeypatch.setattr(sweep, "materialise", lambda df, name: wrote.append(name) or lineage.materialise(df, name))
    raw = rows(match(g, p, "frontier").raw)
    assert raw == brute(nodes, edges, p) and raw and len(wrote) < 40
    few = nodes | {v: ("-", 0) for v in range(100, 310)}
    short = [(v, v + 1) for v in range(20)] + [(12, 2)]
    monkeypatch.setattr(by_rows, "MOST_EDGES", 5)
    assert rows(match(graph(spark, few, short), p, "frontier").raw) == brute(few, short, p)


def test_strategies_without_an_index_of_all_pairs(spark, monkeypatch):
    """where the bounds join more pairs than a table should hold, none is written, and labels wait until they are asked for."""
    p = parse("node a where kind = 'A'; node b where kind = 'B'; edge a -> b within 3; edge b -> a within 2")
    nodes = {v: ("AB"[v % 2], 0) for v in range(20)}
    edges = [(v, v + 1) for v in range(19)] + [(9, 2)]
    g, want = graph(spark, nodes, edges), len(brute(nodes, edges, p))
    query = queries._strategies(lambda s, d: g, [p])
    monkeypatch.setattr(queries, "_STRATEGIES", ("matrix", "labels"))
    every = {(0, how, want) for how in queries._STRATEGIES}
    wrote, write = [], lineage.materialise
    monkeypatch.setattr(lineage, "materialise", lambda df, name: wrote.append(name) or write(df, name))
    # the candidates alone are still few: every strategy goes its own way
    monkeypatch.setattr(queries, "MOST_PAIRS", 3, raising=False)
    assert want and rows(query(spark, "")) == every and "shared-index" not in wrote
    monkeypatch.setattr(module, "MOST_PAIRS", 3)
    monkeypatch.setattr(optimizer, "MOST_PAIRS", 3)
    monkeypatch.setattr(queries.ReachLabels, "build", lambda *_: 1 / 0)
    assert rows(query(spark, "")) == every and "shared-index" not in wrote


def test_pairs_are_told_without_forming_them(spark):
    edges = spark.createDataFrame([(v, v + 1) for v in range(10)] + [(9, 2)], "src long, dst long")
    for hops in (1, 2, 3):
        n = distance.bounded(edges, hops).count()
        assert not distance.few_pairs(edges, hops, n - 1) and distance.few_pairs(edges, hops, 2 * n)
    assert distance.few_pairs(edges, None, 110) and not distance.few_pairs(edges, None, 90)


def test_updates_without_an_index(spark, monkeypatch):
    """where an index of pairs would be too large, updates sweep the edges, to the same state."""
    p = parse("node a where kind = 'A'; node b where kind = 'B'; edge a -> b; edge b -> a within 2")
    nodes = {v: ("AB"[v % 2], 0) for v in range(14)}
    edges = [(v, v + 1) for v in range(12)] + [(7, 4), (11, 8)]
    delta = spark.createDataFrame([(1, "-", 7, 4), (1, "-", 11, 8), (1, "+", 3, 0)], "seq long, op string, src long, dst long")
    monkeypatch.setattr(distance, "bounded", lambda *_: 1 / 0)
    state = MatchState.start(graph(spark, nodes, edges), p, most_pairs=5)
    assert rows(state.raw) == brute(nodes, edges, p) and rows(state.raw)
    after = state.apply(delta).after
    now = [e for e in edges if e not in ((7, 4), (11, 8))] + [(3, 0)]
    assert rows(after.raw) == brute(nodes, now, p) != rows(state.raw)


def test_pairs_are_not_sent_to_the_driver(spark, monkeypatch):
    """a plan takes pairs for as few as the ids they are searched from; what is broadcast is the candidates, or nothing."""
    p = parse("node a where kind = 'A'; node b where kind = 'B'; edge a -> b any; edge b -> a any")
    nodes = {v: ("AB"[v % 2], 0) for v in range(20)}
    edges = [(v, v + 1) for v in range(19)] + [(9, 2)]
    g, cand = graph(spark, nodes, edges), spark.createDataFrame([("ab"[v % 2], v) for v in range(20)], "pnode string, vid long")
    frames = [edge_pairs(g, p, cand)]
    monkeypatch.setattr(lineage, "BROADCAST_ROWS", 2)
    frames.append(edge_pairs(g, p, cand))
    plans = [f._jdf.queryExecution().sparkPlan().toString() for f in frames]
    above = [x[: x.index("MapInArrow")] for x in plans]
    assert not any("BuildLeft" in x for x in plans) and above[0].count("BuildRight") == 2 and above[1].count("SortMergeJoin") == 2
    assert rows(frames[0]) == rows(frames[1]) and rows(match(g, p).raw) == brute(nodes, edges, p)
