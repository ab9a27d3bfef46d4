import random

import pytest

from fixtures import COLLAB, COLLAB_EDGES, COLLAB_PATTERN, TEAM, TEAM_COLUMNS, TEAM_EDGES, TEAM_PATTERN, brute, graph, rows
from hopmatch.model import Pattern, PatternEdge
from hopmatch.operators import isomorphism
from hopmatch.operators.match import check_match, match, result_graph
from hopmatch.plans.optimizer import contradictory, normalize
from hopmatch.plans.pattern_text import from_dict, parse, render, to_dict


def test_team(spark):
    g = graph(spark, TEAM, TEAM_EDGES, TEAM_COLUMNS)
    want = {("A", 1), ("SE", 3), ("SE", 4), ("HR", 2), ("HR", 4), ("DM", 5), ("DM", 6)}
    for strategy in ("support", "frontier"):
        assert rows(match(g, TEAM_PATTERN, strategy).relation()) == want
    assert check_match(g, TEAM_PATTERN, match(g, TEAM_PATTERN).relation()).isEmpty()
    assert isomorphism.isomorphisms(g, TEAM_PATTERN.uniform(1), "lookahead").isEmpty()


@pytest.mark.parametrize("strategy", ["support", "matrix", "search", "labels", "frontier"])
def test_collaborators(spark, strategy):
    g = graph(spark, COLLAB, COLLAB_EDGES)
    assert rows(match(g, COLLAB_PATTERN, strategy).relation()) == {("CS", 1), ("Bio", 3), ("Bio", 4), ("Med", 6), ("Soc", 7)}


def test_no_match_keeps_raw_state(spark):
    g = graph(spark, COLLAB, [e for e in COLLAB_EDGES if e != (1, 3)])
    r = match(g, COLLAB_PATTERN)
    assert r.relation().isEmpty() and rows(r.raw) == {("Soc", 7)} and not r.matches()


def test_result_graph_distance(spark):
    r = match(graph(spark, COLLAB, COLLAB_EDGES), COLLAB_PATTERN)
    assert (1, 7, "CS", "Soc", 3) in rows(result_graph(r)[1])
    assert {(a, b) for a, b, *_ in rows(result_graph(r)[1])} <= {(a, b) for a, b, *_ in rows(result_graph(r, "literal")[1])}


def test_bounds_are_kept_for_each_edge(spark):
    # a -> b -> y, c -> y: a is too far for p's bound but near enough for q's
    nodes = {1: ("x", 0), 2: ("x", 0), 3: ("y", 0)}
    p = parse("node p where kind = 'x'; node q where kind = 'x'; node y where kind = 'y'; edge p -> y within 1; edge q -> y within 2")
    for strategy in ("support", "search", "frontier"):
        assert rows(match(graph(spark, nodes, [(1, 2), (2, 3)]), p, strategy).relation()) == {("p", 2), ("q", 1), ("q", 2), ("y", 3)}


def test_paths_are_not_empty(spark):
    p = parse("node a where kind = 'x'; edge a -> a within 3")
    for strategy in ("support", "labels", "frontier"):
        assert match(graph(spark, {1: ("x", 0)}, [(1, 2)]), p, strategy).relation().isEmpty()
        assert rows(match(graph(spark, {1: ("x", 0), 2: ("z", 0)}, [(1, 2), (2, 1)]), p, strategy).relation()) == {("a", 1)}


def test_undefined_attribute_is_false_for_every_operator(spark):
    nodes = {1: ("x", None), 2: ("x", 1), 3: ("x", 2)}
    assert rows(match(graph(spark, nodes, [(1, 2)]), parse("node a where flag != 1")).relation()) == {("a", 3)}


def test_random_graphs_against_brute_force(spark):
    dice = random.Random(5)
    for trial in range(4):
        n = dice.randint(4, 9)
        nodes = {v: (dice.choice("xyz"), dice.randint(0, 2)) for v in range(n)}
        edges = [(dice.randrange(n), dice.randrange(n)) for _ in range(2 * n)]
        names = "abc"[: dice.randint(2, 3)]
        text = "; ".join(f"node {c} where kind != '{dice.choice('xyz')}'" for c in names)
        text += "".join(f"; edge {a} -> {b} {dice.choice(['within 1', 'within 2', 'any'])}" for a in names for b in names if dice.random() < 0.5)
        p = parse(text)
        want = brute(nodes, edges, p)
        for strategy in ("support", "frontier", "search") if trial else ("matrix", "labels", "frontier"):
            assert rows(match(graph(spark, nodes, edges), p, strategy).raw) == want, (strategy, text, edges)


def test_text_and_dict_forms():
    p = parse("node a where x = 'it''s; so' and y >= 2.5; node b; edge a -> b within 2; edge b -> a any; edge a -> a between 2 and 4 color red")
    assert parse(render(p)) == p and from_dict(to_dict(p)) == p
    assert p.edges[1].hi is None and p.edges[2].lo == 2 and not p.is_dag
    with pytest.raises(ValueError):
        parse("node a; edge a -> b")
    with pytest.raises(ValueError):
        PatternEdge("a", "a", 0)


def test_rewrites():
    p = parse("node a where x > 5 and x > 5; node b; edge a -> b within 3; edge a -> b within 2; edge a -> b any")
    assert normalize(p).edges == (PatternEdge("a", "b", 2),) and len(normalize(p).nodes[0].atoms) == 1
    assert contradictory(parse("node a where x > 5 and x < 3").nodes[0].atoms) and not contradictory(parse("node a where x > 5 and x <= 6").nodes[0].atoms)
    assert Pattern(p.nodes).levels == [["a", "b"]]
