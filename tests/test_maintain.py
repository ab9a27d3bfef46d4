import random

from fixtures import COLLAB, COLLAB_EDGES, COLLAB_PATTERN, TEAM, TEAM_COLUMNS, TEAM_EDGES, TEAM_PATTERN, brute, graph, rows
from hopmatch.operators import distance
from hopmatch.operators.incremental import MatchState
from hopmatch.plans.pattern_text import parse


def delta(spark, changes):
    return spark.createDataFrame([(k, *c) for k, c in enumerate(changes)], "seq long, op string, src long, dst long")


def test_deletion_run(spark):
    state = MatchState.start(graph(spark, TEAM, TEAM_EDGES, TEAM_COLUMNS), TEAM_PATTERN)
    update = state.on_delete(3, 4)
    assert {(a, b) for a, b, *_ in rows(update.changed)} == {(a, b) for a in (3, 5) for b in (1, 2, 4, 6)}
    assert rows(update.match_delta()) == {("-", "DM", 5), ("-", "SE", 3)}


def test_insertion_run(spark):
    state = MatchState.start(graph(spark, COLLAB, COLLAB_EDGES), COLLAB_PATTERN)
    update = state.on_insert(3, 7)
    assert {(a, b) for a, b, *_ in rows(update.changed)} == {(a, 7) for a in (1, 2, 3, 5, 6)}
    assert rows(update.match_delta()) == {("+", "CS", 2)}


def test_match_comes_back(spark):
    state = MatchState.start(graph(spark, COLLAB, COLLAB_EDGES), COLLAB_PATTERN)
    gone = state.on_delete(1, 3).after
    assert gone.relation().isEmpty() and not gone.raw.isEmpty()
    assert rows(gone.on_insert(1, 3).after.relation()) == rows(state.relation())


def test_random_updates_equal_recomputation(spark):
    dice = random.Random(11)
    for pattern in (parse("node a where kind = 'x'; node b where kind != 'x'; edge a -> b within 2; edge b -> a any"), parse("node a where kind = 'x'; node b where kind = 'y'; node c where kind != 'x'; edge a -> b within 2; edge b -> c within 1")):
        n = 8
        nodes = {v: (dice.choice("xyz"), 0) for v in range(n)}
        edges = list({(dice.randrange(n), dice.randrange(n)) for _ in range(14)})
        changes = [("-", *e) for e in dice.sample(edges, 3)] + [("+", dice.randrange(n), dice.randrange(n)) for _ in range(3)]
        dice.shuffle(changes)
        now = set(edges)
        for op, a, b in changes:
            (now.add if op == "+" else now.discard)((a, b))
        state = MatchState.start(graph(spark, nodes, edges), pattern)
        update = state.apply(delta(spark, changes))
        assert rows(update.after.raw) == brute(nodes, list(now), pattern)
        assert rows(update.after.index) == rows(distance.bounded(spark.createDataFrame(sorted(now), "src long, dst long"), state.hops))


def test_cyclic_growth_needs_both_at_once(spark):
    # two vertices that can only support each other
    nodes = {1: ("x", 0), 2: ("y", 0)}
    p = parse("node a where kind = 'x'; node b where kind = 'y'; edge a -> b; edge b -> a")
    state = MatchState.start(graph(spark, nodes, [(1, 2)]), p)
    assert rows(state.on_insert(2, 1).after.relation()) == {("a", 1), ("b", 2)}
