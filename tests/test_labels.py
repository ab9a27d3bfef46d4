"""Labels join tails with heads at their hubs, without pairs that no path joins."""

import random

from fixtures import graph, rows
from test_rows import near

from hopmatch.operators.reach import ReachLabels


def test_between(spark):
    dice = random.Random(4)
    edges = sorted({(dice.randrange(40), dice.randrange(40)) for _ in range(45)} | {(50, 51), (51, 50)})
    edges = [(a, b) for a, b in edges if a != b]
    nodes = {v: ("x", 0) for v in range(60)}
    ids = lambda name, step: spark.createDataFrame([(v,) for v in range(0, 60, step)], f"{name} long")
    found = ReachLabels.build(graph(spark, nodes, edges)).between(ids("x", 1), ids("y", 2))
    want = {(v, w) for v in nodes for w in near(edges, v) if w % 2 == 0}
    assert rows(found) == want and found.count() == len(want) and (50, 50) in want
    plan = found._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
